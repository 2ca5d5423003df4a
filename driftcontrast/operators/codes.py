"""Counts of itemsets over numbered items: each feature becomes the number of the item that a row has, or 0.

Combinations are counted by blocks of features that hold many of them: a row adds one to a cell of each block, and a
combination's counts are sums of its block's cells. So the rows are scanned once for all combinations of a length, and a
row counts once for each block, not once for each combination.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from driftcontrast.operators.support import count_combos
from driftcontrast.plans.planner import batches
from driftcontrast.schema import Item, quoted

#: Cells that a block may have; a combination of more is counted by grouping sets.
MOST_CELLS = 8192

Numbered = dict[str, list[Item]]  # the items of each feature; number k is the k-th, from 1


def number_sql(items: Sequence[Item]) -> str:
    """The number of the item that a row has, 0 for none. Where several hold, the last."""
    whens = " ".join(f"when {i.sql()} then {k}" for k, i in reversed(list(enumerate(items, 1))))
    return f"case {whens} else 0 end" if whens else "0"


def numbered(df: DataFrame, items: Numbered, flag: str) -> DataFrame:
    """The features of items as numbers, and the flag."""
    return df.select(*(F.expr(number_sql(own)).alias(f) for f, own in items.items()), flag)


def count_values(df: DataFrame, features: Sequence[str], flag: str, least: tuple[float, float], rest: bool, size: int) -> list[tuple[Item, int, int]]:
    """(item, rows with the flag, all rows) of the values that are frequent on either side: at most 2 / min_support for each feature.

    least: the counts that are to be exceeded with the flag and on the other side, that is (rest) the rows without it or all.
    """
    out = []
    for part in batches(list(features), size):
        cells = ", ".join(f"cast({quoted(f)} as string)" for f in part)
        met = df.select(F.expr(f"posexplode(array({cells}))").alias("k", "v"), flag).where("v is not null").groupBy("k", "v").agg(F.count_if(flag).alias("a"), F.count("*").alias("n"))
        other = F.col("n") - F.col("a") if rest else F.col("n")
        out += [(Item(part[r.k], r.v), r.a, r.n) for r in met.where((F.col("a") > least[0]) | (other > least[1])).collect()]
    return out


def count_numbers(df: DataFrame, items: Numbered, flag: str, size: int) -> tuple[int, int, list[tuple[Item, int, int]]]:
    """Rows with the flag, all rows, and the same of each item, by conditional counts: for few items of each feature."""
    flat = [(f, k, i) for f, own in items.items() for k, i in enumerate(own, 1)]
    out, a, n = [], 0, 0
    for part in list(batches(flat, size)) or [[]]:
        rows = numbered(df, {f: items[f] for f, _, _ in part}, flag)
        counts = [x for j, (f, k, _) in enumerate(part) for x in (F.count_if((F.col(f) == k) & F.col(flag)).alias(f"a{j}"), F.count_if(F.col(f) == k).alias(f"n{j}"))]
        row = rows.agg(F.count_if(flag).alias("a"), F.count("*").alias("n"), *counts).first()
        a, n = row["a"], row["n"]
        out += [(i, row[f"a{j}"], row[f"n{j}"]) for j, (_, _, i) in enumerate(part)]
    return a, n, out


def blocks_of(combos: Sequence[tuple[str, ...]], cells: dict[str, int], most: int = MOST_CELLS) -> list[tuple[str, ...]]:
    """Sets of features of at most so many cells, such that each combination lies in one. cells: by feature."""
    open_, out = set(combos), []
    while open_:
        own = set(min(open_))
        while True:
            room = most // math.prod(cells[f] for f in own)
            gain = {f: sum(1 for c in open_ if f in c and set(c) <= own | {f}) for f in {f for c in open_ for f in c} - own if cells[f] <= room}
            best = max(gain, key=lambda f: (gain[f], -cells[f], f), default=None)
            if best is None or not gain[best]:
                break
            own.add(best)
        out.append(tuple(sorted(own)))
        open_ = {c for c in open_ if not set(c) <= own}
    return out


def count_sets(df: DataFrame, items: Numbered, combos: Sequence[tuple[str, ...]], flag: str, least: tuple[float, float], rest: bool, size: int) -> list[tuple[tuple[Item, ...], int, int]]:
    """(items, rows with the flag, all rows) of the itemsets of combinations that are frequent on either side."""
    cells = {f: len(own) + 1 for f, own in items.items()}
    small = [c for c in combos if math.prod(cells[f] for f in c) <= MOST_CELLS]
    rows = numbered(df, items, flag)
    out = []
    for part in batches(blocks_of(small, cells), size):
        tables = _count_blocks(rows, part, cells, flag)
        here = {c: next(b for b in part if set(c) <= set(b)) for c in small if any(set(c) <= set(b) for b in part)}
        small = [c for c in small if c not in here]
        for c, b in here.items():
            table = tables[b].sum(axis=tuple(k + 1 for k, f in enumerate(b) if f not in c))
            table = table[(slice(None), *(slice(1, None) for _ in c))]
            a, n = table[1], table.sum(axis=0)
            for at in np.argwhere((a > least[0]) | ((n - a if rest else n) > least[1])):
                out.append((tuple(items[f][k] for f, k in zip(sorted(c), at, strict=True)), int(a[tuple(at)]), int(n[tuple(at)])))
    large = [c for c in combos if math.prod(cells[f] for f in c) > MOST_CELLS]
    none = rows.select(*(F.when(F.col(f) > 0, F.col(f)).alias(f) for f in items), flag)
    for part in batches(large, size):
        met = count_combos(none, part, {"a": F.col(flag), "n": F.lit(True)})
        other = F.col("cnt_n") - F.col("cnt_a") if rest else F.col("cnt_n")
        for r in met.where((F.col("cnt_a") > least[0]) | (other > least[1])).collect():  # at most 2 / min_support for each combination
            out.append((tuple(items[i["feature"]][int(i["value"]) - 1] for i in r["items"]), r["cnt_a"], r["cnt_n"]))
    return out


def _count_blocks(rows: DataFrame, blocks: Sequence[tuple[str, ...]], cells: dict[str, int], flag: str) -> dict[tuple[str, ...], np.ndarray]:
    """Counts of the cells of each block, by flag and number of each feature. One scan; the key is one integer."""
    starts, keys, start = [], [], 0
    for b in blocks:
        key = f"cast({quoted(flag)} as bigint)"
        for f in b:
            key = f"({key} * {cells[f]} + {quoted(f)})"
        keys.append(f"{start}L + {key}")
        starts.append(start)
        start += 2 * math.prod(cells[f] for f in b)
    met = rows.select(F.expr(f"explode(array({', '.join(keys)}))").alias("k")).groupBy("k").agg(F.count("*").alias("n"))
    got = met.toArrow().to_pydict()  # at most the cells of the blocks
    flat = np.zeros(start, np.int64)
    flat[np.array(got["k"], np.int64)] = np.array(got["n"], np.int64)
    return {b: flat[s : s + 2 * math.prod(cells[f] for f in b)].reshape(2, *(cells[f] for f in b)) for s, b in zip(starts, blocks, strict=True)}

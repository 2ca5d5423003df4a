"""Sharding by histogram sort, in DataFrame functions alone.

Rows are ordered by a key of two uniform 64-bit halves: a hash of the text, then a hash of the doc_id. So equal texts
lie together, and a text that fills a third of the input is still cut where a boundary falls. Each round counts the
exact bytes below a set of candidate boundaries (the cells of a 12-bit digit of the key, in the cells that still hold
an open splitter) and keeps for each splitter the cell in which it falls, until the cell is within tolerance. Then rows
are exchanged once.

A shard is cut into slices by the same splitters, so that no task gets a whole shard; slots run through the slices.
Null texts have size 16. Rows that agree in text and doc_id are one key and stay together.
"""

from __future__ import annotations

from bisect import bisect_left
from itertools import accumulate
from typing import NamedTuple

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from driftcontrast.llm.common import table, written

SHARDS = 40
#: Bits of the key that one round looks at: 4,096 candidate boundaries in each open cell.
DIGIT = 12
#: A splitter is done when its cell holds at most this part of a shard's bytes.
TOLERANCE = 0.001
#: Rows that a slice should hold at most; a slice is what one task orders.
SLICE_ROWS = 2_000_000
_LOW, _HIGH = -(1 << 63), (1 << 63) - 1


def keyed(docs: DataFrame) -> DataFrame:
    """docs with size, text_crc32 and the two halves of the key."""
    return docs.withColumns(
        {
            "size": F.coalesce(F.octet_length("text"), F.lit(0)).cast("long") + 16,
            "text_crc32": F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary")),
            "_k1": F.xxhash64(F.coalesce(F.col("text"), F.lit(""))),
            "_k2": F.xxhash64(F.col("doc_id")),
        }
    )


class Cell(NamedTuple):
    """An aligned range of keys, 1 << width of them from low: of k1, or of k2 under one k1. below: bytes before it."""

    k1: int | None
    low: int
    width: int
    below: int


def prefix(half: Column, width: int) -> Column:
    """The digits of a half above its last width bits, in the order of signed numbers."""
    return F.shiftrightunsigned(half.bitwiseXOR(F.lit(_LOW)), width) if width < 64 else F.lit(0).cast("long")


def count(keys: DataFrame, cells: list[Cell]) -> dict[Cell, list]:
    """Exact bytes in each digit of each cell. Cells are few (one for each open splitter), so they are broadcast."""
    out: dict[Cell, list] = {c: [] for c in cells}
    for inner, width in sorted({(c.k1 is not None, c.width) for c in cells}):
        own = [c for c in cells if (c.k1 is not None, c.width) == (inner, width)]
        rows = [(i, c.k1, (c.low - _LOW) >> width) for i, c in enumerate(own)]
        wanted = F.broadcast(keys.sparkSession.createDataFrame(rows, "cell int, k1 bigint, p bigint"))
        half = F.col("_k2") if inner else F.col("_k1")
        on = prefix(half, width) == F.col("p")
        rest = max(width - DIGIT, 0)
        digit = prefix(half, rest).bitwiseAND(F.lit((1 << min(DIGIT, width)) - 1)).cast("int")
        counted = (
            keys.select("size", "_k1", "_k2").join(wanted, on & (F.col("_k1") == F.col("k1")) if inner else on)
            .groupBy("cell", digit.alias("digit"))
            .agg(F.sum("size").alias("bytes"), F.min("_k1").alias("a"), F.max("_k1").alias("b"))
        )
        for r in counted.collect():  # at most 4,096 rows for each open splitter
            out[own[r.cell]].append(r)
    return {c: sorted(rows, key=lambda r: r.digit) for c, rows in out.items()}


def refine(keys: DataFrame, targets: list[int], tolerance: float) -> list[tuple[int, int]]:
    """For each target a key (k1, k2): the bytes before it are the target's, to within tolerance bytes."""
    cells = dict.fromkeys(targets, Cell(None, _LOW, 64, 0))
    done: dict[int, tuple[int, int]] = {}
    while cells:
        counted = count(keys, list(dict.fromkeys(cells.values())))
        for t, c in list(cells.items()):
            rows = counted[c]
            ends = list(accumulate((r.bytes for r in rows), initial=c.below))[1:]
            i = bisect_left(ends, t)
            r, start = rows[i], ends[i] - rows[i].bytes
            width = max(c.width - DIGIT, 0)
            low = c.low + (r.digit << width)
            if c.k1 is None and r.a == r.b and r.bytes > tolerance:  # one text: go on by doc_id
                cells[t] = Cell(r.a, _LOW, 64, start)
            elif width and r.bytes > tolerance:
                cells[t] = Cell(c.k1, low, width, start)
            else:
                near = low if t - start <= ends[i] - t else low + (1 << width)
                if near > _HIGH:  # after the last key of this half
                    done[t] = (_HIGH, _HIGH) if c.k1 is None else (c.k1, _HIGH)
                else:
                    done[t] = (near, _LOW) if c.k1 is None else (c.k1, near)
                del cells[t]
    return [done[t] for t in targets]


def sliced(keys: DataFrame, cuts: list[tuple[int, int]]) -> DataFrame:
    """keys with _slice: how many cuts are at or below the key. Cuts are looked up by the key's first digit."""
    spark = keys.sparkSession
    top = lambda k: (k - _LOW) >> (64 - DIGIT)
    own: dict[int, list] = {}
    for c in cuts:
        own.setdefault(top(c[0]), []).append(c)
    rows, base = [], 0
    for d in range(1 << DIGIT):  # 4,096 rows, whatever the input
        here = own.get(d, [])
        rows.append((d, base, here))
        base += len(here)
    table = spark.createDataFrame(rows, "_d int, _base int, _cuts array<struct<a: bigint, b: bigint>>")
    digit = prefix(F.col("_k1"), 64 - DIGIT).cast("int")
    passed = lambda c: (c.a < F.col("_k1")) | ((c.a == F.col("_k1")) & (c.b <= F.col("_k2")))
    joined = keys.withColumn("_digit", digit).join(F.broadcast(table), F.col("_digit") == F.col("_d"))
    n = F.when(F.size("_cuts") == 0, 0).otherwise(F.size(F.filter("_cuts", passed)))
    return joined.withColumn("_slice", F.col("_base") + n).drop("_digit", "_d", "_base", "_cuts")


def assign(keys: DataFrame, shards: int = SHARDS, tolerance: float = TOLERANCE, slice_rows: int = SLICE_ROWS) -> DataFrame:
    """keys (from keyed()) with shard and slot, after one exchange by slice. An empty table gives no rows."""
    total, n = keys.agg(F.sum("size"), F.count("*")).first()
    per = min(max(1, -(-n // (shards * slice_rows))), max(1, (1 << DIGIT) // shards))
    goals = [(total or 0) * i // (shards * per) for i in range(1, shards * per)]
    targets = sorted({g for g in goals if 0 < g})
    found = dict(zip(targets, refine(keys, targets, max(1.0, tolerance * total / shards)) if targets else [], strict=True))
    dealt = sliced(keys, sorted(found.get(g, (_LOW, _LOW)) for g in goals))
    dealt = dealt.withColumn("shard", F.floor(F.col("_slice") / per).cast("int"))
    # One row for each slice, so at most 4,096.
    counts = dealt.groupBy("shard", "_slice").agg(F.count("*").alias("rows"))
    until = W.partitionBy("shard").orderBy("_slice").rowsBetween(W.unboundedPreceding, -1)
    starts = counts.select(F.col("_slice").alias("_s"), F.coalesce(F.sum("rows").over(until), F.lit(0)).alias("_before"))
    ranked = dealt.withColumn("_rank", F.row_number().over(W.partitionBy("_slice").orderBy("_k1", "_k2", "doc_id")))
    joined = ranked.join(F.broadcast(starts), F.col("_slice") == F.col("_s"))
    return joined.withColumn("slot", (F.col("_before") + F.col("_rank") - 1).cast("long"))


def write_shards(docs: DataFrame, path: str, shards: int = SHARDS) -> None:
    """The documents themselves, by shard folder, each in slot order."""
    keys = written(keyed(docs).select("doc_id", "size", "text_crc32", "_k1", "_k2"), "shard-keys")
    place = assign(keys, shards).select("_k1", "_k2", "shard", "_slice", "slot")
    rows = docs.join(place, (F.xxhash64(F.coalesce("text", F.lit(""))) == F.col("_k1")) & (F.xxhash64("doc_id") == F.col("_k2")))
    rows.repartition("_slice").sortWithinPartitions("shard", "slot").drop("_k1", "_k2", "_slice").write.partitionBy("shard").parquet(path)


def op6_shard(spark: SparkSession, sf_dir: str) -> DataFrame:
    keys = written(keyed(table(spark, sf_dir, "documents").select("doc_id", "text")).drop("text"), "shard-keys")
    return assign(keys).select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard")
    )

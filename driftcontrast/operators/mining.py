"""Frequent itemsets of a pane: categorical ones by levels, mixed ones on adaptive bins."""

from __future__ import annotations

from collections.abc import Sequence
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from driftcontrast import schema
from driftcontrast.config import Config
from driftcontrast.operators import binning
from driftcontrast.operators.support import count_combos, frequent
from driftcontrast.operators.tree import Element, grow
from driftcontrast.plans.planner import batches
from driftcontrast.schema import Item, Pattern

Found = list[tuple[Pattern, int]]


def frequent_sets(df: DataFrame, combos: Sequence[tuple[str, ...]], n: int, cfg: Config) -> Found:
    """Frequent value tuples of some categorical combinations: at most 1 / min_support for each, so they come to the driver."""
    out: Found = []
    for part in batches(list(combos), cfg.batch):
        rows = frequent(count_combos(df, part), n, cfg).collect()
        out += [(Pattern.from_rows(r["items"]), r["cnt"]) for r in rows]
    return out


def mine_categorical(df: DataFrame, features: Sequence[str], n: int, cfg: Config) -> Found:
    """All frequent categorical itemsets up to max_level; one scan for each level (and batch)."""
    level = frequent_sets(df, [(f,) for f in sorted(features)], n, cfg)
    out = list(level)
    for _ in range(1, cfg.max_level):
        grown = grow([tuple(Element(i.feature, i.value) for i in p.items) for p, _ in level])
        if not grown:
            break
        wanted = {tuple((e.feature, e.value) for e in s) for s in grown}
        combos = sorted({tuple(e.feature for e in s) for s in grown})
        level = [(p, c) for p, c in frequent_sets(df, combos, n, cfg) if tuple((i.feature, i.value) for i in p.items) in wanted]
        out += level
    return out


def mine_mixed(df: DataFrame, spec: dict[str, str], n: int, cfg: Config, combos: Sequence[binning.Combo] | None = None) -> tuple[Found, list[binning.Combo]]:
    """Frequent itemsets with a continuous feature, and the fitted combinations."""
    fitted = binning.fit(df, binning.combos_of(spec, cfg.max_level) if combos is None else combos, cfg, n)
    return [x for c in fitted for x in binning.frequent_bins(c, n, cfg)], fitted


def mine(df: DataFrame, spec: dict[str, str], cfg: Config, n: int | None = None) -> tuple[Found, int]:
    """All frequent itemsets of a table, and its number of rows. df is read several times: cache or write it first."""
    n = df.count() if n is None else n
    found = mine_categorical(df, [f for f, k in spec.items() if k == "categorical"], n, cfg)
    if any(k == "continuous" for k in spec.values()):
        found += mine_mixed(df, spec, n, cfg)[0]
    return found, n


def to_table(spark, found: Found, n: int) -> DataFrame:
    """PANE_PATTERNS."""
    return spark.createDataFrame([(*p.head(), c, n, c / n if n else 0.0) for p, c in found], schema.PANE_PATTERNS)


def mine_fpgrowth(df: DataFrame, features: Sequence[str], cfg: Config) -> DataFrame:
    """(pattern_id, cnt) of categorical itemsets by Spark's FP-growth: the same sets as mine_categorical, any length up to max_level."""
    from pyspark.ml.fpm import FPGrowth

    cells = F.array_compact(F.array(*(F.when(F.col(f).isNotNull(), F.concat(F.lit(f"{f}="), F.col(f).cast("string"))) for f in sorted(features))))
    rows = df.select(cells.alias("items"))
    n = rows.count()
    if not n:
        return df.sparkSession.createDataFrame([], "pattern_id string, cnt bigint")
    model = FPGrowth(itemsCol="items", minSupport=cfg.min_support).fit(rows)
    kept = model.freqItemsets.where((F.size("items") <= cfg.max_level) & (F.col("freq") > cfg.min_support * n))
    return kept.select(F.array_join(F.array_sort("items"), " and ").alias("pattern_id"), F.col("freq").alias("cnt"))


def discretised(df: DataFrame, combos: Sequence[binning.Combo]) -> tuple[DataFrame, dict[str, dict[str, Item]]]:
    """df with each feature that has 1-D bins as a category, and what the categories mean."""
    out, meaning = df, {}
    for c in combos:
        if len(c.continuous) == 1 and not c.categorical:
            (x,) = c.continuous
            items = [binning.bin_items(c, r)[0] for r in c.bins]
            name = F.lit(None).cast("string")
            for i in items:
                name = F.when(i.holds(), F.lit(i.text())).otherwise(name)
            out = out.withColumn(x, name)
            meaning[x] = {i.text(): i for i in items}
    return out, meaning


def pairs(features: Sequence[str], size: int) -> list[tuple[str, ...]]:
    return list(combinations(sorted(features), size))

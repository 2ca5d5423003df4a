"""Supports of itemsets: of given ones by conditions, of all values by grouping sets; each in one scan."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from driftcontrast import schema
from driftcontrast.config import Config
from driftcontrast.plans.planner import batches
from driftcontrast.schema import ITEM, Pattern


def wide_counts(df: DataFrame, patterns: Sequence[Pattern], where: Column | None = None) -> DataFrame:
    """One row: n, and c0, c1, ... for the patterns; of the rows in where, if given."""
    here = F.lit(True) if where is None else where
    counts = [F.count_if(here & p.holds()).alias(f"c{k}") for k, p in enumerate(patterns)]
    return df.agg(F.count_if(here).alias("n"), *counts)


def count_patterns(df: DataFrame, patterns: Sequence[Pattern], groups: dict[str, Column] | None = None, size: int = 200) -> list[dict]:
    """Counts of patterns, whole or by group, in scans of at most size patterns each.

    A row becomes the numbers of the patterns that it holds, which are counted with partial aggregation: what is shuffled and
    what comes to the driver is one row of counts for each pattern, and generated code grows by one condition for each.
    """
    groups = groups or {"all": F.lit(True)}
    flags = [F.coalesce(c, F.lit(False)).alias(f"g{i}") for i, c in enumerate(groups.values())]
    counts = [F.count_if(f"g{i}").alias(f"c{i}") for i in range(len(groups))]
    out = [{"pattern": p} for p in patterns]
    for part in batches(range(len(patterns)), size):
        held = ", ".join(f"case when {patterns[k].sql()} then {k} end" for k in part)
        rows = df.select(F.expr(f"explode(array(-1, {held}))").alias("k"), *flags).where("k is not null").groupBy("k").agg(*counts).collect()
        found = {r["k"]: [r[f"c{i}"] for i in range(len(groups))] for r in rows}
        none = [0] * len(groups)
        for k in part:
            for i, g in enumerate(groups):
                out[k][f"n_{g}"], out[k][f"cnt_{g}"] = found.get(-1, none)[i], found.get(k, none)[i]
    return out


def support(df: DataFrame, patterns: Sequence[Pattern], size: int = 200) -> DataFrame:
    """PANE_PATTERNS of given patterns. An empty df has support 0."""
    rows = [(*r["pattern"].head(), r["cnt_all"], r["n_all"], r["cnt_all"] / r["n_all"] if r["n_all"] else 0.0) for r in count_patterns(df, patterns, size=size)]
    return df.sparkSession.createDataFrame(rows, schema.PANE_PATTERNS)


def group_support(df: DataFrame, patterns: Sequence[Pattern], group: Column | str) -> DataFrame:
    """(grp, n, pattern_id, cnt, support) of patterns in each group."""
    held = [F.count_if(p.holds()).alias(f"c{k}") for k, p in enumerate(patterns)]
    wide = df.groupBy((F.col(group) if isinstance(group, str) else group).alias("grp")).agg(F.count("*").alias("n"), *held)
    rows = F.explode(F.array(*(F.struct(F.lit(p.id).alias("pattern_id"), F.col(f"c{k}").alias("cnt")) for k, p in enumerate(patterns))))
    return wide.select("grp", "n", rows.alias("x")).select("grp", "n", "x.*").withColumn("support", F.col("cnt") / F.col("n"))


def count_combos(df: DataFrame, combos: Sequence[Sequence[str]], flags: dict[str, Column] | None = None) -> DataFrame:
    """PATTERN columns and cnt (or cnt_<flag> for each flag) of all value tuples of categorical combinations.

    One scan with grouping sets. Rows where a feature of the set is null have no item for it and do not count.
    """
    features = sorted({f for c in combos for f in c})
    flags = flags or {}
    clean = df.select(*(F.col(f).cast("string").alias(f) for f in features), *(F.coalesce(c, F.lit(False)).alias(f"_{n}") for n, c in flags.items()))
    counts = [F.count_if(f"_{n}").alias(f"cnt_{n}") for n in flags] or [F.count("*").alias("cnt")]
    sets = [[F.col(f) for f in sorted(c)] for c in combos]
    found = clean.groupingSets(sets, *features).agg(*counts, *(F.grouping(f).alias(f"_out_{f}") for f in features))
    whole = F.lit(True)
    for f in features:
        whole = whole & ((F.col(f"_out_{f}") == 1) | F.col(f).isNotNull())
    none = F.lit(None).cast("double")
    item = lambda f: F.struct(F.lit(f).alias("feature"), F.lit("categorical").alias("kind"), F.col(f).alias("value"), none.alias("lo"), none.alias("hi"))
    items = F.array_compact(F.array(*(F.when(F.col(f"_out_{f}") == 0, item(f)) for f in features)))
    rows = found.where(whole).select(items.cast(f"array<{ITEM}>").alias("items"), *(c for c in found.columns if c.startswith("cnt")))
    key = F.array_join(F.transform("items", lambda i: F.concat(i["feature"], F.lit("="), i["value"])), " and ")
    combo = F.array_join(F.transform("items", lambda i: i["feature"]), ",")
    counted = [c for c in rows.columns if c.startswith("cnt")]
    return rows.select(key.alias("pattern_id"), combo.alias("combo_id"), F.size("items").alias("level"), "items", *counted)


def count_melted(df: DataFrame, patterns: DataFrame, row_id: str) -> DataFrame:
    """(pattern_id, cnt) of very many patterns: rows are melted to items and joined with the patterns' items.

    patterns (PATTERN) are broadcast by their items only where Spark finds them small enough; else both sides shuffle.
    """
    wanted = patterns.select("pattern_id", "level", F.explode("items").alias("i")).select("pattern_id", "level", "i.*")
    features = [r.feature for r in wanted.select("feature").distinct().collect()]  # as many as there are features
    cells = F.explode(F.array(*(F.struct(F.lit(f).alias("feature"), F.col(f).cast("string").alias("v"), F.col(f).try_cast("double").alias("x")) for f in features)))
    melted = df.select(row_id, cells.alias("c")).select(row_id, "c.*")
    is_value = (F.col("kind") == "categorical") & (F.col("v") == F.col("value"))
    is_bin = (F.col("kind") == "continuous") & (F.col("x") > F.col("lo")) & (F.col("x") <= F.col("hi"))
    met = melted.join(wanted, "feature").where(is_value | is_bin).groupBy(row_id, "pattern_id", "level").agg(F.count("*").alias("k"))
    return met.where("k = level").groupBy("pattern_id").agg(F.count("*").alias("cnt"))


def pane_counts(df: DataFrame, patterns: Sequence[Pattern], pane: str = "pane_id") -> DataFrame:
    """(pane_id, n, pattern_id, cnt) for each pane."""
    return group_support(df, patterns, pane).select(F.col("grp").alias("pane_id"), "n", "pattern_id", "cnt")


def window_support(counts: DataFrame, panes: int) -> DataFrame:
    """counts (pane_id, n, pattern_id, cnt) with the support over the last panes: sums over sums, not a mean of ratios."""
    w = W.partitionBy("pattern_id").orderBy("pane_id").rowsBetween(-(panes - 1), 0)
    return counts.withColumn("window_support", F.sum("cnt").over(w) / F.sum("n").over(w))


def frequent(counted: DataFrame, n: int, cfg: Config) -> DataFrame:
    """PANE_PATTERNS above the least support."""
    rows = counted.withColumn("n", F.lit(n).cast("bigint")).withColumn("support", F.col("cnt") / F.lit(float(max(n, 1))))
    return rows.where(F.col("support") > F.lit(cfg.min_support)).select("pattern_id", "combo_id", "level", "items", "cnt", "n", "support")

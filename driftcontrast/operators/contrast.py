"""Contrasts: itemsets whose support in a sample differs from the population's, largely and significantly.

Exactly, on the rows of both sides; or from the store, the reservoir and the sample alone, without reading history.
"""

from __future__ import annotations

import re
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from driftcontrast import schema
from driftcontrast.config import Config
from driftcontrast.functions.expressions import render
from driftcontrast.functions.stats import chi2_2x2, chi2_critical, is_large, level_alpha
from driftcontrast.operators import binning, codes, mining, reservoir
from driftcontrast.operators.store import Stream
from driftcontrast.operators.support import count_patterns
from driftcontrast.schema import Pattern

DIRECTIONS = {"over": "diff > 0", "under": "diff < 0", "both": "true"}


def tested(counts: DataFrame, cfg: Config, source: Column | None = None) -> DataFrame:
    """CONTRAST of counts (PATTERN, n_sample, n_population, cnt_sample, cnt_population): both tests, nothing filtered.

    With cfg.bonferroni the critical value is that of the itemset's length, from how many of it are tested.
    """
    s = F.coalesce(F.try_divide(F.col("cnt_sample").cast("double"), F.col("n_sample").cast("double")), F.lit(0.0))
    p = F.coalesce(F.try_divide(F.col("cnt_population").cast("double"), F.col("n_population").cast("double")), F.lit(0.0))
    critical = F.lit(chi2_critical(cfg.alpha, 1))
    if cfg.bonferroni:
        per_level = {r["level"]: r["count"] for r in counts.groupBy("level").count().collect()}  # one row for each length
        alpha = None
        for level in sorted(per_level):
            alpha = level_alpha(cfg.alpha, level, per_level[level], alpha)
            critical = F.when(F.col("level") == level, F.lit(chi2_critical(alpha, 1))).otherwise(critical)
    out = counts.withColumns({"sup_sample": s, "sup_population": p})
    out = out.withColumn("diff", F.col("sup_sample") - F.col("sup_population"))
    out = out.withColumn("chi2", chi2_2x2(F.col("cnt_sample"), F.col("n_sample"), F.col("cnt_population"), F.col("n_population")))
    out = out.withColumns({"dof": F.lit(1), "critical": critical})
    out = out.withColumn("large", is_large(F.col("sup_sample"), F.col("sup_population"), cfg.delta))
    out = out.withColumn("significant", F.col("chi2") > F.col("critical"))
    out = out.withColumn("source", F.lit("exact") if source is None else source)
    return out.select(*(F.col(c).cast("double").alias(c) if c in NUMBERS else c for c in schema.CONTRAST_COLUMNS))


NUMBERS = ("n_sample", "n_population", "cnt_sample", "cnt_population")


def found(tests: DataFrame, direction: str = "over") -> DataFrame:
    """Only contrasts: more frequent in the sample, as published, or in the other direction, or both."""
    return tests.where("large and significant").where(DIRECTIONS[direction])


def referenced(predicate: str, columns: Sequence[str]) -> list[str]:
    """The columns that a predicate names: they define the sample, so they are no news about it."""
    bare = re.sub(r"'[^']*'", " ", predicate)
    names = {w.lower() for w in re.findall(r"[A-Za-z_]\w*", bare)}
    return [c for c in columns if c.lower() in names]


def contrast_exact(df: DataFrame, predicate: str, spec: dict[str, str], cfg: Config, versus: str = "rest", exclude: Sequence[str] | None = None, bins: Sequence[binning.Combo] | None = None) -> DataFrame:
    """CONTRAST of the rows in a predicate against the rest (or all): two scans for single items, and one for each further length.

    Continuous features are put into 1-D bins first (given, or fitted on all rows). Itemsets count where they are frequent
    on either side, and then each of their items is too, so longer ones are counted over the numbers of such items.
    """
    left = exclude if exclude is not None else referenced(predicate, list(spec))
    spec = {f: k for f, k in spec.items() if f not in left}
    marked = df.select(*spec, F.coalesce(F.expr(predicate), F.lit(False)).alias("_in")).persist()  # read by each length
    try:
        if bins is None:
            bins = binning.fit(marked, [binning.Combo((), (f,)) for f, k in spec.items() if k == "continuous"], cfg)
        binned = {c.continuous[0]: [binning.bin_items(c, r)[0] for r in c.bins] for c in bins if len(c.continuous) == 1 and not c.categorical and c.continuous[0] in spec}
        rest = versus == "rest"
        n_sample, n, singles = codes.count_numbers(marked, binned, "_in", max(1, cfg.expressions // 2))
        n_population = n - n_sample if rest else n
        least = (cfg.min_support * n_sample, cfg.min_support * n_population)
        other = lambda a, m: m - a if rest else m
        singles = [(i, a, m) for i, a, m in singles if a > least[0] or other(a, m) > least[1]]
        singles += codes.count_values(marked, [f for f, k in spec.items() if k == "categorical" and f not in binned], "_in", least, rest, cfg.batch)
        items: codes.Numbered = {f: [i for i, _, _ in singles if i.feature == f] for f in sorted({i.feature for i, _, _ in singles})}
        found_ = [(Pattern.of([i]), a, m) for i, a, m in singles]
        have = {(f,) for f in items}
        for level in range(2, cfg.max_level + 1):
            combos = [c for c in mining.pairs(list(items), level) if all(c[:k] + c[k + 1 :] in have for k in range(level))]
            new = codes.count_sets(marked, items, combos, "_in", least, rest, cfg.batch) if combos else []
            have = {tuple(i.feature for i in own) for own, _, _ in new}
            found_ += [(Pattern.of(own), a, m) for own, a, m in new]
    finally:
        marked.unpersist()
    rows = [(*p.head(), a, other(a, m)) for p, a, m in found_]
    counted = df.sparkSession.createDataFrame(rows, f"{schema.PATTERN}, cnt_sample bigint, cnt_population bigint")
    return tested(counted.withColumns({"n_sample": F.lit(n_sample), "n_population": F.lit(n_population)}), cfg)


# From the store


def population_size(sizes: DataFrame, window: int) -> DataFrame:
    """(population): panes of the window times their mean number of rows. sizes: pane_id, n_rows."""
    last = sizes.orderBy(F.desc("pane_id")).limit(window)
    return last.agg((F.avg("n_rows") * window).alias("population"))


def contrast_sample(spark: SparkSession, sample: DataFrame, state: Stream, cfg: Config, exclude: Sequence[str] = (), scaled: bool = True, within: bool = False) -> DataFrame:
    """CONTRAST of a sample against the window, without a scan of history.

    Known itemsets are counted on their stored bins and compared with their stored support. The sample's own frequent
    itemsets that the store does not know are estimated in the reservoir (their bins are those found on the sample).
    Chi-squared takes the population's size, or with scaled=False the reservoir's own for estimated ones. within: the
    sample's rows are rows of the window, so they are taken out of the population that they are compared with.
    """
    spec = {f: k for f, k in state.spec.items() if f not in exclude}
    sample = sample.select(*spec).cache()
    try:
        n = sample.count()
        population = state.population()
        known = [e for e in state.entries.values() if e.state == "active" and all(i.feature in spec for i in e.pattern.items)]
        counts = {r["pattern"].id: r["cnt_all"] for r in count_patterns(sample, [e.pattern for e in known], size=cfg.expressions)}
        rows = [(*e.pattern.head(), float(n), population, float(counts[e.pattern.id]), e.support * population, "store") for e in known]
        unknown = unknown_itemsets(sample, state, spec, n, cfg)
        held = state.sample.count() if state.sample is not None else 0
        estimates = reservoir.estimate(state.sample, [p for p, _ in unknown], cfg.expressions)
        size = population if scaled else float(held)
        rows += [(*p.head(), float(n), size, float(c), estimates[p.id] * size, "reservoir") for p, c in unknown]
    finally:
        sample.unpersist()
    if within:
        rows = [(*r[:5], max(0.0, r[5] - r[4]), r[6], min(max(0.0, r[5] - r[4]), max(0.0, r[7] - r[6])), r[8]) for r in rows]
    counted = spark.createDataFrame(rows, f"{schema.PATTERN}, n_sample double, n_population double, cnt_sample double, cnt_population double, source string")
    return tested(counted, cfg, F.col("source"))


def unknown_itemsets(sample: DataFrame, state: Stream, spec: dict[str, str], n: int, cfg: Config) -> mining.Found:
    """Frequent itemsets of the sample that the store has no answer for: new value tuples, and combinations without bins."""
    found_ = mining.mine_categorical(sample, [f for f, k in spec.items() if k == "categorical"], n, cfg)
    have = {e.pattern.combo_id for e in state.entries.values() if e.state == "active" and e.pattern.n_continuous}
    combos = [c for c in binning.combos_of(spec, cfg.max_level) if c.id not in have]
    if combos:
        found_ += mining.mine_mixed(sample, spec, n, cfg, combos)[0]
    return [(p, c) for p, c in found_ if not (p.id in state.entries and state.entries[p.id].state == "active")]


def contrast_where(spark: SparkSession, archive: DataFrame, predicate: str, state: Stream, cfg: Config, exclude: Sequence[str] | None = None) -> DataFrame:
    """The same for rows cut from the archive by a predicate; it is pushed to the scan."""
    left = exclude if exclude is not None else referenced(predicate, list(state.spec))
    return contrast_sample(spark, archive.where(predicate), state, cfg, left)


def contrast_pane(spark: SparkSession, pane: DataFrame, state: Stream, cfg: Config) -> DataFrame:
    """What a new pane shows against the store before it is folded in: the alert."""
    return found(contrast_sample(spark, pane, state, cfg), "over")


# Reports


def top_contrasts(contrasts: DataFrame, k: int = 25) -> DataFrame:
    """The k largest differences; ties by name."""
    return contrasts.withColumn("_d", F.round(F.abs("diff"), 9)).orderBy(F.desc("_d"), "pattern_id").limit(k).drop("_d")


def top_by_level(contrasts: DataFrame, k: int) -> DataFrame:
    w = W.partitionBy("level").orderBy(F.desc(F.round(F.abs("diff"), 9)), "pattern_id")
    return contrasts.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)


def printed(contrasts: DataFrame) -> DataFrame:
    return contrasts.select(render(F.col("items")).alias("contrast"), "sup_sample", "sup_population", "diff", "source")


def same_itemset(a: Pattern, b: Pattern) -> bool:
    return a.combo_id == b.combo_id and [i.value for i in a.items] == [i.value for i in b.items]

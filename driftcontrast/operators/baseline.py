"""Baselines: the batch contrast miner over known groups, the same once for each label, and whole-table mining."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from driftcontrast import schema
from driftcontrast.config import Config
from driftcontrast.functions.stats import chi2_critical, chi2_many, chi2_upper_bound, level_alpha
from driftcontrast.operators import binning, mining
from driftcontrast.operators.support import count_combos
from driftcontrast.schema import Item, Pattern


def group_counts(df: DataFrame, combos: Sequence[Sequence[str]], group: str, values: Sequence[str]) -> DataFrame:
    """PATTERN with a count for each group: cnt_0, cnt_1, ... in one scan."""
    return count_combos(df, combos, {str(k): F.col(group).cast("string") == v for k, v in enumerate(values)})


def judged(counted: DataFrame, sizes: Sequence[int], cfg: Config, alpha: float) -> DataFrame:
    """counted with supports, the tests and what each pruning rule says."""
    m = len(sizes)
    counts, ns = [F.col(f"cnt_{k}") for k in range(m)], [F.lit(float(n)) for n in sizes]
    sup = [F.coalesce(F.try_divide(c.cast("double"), n), F.lit(0.0)) for c, n in zip(counts, ns, strict=True)]
    total = sum(sizes)
    have = sum(counts[1:], counts[0])
    expected = [F.lit(n / total) * have for n in sizes] + [F.lit(n / total) * (F.lit(total) - have) for n in sizes]
    most, least = (F.greatest(*sup), F.least(*sup)) if m > 1 else (sup[0], sup[0])
    return counted.withColumns(
        {
            "diff": most - least,
            "chi2": chi2_many(counts, ns),
            "dof": F.lit(m - 1),
            "critical": F.lit(chi2_critical(alpha, m - 1)),
            "least_expected": F.least(*expected),
            "bound": chi2_upper_bound([c.cast("double") for c in counts], ns),
            "rare": most <= cfg.delta,
        }
    ).withColumns(
        {
            "few": F.col("least_expected") < cfg.min_expected,
            "hopeless": F.col("bound") <= F.col("critical"),
            "large": F.col("diff") > cfg.delta,
            "significant": F.col("chi2") > F.col("critical"),
        }
    )


def mine_contrasts(df: DataFrame, group: str, features: Sequence[str], cfg: Config) -> DataFrame:
    """Contrast sets over the values of a group column, level by level.

    A set is pruned, with all its supersets, if it is rare in every group, if a cell of its test expects too few rows, or if
    no superset can reach significance. What is left of a level decides which combinations the next one counts; it is
    metadata (sets above delta in a group are at most groups / delta for each combination).
    """
    spark = df.sparkSession
    rows = df.where(F.col(group).isNotNull()).groupBy(F.col(group).cast("string").alias("g")).count().orderBy("g").collect()  # one row for each group
    values, sizes = [r["g"] for r in rows], [r["count"] for r in rows]
    columns = "pattern_id string, combo_id string, level int, diff double, chi2 double, dof int, critical double, large boolean, significant boolean, supports array<double>"
    if len(values) < 2:
        return spark.createDataFrame([], columns)
    combos: list[tuple[str, ...]] = [(f,) for f in sorted(features) if f != group]
    alive: set[tuple] = set()
    alpha, out = None, []
    for level in range(1, cfg.max_level + 1):
        if not combos:
            break
        seen = []
        for part in mining.batches(combos, cfg.batch):
            seen += judged(group_counts(df, part, group, values), sizes, cfg, cfg.alpha).where("not rare").collect()
        if level > 1:
            seen = [r for r in seen if all(tuple(x for x in _key(r) if x != i) in alive for i in _key(r))]
        alpha = level_alpha(cfg.alpha, level, len(seen), alpha) if cfg.bonferroni else cfg.alpha
        critical = chi2_critical(alpha, len(values) - 1)
        alive = set()
        for r in seen:
            if r["few"]:
                continue
            if r["bound"] > critical:
                alive.add(_key(r))
            if r["large"] and r["chi2"] > critical:
                sup = [r[f"cnt_{k}"] / n if n else 0.0 for k, n in enumerate(sizes)]
                out.append((r["pattern_id"], r["combo_id"], level, r["diff"], r["chi2"], r["dof"], critical, True, True, sup))
        have = {tuple(f for f, _ in k) for k in alive}
        combos = [c for c in mining.pairs(features, level + 1) if group not in c and all(tuple(x for x in c if x != f) in have for f in c)] if level < cfg.max_level else []
    return spark.createDataFrame(out, columns)


def _key(row) -> tuple:
    return tuple((i["feature"], i["value"]) for i in row["items"])


def one_vs_rest(df: DataFrame, column: str, features: Sequence[str], cfg: Config) -> dict[str, DataFrame]:
    """One run over all rows for each value of a column: what a store saves."""
    values = [r[0] for r in df.select(F.col(column).cast("string")).distinct().where(f"{column} is not null").orderBy(column).collect()]
    marked = lambda v: df.withColumn("_group", F.when(F.col(column).cast("string") == v, "sample").otherwise("rest"))
    return {v: mine_contrasts(marked(v), "_group", [f for f in features if f != column], cfg) for v in values}


def whole_contrasts(df: DataFrame, predicate: str, spec: dict[str, str], cfg: Config) -> DataFrame:
    """The comparator of the accuracy tables: PATTERN, diff, chi2, dof, critical, supports of the sample and the rest.

    Adaptive bins of every combination are found on the whole table; then the batch miner's tests and prunings are put to
    categorical itemsets and to the category tuples in those bins, the sample against the rest. Itemsets count where they
    are frequent on either side.
    """
    spark = df.sparkSession
    names = [f for f, k in spec.items() if k == "categorical"]
    rows = df.select(*spec, F.coalesce(F.expr(predicate), F.lit(False)).alias("_in")).persist()  # read by each step
    try:
        sizes = list(rows.agg(F.count_if("_in"), F.count_if(~F.col("_in"))).first())
        fitted = binning.fit(rows, binning.combos_of(spec, cfg.max_level), cfg, sum(sizes))
        flags = {"0": F.col("_in"), "1": ~F.col("_in")}
        either = (F.col("cnt_0") > cfg.min_support * sizes[0]) | (F.col("cnt_1") > cfg.min_support * sizes[1])
        found = []
        for level in range(1, cfg.max_level + 1):
            for part in mining.batches(mining.pairs(names, level), cfg.batch):
                found += [(*Pattern.from_rows(r["items"]).head(), r["cnt_0"], r["cnt_1"]) for r in count_combos(rows, part, flags).where(either).collect()]
        for r in binning.bin_counts(rows, fitted, flags, cfg.batch).where(either).collect() if fitted else []:  # at most 2 / min_support for each
            c = fitted[r["k"]]
            if r["bin"] is not None:
                found.append((*binning.pattern_in(c, c.bins[r["bin"]], r["g"]).head(), r["cnt_0"], r["cnt_1"]))
    finally:
        rows.unpersist()
    counted = spark.createDataFrame(found, f"{schema.PATTERN}, cnt_0 bigint, cnt_1 bigint")
    tests = judged(counted, sizes, cfg, cfg.alpha) if all(sizes) else judged(counted.limit(0), [1, 1], cfg, cfg.alpha)
    kept = tests.where("not rare and not few and large and significant")
    supports = F.array(*(F.col(f"cnt_{k}") / F.lit(float(max(n, 1))) for k, n in enumerate(sizes)))
    return kept.select("pattern_id", "combo_id", "level", "items", "diff", "chi2", "dof", "critical", supports.alias("supports"))


def fixed_bins_table(df: DataFrame, features: Sequence[str], how: str, n: int) -> tuple[DataFrame, dict[str, dict[str, Item]]]:
    """df with features in bins of equal width or frequency, as the adaptive binner's rivals."""
    out, meaning = df, {}
    for x in features:
        edges = [float("-inf"), *binning.fixed_bins(df, x, how, n), float("inf")]
        items = [Item(x, None, a, b) for a, b in zip(edges, edges[1:], strict=False)]
        name = F.lit(None).cast("string")
        for i in items:
            name = F.when(i.holds(), F.lit(i.text())).otherwise(name)
        out = out.withColumn(x, name)
        meaning[x] = {i.text(): i for i in items}
    return out, meaning


def pattern_of(text: str) -> Pattern:
    """A categorical itemset from its name."""
    return Pattern.of(Item(*part.split("=", 1)) for part in text.split(" and "))

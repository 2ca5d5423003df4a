"""Measures of cost and accuracy."""

from __future__ import annotations

import statistics
from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from driftcontrast.functions.stats import wilcoxon_signed_rank
from driftcontrast.operators import boundary
from driftcontrast.schema import Pattern


def confusion(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(tp, fp, fn, precision, recall, f1) of two sets of pattern_id."""
    both = found.select("pattern_id", F.lit(1).alias("f")).join(truth.select("pattern_id", F.lit(1).alias("t")), "pattern_id", "full_outer")
    counts = both.agg(
        F.count_if(F.col("f").isNotNull() & F.col("t").isNotNull()).alias("tp"),
        F.count_if(F.col("t").isNull()).alias("fp"),
        F.count_if(F.col("f").isNull()).alias("fn"),
    )
    p, r = F.try_divide(F.col("tp"), F.col("tp") + F.col("fp")), F.try_divide(F.col("tp"), F.col("tp") + F.col("fn"))
    return counts.select("tp", "fp", "fn", p.alias("precision"), r.alias("recall"), F.try_divide(2 * p * r, p + r).alias("f1"))


def match_patterns(found: Sequence[Pattern], truth: Sequence[Pattern], ranges: dict[str, tuple[float, float]], threshold: float = 0.5) -> dict[str, int]:
    """Confusion where bins need not agree: same features and values, and boxes that overlap enough. Each counts once."""
    free = list(truth)
    tp = 0
    for p in found:
        for q in free:
            if p.combo_id == q.combo_id and boundary.values_of(p) == boundary.values_of(q):
                axes = [ranges[i.feature] for i in p.items if i.value is None]
                if not axes or boundary.ratio(boundary.clip(boundary.box_of(p), axes), boundary.clip(boundary.box_of(q), axes)) >= threshold:
                    free.remove(q)
                    tp += 1
                    break
    return {"tp": tp, "fp": len(found) - tp, "fn": len(free)}


def support_error(windowed: DataFrame, actual: DataFrame) -> DataFrame:
    """(mean_error, max_error) of the supports of patterns that both tables (pattern_id, support) hold."""
    met = windowed.select("pattern_id", F.col("support").alias("a")).join(actual.select("pattern_id", F.col("support").alias("b")), "pattern_id")
    return met.agg(F.avg(F.abs(F.col("a") - F.col("b"))).alias("mean_error"), F.max(F.abs(F.col("a") - F.col("b"))).alias("max_error"))


def pane_times(log: DataFrame) -> DataFrame:
    """(first_seconds, later_seconds, checked, skipped, mean_phi): the first pane's time, and means over the later ones."""
    first = F.min("pane_id").alias("p")
    met = log.crossJoin(F.broadcast(log.agg(first)))
    later = F.col("pane_id") > F.col("p")
    return met.agg(
        F.max(F.when(~later, F.col("seconds"))).alias("first_seconds"),
        F.avg(F.when(later, F.col("seconds"))).alias("later_seconds"),
        F.avg(F.when(later, F.col("n_checked"))).alias("checked"),
        F.avg(F.when(later, F.col("n_skipped"))).alias("skipped"),
        F.avg(F.when(later, F.col("mean_phi"))).alias("mean_phi"),
    )


def ablation_gap(full: DataFrame, sampled: DataFrame, k: int = 25) -> dict[str, float]:
    """The gap of support differences between two runs over the k largest contrasts of the first, and Wilcoxon's test of it.

    Contrasts are matched by features and category values, since bins shift a little; of several the nearest one counts.
    """
    top = full.withColumn("_d", F.abs("diff")).orderBy(F.desc("_d"), "pattern_id").limit(k)
    key = F.array_join(F.transform("items", lambda i: F.concat(i["feature"], F.lit("="), F.coalesce(i["value"], F.lit("*")))), " and ")
    a = top.select("pattern_id", key.alias("key"), F.col("diff").alias("d1"))
    b = sampled.select(key.alias("key"), F.col("diff").alias("d2"))
    near = a.join(b, "key").groupBy("pattern_id").agg(F.min_by("d2", F.abs(F.col("d1") - F.col("d2"))).alias("d2"), F.first("d1").alias("d1"))
    pairs = [(r.d1, r.d2) for r in near.collect()]  # at most k
    gaps = [abs(x - y) for x, y in pairs]
    test = wilcoxon_signed_rank([x - y for x, y in pairs])
    return {
        "pairs": len(pairs),
        "mean": statistics.fmean(gaps) if gaps else 0.0,
        "sd": statistics.stdev(gaps) if len(gaps) > 1 else 0.0,
        "w": test["w"],
        "p": test["p"],
    }


def store_size(store: DataFrame, reservoir: DataFrame | None) -> dict[str, int]:
    """Patterns held, by state, and rows of the reservoir."""
    out = {r["state"]: r["count"] for r in store.groupBy("state").count().collect()}  # two rows
    return {"active": out.get("active", 0), "candidate": out.get("candidate", 0), "reservoir_rows": reservoir.count() if reservoir is not None else 0}

"""The experiments: sweeps, accuracy against the whole table, sampling on and off, and the oven line's questions."""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from concurrent.futures import ThreadPoolExecutor
from typing import TypeVar

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftcontrast.config import Config
from driftcontrast.functions.udfs import register
from driftcontrast.operators import baseline, contrast, metrics, scoring
from driftcontrast.operators.store import Stream, run_stream
from driftcontrast.schema import Pattern
from driftcontrast.sources import simulate
from driftcontrast.sources.tables import panes_of
from driftcontrast.sources.workloads import WORKLOADS, Workload

T = TypeVar("T")


def held_panes(rows: DataFrame, w: Workload, panes: list[int] | None = None):
    """(pane_id, rows) in order, each cached until the next is asked for."""
    for p, df in panes_of(rows, panes):
        own = df.select(w.key, *w.spec).cache()
        try:
            yield p, own
        finally:
            own.unpersist()


def side_by_side(spark: SparkSession, work: Sequence[Callable[[], T]]) -> list[T]:
    """What each call gives. Their jobs are small, so they run at the same time and the machine does not wait for one's driver."""
    with ThreadPoolExecutor(max(1, len(work))) as pool:
        return [f.result() for f in [pool.submit(inheritable_thread_target(spark)(x)) for x in work]]


def feed(rows: DataFrame, w: Workload, cfg: Config, panes: list[int] | None = None, **how) -> Stream:
    """Panes in order into a store. Each pane is cached while it is worked on."""
    return run_stream(held_panes(rows, w, panes), w.spec, w.key, cfg, **how)


def sweep_support(spark: SparkSession, sf_dir: str, name: str, cfg: Config, supports=(0.05, 0.1, 0.2, 0.3)) -> dict[float, tuple[float, int, int]]:
    """Mean seconds for a pane, active itemsets and all held ones, by least support.

    A pane is read once and folded into a store of each support side by side, so the seconds are those of stores that
    share the machine: to be compared with each other.
    """
    w = WORKLOADS[name]
    rows, out = w.rows(spark, sf_dir).cache(), {}
    states = {s: Stream(w.spec, w.key, cfg.with_(min_support=s)) for s in supports}
    try:
        for p, pane in held_panes(rows, w):
            pane.count()  # so that it is cached once
            side_by_side(spark, [lambda state=state: state.pane(pane, p) for state in states.values()])
    finally:
        rows.unpersist()
    for s, state in states.items():
        seconds = [r[6] for r in state.log]
        out[s] = (sum(seconds) / max(1, len(seconds)), sum(e.state == "active" for e in state.entries.values()), len(state.entries))
    return out


def expose(spark: SparkSession, state: Stream, contrasts: DataFrame | None = None) -> None:
    """The store, the reservoir and contrasts as views for SQL, with the engine's SQL functions."""
    state.table(spark).createOrReplaceTempView("patterns")
    if state.sample is not None:
        state.sample.createOrReplaceTempView("reservoir")
    if contrasts is not None:
        contrasts.createOrReplaceTempView("contrasts")
    register(spark)


def ranges_of(df: DataFrame, spec: dict[str, str]) -> dict[str, tuple[float, float]]:
    names = [f for f, k in spec.items() if k == "continuous"]
    row = df.agg(*(x for f in names for x in (F.min(f).alias(f"a_{f}"), F.max(f).alias(f"b_{f}")))).first() if names else None
    return {f: (float(row[f"a_{f}"]), float(row[f"b_{f}"])) for f in names}


#: Stand-ins of the published data sets: the sample that is asked about, the longest itemsets, and whether the features that
#: define the sample are left out (where nothing else tells it apart, they are not). Wide tables (57 and 18 features) are compared
#: on single items; their pairs are for Config(max_level=2).
COMPARED = [("orders", "planted", 2, False), ("embeddings", "planted", 1, False), ("lineitem", "planted", 2, True), ("documents", "planted", 2, True), ("star", "planted", 1, True)]


def compare_with_whole(spark: SparkSession, sf_dir: str, name: str, sample: str, cfg: Config, leave_out: bool = True, sampling: bool = True, fed: tuple[DataFrame, Stream] | None = None) -> dict:
    """Seconds and contrasts from the store, and of the batch miner on the whole table on adaptive bins, which is the truth.

    fed: the stand-in's cached rows and their store, where they are there already; the rows are released.
    """
    w = WORKLOADS[name]
    rows = fed[0] if fed else w.rows(spark, sf_dir).cache()
    try:
        state = fed[1] if fed else feed_cached(rows, w, cfg, sampling)
        predicate = w.samples[sample]
        out = contrast.referenced(predicate, list(w.spec)) if leave_out else []
        t = time.time()
        tests = contrast.contrast_sample(spark, rows.where(predicate), state, cfg, out, within=True)
        got = contrast.found(tests, "both").select("items").collect()
        store_seconds = time.time() - t
        t = time.time()
        spec = {f: k for f, k in w.spec.items() if f not in out}
        truth = baseline.whole_contrasts(rows, predicate, spec, cfg).select("items").collect()
        whole_seconds = time.time() - t
        ours, theirs = ([Pattern.from_rows(r["items"]) for r in x] for x in (got, truth))
        match = metrics.match_patterns(ours, theirs, ranges_of(rows, spec))
    finally:
        rows.unpersist()
    return {"workload": name, "sample": sample, "store_seconds": store_seconds, "whole_seconds": whole_seconds} | match


def feed_cached(rows: DataFrame, w: Workload, cfg: Config, sampling: bool = True) -> Stream:
    rows.count()  # so that they are cached once
    return feed(rows, w, cfg, sampling=sampling)


def compare_all(spark: SparkSession, sf_dir: str, compared=COMPARED) -> list[dict]:
    """compare_with_whole of each stand-in. The stores are filled side by side; what is timed runs alone, one after another."""
    tables = [WORKLOADS[name].rows(spark, sf_dir).cache() for name, *_ in compared]
    try:
        states = side_by_side(spark, [lambda rows=rows, c=c: feed_cached(rows, WORKLOADS[c[0]], Config(max_level=c[2])) for rows, c in zip(tables, compared, strict=True)])
        return [compare_with_whole(spark, sf_dir, n, s, Config(max_level=level), out, fed=fed) for (n, s, level, out), fed in zip(compared, zip(tables, states, strict=True), strict=True)]
    finally:
        for rows in tables:
            rows.unpersist()


def sampling_ablation(spark: SparkSession, sf_dir: str, name: str, sample: str, cfg: Config, panes: list[int] | None = None) -> dict:
    """Seconds of the first and later panes with and without sampling, and the gap of the largest contrasts."""
    w = WORKLOADS[name]
    rows = w.rows(spark, sf_dir).cache()
    try:
        rows.count()
        runs = {on: feed(rows, w, cfg, panes, sampling=on, vote_probability=0.1 if on else 0.0) for on in (False, True)}
        out = contrast.referenced(w.samples[sample], list(w.spec))
        cut = rows.where(w.samples[sample])
        tests = {on: contrast.contrast_sample(spark, cut, s, cfg, out) for on, s in runs.items()}
        gap = metrics.ablation_gap(tests[False], tests[True])
        times = {on: metrics.pane_times(s.stats(spark)).first() for on, s in runs.items()}
    finally:
        rows.unpersist()
    return {
        "first_pane": times[False]["first_seconds"],
        "later_without": times[False]["later_seconds"],
        "later_with": times[True]["later_seconds"],
        "checked_with": times[True]["checked"],
        "mean_phi": times[True]["mean_phi"],
    } | {f"gap_{k}": v for k, v in gap.items()}


def oven_questions(spark: SparkSession, cfg: Config) -> dict[str, list]:
    """The three questions to the oven line: one oven, failed chips, and a batch that ran hotter by 2."""
    w = WORKLOADS["ovens"]
    rows = simulate.oven_stream(spark).cache()
    state = feed(rows, w, cfg)
    hot = simulate.oven_stream(spark, shift=2.0, shifted=7).where("pane_id = 7")
    asked = {"q1": (rows.where("oven = '1'"), ["oven"]), "q2": (rows.where("response = '1'"), ["response"]), "q3": (hot, [])}
    out = {}
    for q, (sample, leave) in asked.items():
        tests = contrast.contrast_sample(spark, sample, state, cfg.with_(max_level=1), leave).where("level = 1")
        out[q] = [tuple(r) for r in contrast.printed(contrast.found(tests, "both") if q != "q3" else tests).collect()]
    rows.unpersist()
    return out


def date_feature_lesson(spark: SparkSession, cfg: Config, downs: int = 10) -> tuple[float, float]:
    """Mean re-check probability of patterns with the date before and after users vote them down."""
    w = WORKLOADS["ovens"]
    spec = {**w.spec, "date": "categorical"}
    rows = simulate.oven_stream(spark)
    state = feed(rows, Workload(w.rows, w.key, spec, w.samples), cfg)
    before = scoring.with_scores(state.table(spark), None, cfg)
    dated = before.where("combo_id like '%date%'").select("pattern_id")
    votes = dated.crossJoin(spark.range(downs)).select(F.col("id").cast("string").alias("user_id"), "pattern_id", F.lit(-1).alias("vote"), F.current_timestamp().alias("at"))
    after = scoring.with_scores(state.table(spark), votes, cfg)
    mean = lambda s: s.where("combo_id like '%date%'").agg(F.avg("phi")).first()[0]
    return mean(before), mean(after)


def population_choice(spark: SparkSession, sf_dir: str, cfg: Config, predicate: str = "value > 100") -> dict[str, int]:
    """How many contrasts a sample shows against one pane, the window, and all of history."""
    w = WORKLOADS["events"]
    rows = w.rows(spark, sf_dir).cache()
    last = rows.agg(F.max("pane_id")).first()[0]
    out = {}
    for name, least in (("one_pane", last), ("window", last - cfg.window_panes + 1), ("all", 0)):
        part = rows.where(F.col("pane_id") >= least)
        out[name] = contrast.found(contrast.contrast_exact(part, predicate, w.spec, cfg), "both").count()
    rows.unpersist()
    return out

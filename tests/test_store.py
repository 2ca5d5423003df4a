import shutil

import pytest
from pyspark.sql import functions as F

from driftcontrast import experiments
from driftcontrast.config import Config
from driftcontrast.functions.expressions import running_support
from driftcontrast.operators import boundary, contrast, metrics, mining, reservoir, scoring, store, support
from driftcontrast.operators.store import Entry, Stream
from driftcontrast.schema import INF, VOTES, Item, Pattern
from driftcontrast.sources.workloads import Workload

SPEC = {"c": "categorical", "k": "categorical"}


def pane(spark, p, share, n=200):
    """share of the rows have c = new."""
    return spark.range(n).select((F.col("id") + p * n).alias("id"), F.when(F.col("id") < share * n, "new").otherwise("old").alias("c"), (F.col("id") % 4).cast("string").alias("k"))


def run(spark, shares, **how):
    cfg = how.pop("cfg", Config(window_panes=3, max_level=1, expired="exact"))
    return store.run_stream(((p, pane(spark, p, s)) for p, s in enumerate(shares)), SPEC, "id", cfg, **how)


def test_exact_supports_are_those_of_the_window(spark):
    shares = [0.2, 0.4, 0.3, 0.6, 0.5, 0.1]
    state = run(spark, shares, sampling=False)
    assert state.entries["c=new"].support == pytest.approx(sum(shares[-3:]) / 3)


def test_sliding_telescopes_to_the_window_mean():
    cfg, shares = Config(window_panes=3), [0.2, 0.4, 0.3, 0.6, 0.5, 0.1]
    s = shares[0]
    for k in range(1, len(shares)):
        s = store.slid(s, shares[k], shares[k - 3] if k >= 3 else 0.0, k + 1, cfg)
    assert s == pytest.approx(sum(shares[-3:]) / 3)


def test_running_support_is_the_mean():
    a = 0.0
    for k, x in enumerate([0.2, 0.6, 0.1], 1):
        a = running_support(a, x, k)
    assert a == pytest.approx(0.3)


def test_a_new_pattern_waits_and_is_promoted(spark):
    state = run(spark, [0.0, 0.0, 0.3, 0.3, 0.3], cfg=Config(window_panes=4, min_support=0.12, max_level=1), sampling=False)
    kinds = [(p, w) for p, w, i in state.changes if i == "c=new"]
    assert kinds[0] == (2, "added")
    assert (3, "promoted") in kinds or (4, "promoted") in kinds
    assert state.entries["c=new"].state == "active"


def test_a_pattern_of_one_pane_is_purged_and_an_old_one_retires(spark):
    once = run(spark, [0.0, 0.0, 0.0, 0.2, 0.0, 0.0, 0.0], cfg=Config(window_panes=5, min_support=0.1, max_level=1), sampling=False)
    assert "c=new" not in once.entries
    gone = run(spark, [0.5, 0.5, 0.0, 0.0, 0.0, 0.0], cfg=Config(window_panes=3, min_support=0.1, max_level=1, expired="exact"), sampling=False)
    assert "c=new" not in gone.entries and any(w == "retired" for _, w, _ in gone.changes)


def test_reservoir_is_bounded_and_fifo(spark):
    state = run(spark, [0.2] * 5, cfg=Config(window_panes=3, max_level=1))
    reservoir.check_bound(state.sample, 20, 3)
    assert sorted(r[0] for r in state.sample.select("pane_id").distinct().collect()) == [2, 3, 4]
    with pytest.raises(AssertionError):
        reservoir.check_bound(state.sample, 19, 3)


def test_draw_is_the_same_again(spark):
    df = pane(spark, 0, 0.5)
    a, b = (sorted(r.id for r in reservoir.draw(x, 15, "id").collect()) for x in (df, df.repartition(7)))
    assert a == b and len(a) == 15


def test_sampling_checks_fewer_patterns(spark):
    on, off = (run(spark, [0.2] * 6, sampling=s).stats(spark).where("pane_id > 0").agg(F.avg("n_checked"), F.avg("mean_phi")).first() for s in (True, False))
    assert on[0] < off[0] and 0.2 <= on[1] <= 0.8 and off[1] == 1.0


def test_one_plan_update_agrees_with_the_rules(spark):
    cfg = Config(window_panes=5, min_support=0.1)
    items = [Pattern.of([Item("c", v)]) for v in ("stays", "falls", "fresh")]
    old = Stream(SPEC, "id", cfg)
    for p, s in zip(items[:2], (0.4, 0.11), strict=True):
        old.entries[p.id] = Entry(p, "active", s, s, s, 0, 6, 5)
    old.sizes = {5: 100}
    seen = spark.createDataFrame([(*p.head(), s) for p, s in ((items[0], 0.5), (items[2], 0.9))], "pattern_id string, combo_id string, level int, items array<struct<feature: string, kind: string, value: string, lo: double, hi: double>>, support double")
    est = spark.createDataFrame([("c=stays", None, 0.3), ("c=falls", None, 0.2), ("c=fresh", 0.0, 0.0)], "pattern_id string, stored double, expired double")
    got = {r.pattern_id: r for r in store.update_categorical(old.table(spark), seen, est, 7, 6, cfg).collect()}
    assert got["c=stays"].support == pytest.approx(0.4 + (0.5 - 0.3) / 5)
    assert "c=falls" not in got
    assert (got["c=fresh"].support, got["c=fresh"].actual_support) == (pytest.approx(0.18), 0.9)


def test_versions_are_replaced_and_compared(spark, tmp_path):
    path = str(tmp_path / "store")
    a, b = run(spark, [0.2, 0.2]).table(spark), run(spark, [0.0, 0.0]).table(spark)
    store.commit(a, path, 1)
    store.commit(a, path, 1)
    store.commit(b, path, 2)
    assert store.load(spark, path, 1).count() == a.count()
    assert store.load(spark, path).count() == b.count()
    changes = {r.pattern_id: r.change for r in store.store_diff(a, b).collect()}
    assert changes["c=new"] == "retired"


def test_down_votes_hide_from_one_user_only(spark):
    table = run(spark, [0.2, 0.2]).table(spark)
    votes = spark.createDataFrame([("u", "c=new", -1, None), ("v", "c=new", 1, None)], VOTES).withColumn("at", F.current_timestamp())
    assert scoring.visible(table, votes, "u").count() == table.count() - 1
    assert scoring.visible(table, votes, "v").count() == table.count()


def test_votes_on_the_date_lower_its_chance(spark):
    before, after = experiments.date_feature_lesson(spark, Config(max_level=1))
    assert after < before


def test_bins_drift_or_stand_beside():
    old = [Pattern.of([Item("x", None, 0.0, 10.0)])]
    near, far = Pattern.of([Item("x", None, 1.0, 10.5)]), Pattern.of([Item("x", None, 9.0, 30.0)])
    ranges = {"x": (0.0, 40.0)}
    assert boundary.match(old, [near], ranges, 0.8) == ([(old[0], near)], [])
    assert boundary.match(old, [far], ranges, 0.8) == ([], [far])
    assert boundary.conforms([50, 50], 100, [0.5, 0.5], 500, 0.05)
    assert not boundary.conforms([90, 10], 100, [0.5, 0.5], 500, 0.05)


def test_bins_move_with_a_drifting_feature(spark):
    def rows(p):
        return spark.range(2000).select((F.col("id") + 2000 * p).alias("id"), (F.col("id") / 20 + (3.0 * p if p else 0)).alias("x"))

    state = store.run_stream(((p, rows(p)) for p in range(4)), {"x": "continuous"}, "id", Config(window_panes=3, max_level=1), sampling=False)
    assert any(w == "moved" for _, w, _ in state.changes) or any(w == "added" and p > 0 for p, w, _ in state.changes)
    assert all(0 <= e.support <= 1 for e in state.entries.values())


def test_contrast_from_the_store_reads_no_history(spark):
    rows = None
    for p in range(5):
        one = pane(spark, p, 0.2).withColumn("pane_id", F.lit(p).cast("bigint"))
        rows = one if rows is None else rows.unionByName(one)
    w = Workload(lambda s, d: rows, "id", SPEC, {})
    state = experiments.feed(rows, w, Config(max_level=2))
    sample = spark.range(300).select(F.when(F.col("id") < 200, "new").when(F.col("id") < 260, "unseen").otherwise("old").alias("c"), (F.col("id") % 4).cast("string").alias("k"))
    tests = contrast.contrast_sample(spark, sample, state, Config(max_level=2))
    got = {r.pattern_id: r for r in contrast.found(tests, "over").collect()}
    assert got["c=new"].sup_population == pytest.approx(0.2, abs=0.02) and got["c=new"].source == "store"
    assert got["c=unseen"].source == "reservoir" and got["c=unseen"].sup_population == 0
    assert "c=old" not in got and "c=old" in {r.pattern_id for r in contrast.found(tests, "under").collect()}
    assert state.population() == 5 * 200


def test_confusion_and_matching(spark):
    a, b = (spark.createDataFrame([(x,) for x in s], "pattern_id string") for s in ("abc", "bcde"))
    row = metrics.confusion(a, b).first()
    assert (row.tp, row.fp, row.fn) == (2, 1, 2)
    near, shifted = Pattern.of([Item("x", None, 0.0, 10.0)]), Pattern.of([Item("x", None, 1.0, INF)])
    assert metrics.match_patterns([near], [shifted], {"x": (0.0, 10.0)}) == {"tp": 1, "fp": 0, "fn": 0}


def test_window_support_is_a_ratio_of_sums(spark):
    counts = spark.createDataFrame([(0, 10, "p", 5), (1, 90, "p", 9)], "pane_id long, n long, pattern_id string, cnt long")
    assert support.window_support(counts, 2).where("pane_id = 1").first().window_support == pytest.approx(0.14)


def test_a_feature_without_values_in_the_first_pane_enters_later(spark):
    def rows(p):
        x = F.when(F.lit(p > 0), (F.col("id") % 100).cast("double"))
        return pane(spark, p, 0.5).withColumn("x", x)

    state = store.run_stream(((p, rows(p)) for p in range(3)), {"c": "categorical", "x": "continuous"}, "id", Config(window_panes=3))
    found = {e.pattern.combo_id for e in state.entries.values()}
    assert {"x", "c,x"} <= found


@pytest.mark.parametrize("draw", ["combination", "pattern"])
def test_draws_on_the_driver_are_those_of_the_plan(spark, draw):
    cfg = Config(window_panes=3, max_level=2, draw=draw)
    state = run(spark, [0.2, 0.3, 0.25], cfg=cfg)
    votes = spark.createDataFrame([("u", "c=new", -1, None), ("v", "k=1", 1, None), ("w", "k=1", 1, None)], VOTES)
    state.votes = votes
    for p in range(3, 9):
        table = scoring.choose(scoring.with_scores(state.table(spark), votes, cfg), p, cfg).collect()
        picks, mean = state.chosen(p)
        assert picks == {r.pattern_id for r in table if r.chosen}
        assert mean == pytest.approx(sum(r.phi for r in table) / len(table))


def test_the_reservoir_is_read_from_its_own_files(spark, tmp_path):
    """Five panes of a written population: no file of it is in the reservoir's plan, and it may even be gone."""
    path = str(tmp_path / "population")
    for p in range(5):
        pane(spark, p, 0.3).withColumn("pane_id", F.lit(p).cast("bigint")).write.mode("append").partitionBy("pane_id").parquet(path)
    rows = spark.read.parquet(path)
    state = experiments.feed(rows, Workload(lambda s, d: rows, "id", SPEC, {}), Config(max_level=2, window_panes=3))
    files = state.sample.inputFiles()
    assert files and not any("population" in f for f in files) and all("reservoir/pane_id=" in f for f in files)
    assert len(state.sample.inputFiles()) <= 5 and state.sample.count() == 3 * 20
    shutil.rmtree(path)
    spark.catalog.clearCache()
    sample = spark.range(300).select(F.when(F.col("id") < 200, "new").otherwise("unseen").alias("c"), F.lit("1").alias("k"))
    got = {r.pattern_id: r for r in contrast.contrast_sample(spark, sample, state, Config(max_level=2)).collect()}
    assert got["c=unseen"].source == "reservoir" and got["c=new"].source == "store"


def test_unknown_combinations_are_those_of_a_miner_run_anew(spark):
    """Whatever was drawn, what is found of combinations without an entry is what mining the pane finds of them."""

    def rows(p):
        x = F.when(F.lit(p > 1), (F.col("id") % 100).cast("double"))
        return pane(spark, p, 0.5).withColumns({"x": x, "late": F.when(F.lit(p > 1), (F.col("id") % 2).cast("string"))})

    spec = {"c": "categorical", "late": "categorical", "x": "continuous"}
    cfg = Config(window_panes=2, max_level=2, min_support=0.1)
    state = store.run_stream(((p, rows(p)) for p in range(3)), spec, "id", cfg)
    mined, n = mining.mine(rows(2), spec, cfg)
    want = {p.id: c / n for p, c in mined if "x" in p.combo_id or "late" in p.combo_id}
    got = {e.pattern.id: e.last_pane for e in state.entries.values() if "x" in e.pattern.combo_id or "late" in e.pattern.combo_id}
    assert got == want and want


def test_sampling_saves_scans(spark):
    """The patterns that are not drawn are neither counted nor binned."""
    counted = []
    real = store.count_patterns

    def note(df, patterns, *a, **k):
        counted.append(len(patterns))
        return real(df, patterns, *a, **k)

    store.count_patterns = note
    try:
        spec = {"k": "categorical", "x": "continuous", "y": "continuous"}
        rows = lambda p: spark.range(600).select((F.col("id") + 600 * p).alias("id"), (F.col("id") % 4).cast("string").alias("k"), (F.col("id") * 37 % 101).cast("double").alias("x"), (F.col("id") * 11 % 97).cast("double").alias("y"))
        totals = []
        for on in (True, False):
            counted.clear()
            store.run_stream(((p, rows(p)) for p in range(5)), spec, "id", Config(window_panes=3), sampling=on)
            totals.append(sum(counted))
    finally:
        store.count_patterns = real
    assert totals[0] < 0.8 * totals[1]

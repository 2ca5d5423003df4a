import random

import pytest
from pyspark.sql import functions as F

from driftcontrast.config import Config
from driftcontrast.operators import binning, cells
from driftcontrast.operators.binning import Combo, Region
from driftcontrast.plans.planner import physical_plan
from driftcontrast.schema import INF
from driftcontrast.sources import simulate


def test_merge_order_of_the_worked_example():
    """Four quadrants, two of them split again into pure parts that join their pure neighbours."""
    combo = Combo(("colour",), ("x", "y"))
    combo.ranges = [(0.0, 4.0), (0.0, 4.0)]
    q = [Region(k + 2, [b]) for k, b in enumerate([((-INF, 2.0), (-INF, 2.0)), ((2.0, INF), (-INF, 2.0)), ((-INF, 2.0), (2.0, INF)), ((2.0, INF), (2.0, INF))])]
    q[0].counts, q[3].counts = {"red": 400}, {"blue": 400}
    for r, cut, sides in ((q[1], 3.0, ("red", "blue")), (q[2], 1.0, ("red", "blue"))):
        r.cuts = (cut, 1.0 if r is q[1] else 3.0)
        r.children = binning.split_region(r, r.cuts, 10 * r.id)
        for k, c in enumerate(r.children):
            c.counts = {sides[k & 1]: 100}
        r.counts = {"red": 200, "blue": 200}
    combo.root = Region(1, [((-INF, INF), (-INF, INF))], {"red": 800, "blue": 800}, {}, (2.0, 2.0), q)
    bins = binning.merge_regions(combo, Config())
    assert sum(r.n for r in bins) == 1600
    assert all(len(r.counts) == 1 for r in bins)
    assert len(bins) < 10
    loose = binning.merge_regions(combo, Config(allow_nonbox=True))
    assert len(loose) <= len(bins)


def test_bins_find_the_temperature_of_failures_and_cover_all_rows(spark):
    rows = simulate.oven_stream(spark)
    c = binning.fit(rows, [Combo(("response",), ("temperature",))], Config())[0]
    assert sum(r.n for r in c.bins) == rows.count()
    edges = sorted(r.bounds[0][0] for r in c.bins)
    assert edges[0] == -INF and any(160 < e < 168 for e in edges)
    share = {r.bounds[0]: r.counts.get("1", 0) / r.n for r in c.bins}
    assert share[min(share)] == 0 and share[max(share)] > 0.8


def test_one_feature_alone_is_cut_once_at_its_median(spark):
    c = binning.fit(spark.range(1001).select(F.col("id").cast("double").alias("x")), [Combo((), ("x",))], Config())[0]
    assert [r.bounds[0] for r in c.bins] == [(-INF, 500.0), (500.0, INF)]


def test_two_features_alone_split_where_they_depend(spark):
    rng = random.Random(3)
    same = [(x := rng.random(), x + rng.random() / 20, rng.random()) for _ in range(2000)]
    df = spark.createDataFrame(same, "x double, y double, z double").cache()
    tied, free = binning.fit(df, [Combo((), ("x", "y")), Combo((), ("x", "z"))], Config())
    assert len(tied.root.leaves()) >= 4
    assert len(free.root.leaves()) == 1


def test_rows_with_nulls_or_nan_are_in_no_region(spark):
    df = spark.createDataFrame([(float(k), "a" if k % 2 else None) for k in range(100)] + [(float("nan"), "a"), (None, "a")], "x double, c string")
    c = binning.fit(df, [Combo(("c",), ("x",))], Config())[0]
    assert sum(r.n for r in c.bins) == 50


def test_empty_table(spark):
    c = binning.fit(spark.createDataFrame([], "x double, c string"), [Combo(("c",), ("x",)), Combo((), ("x",))], Config())
    assert all(sum(r.n for r in x.bins) == 0 for x in c)


@pytest.mark.parametrize("how", ["mean", "midpoint", "best_of_q"])
def test_other_cuts(spark, how):
    c = binning.fit(simulate.oven_stream(spark, batches=4), [Combo(("response",), ("temperature",))], Config(cut=how))[0]
    assert sum(r.n for r in c.bins) == 2400 and len(c.bins) > 1


def test_cells_are_near_to_the_exact_bins(spark):
    rows = simulate.oven_stream(spark)
    exact, near = (binning.fit(rows, [Combo(("response",), ("temperature",))], Config(cells=n))[0] for n in (0, 512))
    top = [max(r.bounds[0][0] for r in c.bins) for c in (exact, near)]
    assert abs(len(exact.bins) - len(near.bins)) <= 1 and abs(top[0] - top[1]) < 0.5
    assert sum(r.n for r in near.bins) == rows.count()


def tree(r):
    return (r.bounds, sorted(r.counts.items()), [tree(c) for c in r.children])


def test_cells_of_few_values_lose_nothing(spark):
    """Where each value has a cell, trees and bins are those of the exact way; nulls, NaN and several axes included."""
    rng = random.Random(5)
    rows = [(float(rng.randint(0, 30)), float(a := rng.randint(0, 12)), float(a + rng.randint(0, 3)), rng.choice("ab") if a < 6 else "c", rng.choice(["u", "v", None])) for _ in range(3000)]
    rows += [(float("nan"), 1.0, 2.0, "a", "u"), (None, None, 3.0, "b", None), (0.0, -0.0, 1.0, "a", "v")]
    df = spark.createDataFrame(rows, "x double, y double, z double, c string, e string").cache()
    spec = {"x": "continuous", "y": "continuous", "z": "continuous", "c": "categorical", "e": "categorical"}
    exact, near = ({c.id: c for c in binning.fit(df, binning.combos_of(spec, 2), Config(cells=n))} for n in (0, 128))
    assert exact.keys() == near.keys()
    for k, c in exact.items():
        assert tree(near[k].root) == tree(c.root), k
        assert [(r.boxes, r.counts) for r in near[k].bins] == [(r.boxes, r.counts) for r in c.bins], k


def test_four_continuous_features_make_a_combination(spark):
    df = spark.range(400).select(*((F.col("id") * p % 17).cast("double").alias(f"x{p}") for p in (1, 3, 5, 7)))
    spec = {f"x{p}": "continuous" for p in (1, 3, 5, 7)}
    for n in (0, 64):
        fitted = binning.fit(df, binning.combos_of(spec, 4), Config(cells=n, max_depth=1))
        assert max(len(c.continuous) for c in fitted) == 4 and all(sum(r.n for r in c.bins) == 400 for c in fitted)


def test_exact_medians_by_brackets(spark):
    rng = random.Random(8)
    rows = [(rng.gauss(0, 1), float(rng.randint(0, 3)), 5.0 if rng.random() < 0.6 else rng.random(), None, 1.0 if k % 2 else None) for k in range(4001)]
    df = spark.createDataFrame(rows, "a double, b double, c double, d double, e double").repartition(3).cache()
    want = {f: (lambda v: v[(len(v) - 1) // 2] if v else None)(sorted(r[k] for r in rows if r[k] is not None)) for k, f in enumerate("abcde")}
    for most in (1, 50, 1000, 10**6):
        got, _ = cells.exact_medians(df, list("abcde"), most)
        assert got == want, most


def test_plan_of_the_cells_shuffles_counts_only(spark):
    df = spark.range(1000).select((F.col("id") % 7).cast("double").alias("x"))
    plan = physical_plan(cells.with_cells(df, {"x": [1.0, 3.0]}, {"x": "_c"}).groupBy("_c").count())
    assert plan.index("partial_count") > 0 and "Python" not in plan


def test_purity_measures():
    sizes = {"a": 100, "b": 100}
    assert binning.purity({"a": 50}, sizes) == 1
    assert binning.purity({"a": 50, "b": 50}, sizes) == 0
    assert binning.purity({"a": 75, "b": 25}, sizes, "majority") == 0.75
    assert binning.purity({"a": 75, "b": 25}, sizes, "gini") == pytest.approx(0.625)

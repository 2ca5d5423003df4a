from pyspark.sql import functions as F

from driftcontrast.operators import support
from driftcontrast.plans import planner
from driftcontrast.schema import Item, Pattern
from driftcontrast.sources.tables import infer_features, read, sample_of
from driftcontrast.sources.workloads import WORKLOADS


def test_counting_stays_native_and_reads_only_its_columns(spark, small):
    df = support.wide_counts(read(spark, small, "events"), [Pattern.of([Item("event_type", "error")]), Pattern.of([Item("value", None, 10.0)])])
    assert not planner.uses_python(df)
    assert planner.read_columns(df) == [{"event_type", "value"}]
    combos = support.count_combos(WORKLOADS["orders"].rows(spark, small), [("o_orderpriority",), ("o_orderpriority", "c_mktsegment")])
    plan = planner.physical_plan(combos)
    assert not planner.uses_python(combos) and "CartesianProduct" not in plan and plan.count("Expand") == 1


def test_a_sample_is_cut_in_the_scan(spark, small):
    cut = sample_of(read(spark, small, "events"), "event_type = 'error' and value > 100").select("event_id")
    assert "EqualTo(event_type,error)" in planner.pushed_filters(cut)


def test_panes_are_pruned(spark, tmp_path):
    path = str(tmp_path / "p")
    spark.range(100).withColumn("pane_id", F.col("id") % 5).write.partitionBy("pane_id").parquet(path)
    assert "pane_id" in planner.pushed_filters(spark.read.parquet(path).where("pane_id = 3"))


def test_batches_are_even():
    costs = {f"c{k}": float(k) for k in range(1, 10)}
    parts = planner.plan_batches(costs, 3)
    loads = [sum(costs[c] for c in p) for p in parts]
    assert sorted(c for p in parts for c in p) == sorted(costs) and max(loads) - min(loads) <= 3


def test_features_are_told_by_type_and_domain(spark, small):
    got = infer_features(read(spark, small, "events"), max_categories=10, leave_out=["event_id", "props"])
    assert got == {"event_type": "categorical", "value": "continuous", "user_id": "continuous"}

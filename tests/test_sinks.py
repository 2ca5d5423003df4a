"""What is written for others: contrasts, votes, sizes of a store."""

from pyspark.sql import functions as F

from driftcontrast.config import Config
from driftcontrast.operators import metrics, mining, scoring
from driftcontrast.operators.contrast import contrast_exact
from driftcontrast.schema import VOTES
from driftcontrast.sources import tables


def rows(spark):
    return spark.range(400).select("id", F.when(F.col("id") < 150, "a").otherwise("b").alias("c"), (F.col("id") % 3).cast("string").alias("k"))


def test_contrasts_are_exported_and_read_again(spark, tmp_path):
    tests = contrast_exact(rows(spark), "id < 200", {"c": "categorical", "k": "categorical"}, Config(max_level=2))
    for kind in ("json", "parquet", "csv"):
        tables.export(tests, str(tmp_path / kind), kind)
        reader = spark.read.option("header", "true").option("inferSchema", "true")
        assert reader.format(kind).load(str(tmp_path / kind)).count() == tests.count() > 0


def test_votes_are_only_added(spark, tmp_path):
    path = str(tmp_path / "votes")
    for user, vote in (("u", 1), ("u", -1), ("v", 1)):
        scoring.record_vote(path, spark.createDataFrame([(user, "c=a", vote, None)], VOTES))
    (tally,) = scoring.tally(spark.read.parquet(path)).collect()
    assert (tally.pattern_id, tally.up, tally.down) == ("c=a", 2, 1)


def test_reservoir_panes_are_replaced_and_pruned(spark, tmp_path):
    path, cfg = str(tmp_path / "reservoir"), Config(window_panes=2)
    for p in (0, 1, 2, 2):
        tables.write_reservoir(rows(spark).limit(10).withColumn("pane_id", F.lit(p).cast("bigint")), path)
    kept = tables.read_reservoir(spark, path, 2, cfg)
    assert sorted((r.pane_id, r["count"]) for r in kept.groupBy("pane_id").count().collect()) == [(1, 10), (2, 10)]
    assert metrics.store_size(spark.createDataFrame([("active",), ("active",), ("candidate",)], "state string"), kept) == {"active": 2, "candidate": 1, "reservoir_rows": 20}


def test_frequent_sets_of_a_whole_table(spark):
    found, n = mining.mine(rows(spark), {"c": "categorical", "k": "categorical"}, Config(max_level=2))
    assert n == 400 and {p.id: c for p, c in found}["c=a"] == 150 and len(found) == 2 + 3 + 6

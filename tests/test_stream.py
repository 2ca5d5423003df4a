from pyspark.sql import functions as F

from driftcontrast import experiments
from driftcontrast.config import Config
from driftcontrast.sources.tables import day_index
from driftcontrast.sources.workloads import WORKLOADS, Workload
from driftcontrast.streaming import stream
from driftcontrast.streaming.stream import PaneFold
from driftcontrast.operators.store import Stream, load

SPEC = {"event_type": "categorical"}


def files(spark, path, days=6, late=False):
    rows = spark.read.parquet("/root/testdata/sf0.001/events.parquet").where(day_index("ts", "2024-01-01") < days)
    day = day_index("ts", "2024-01-01")
    order = [0, 2, 1, 3, 5, 4] if late else range(days)
    for d in order:
        rows.where(day == d).coalesce(1).write.mode("append").parquet(path)
    return rows


def test_stream_and_replay_make_the_same_store(spark, tmp_path):
    rows = files(spark, str(tmp_path / "in"))
    cfg = Config(max_level=1)
    sink = PaneFold(Stream(SPEC, "event_id", cfg), str(tmp_path / "staged"), str(tmp_path / "versions"), day_index("ts", "2024-01-01"), lateness=1, alerts=str(tmp_path / "alerts"), cfg=cfg)
    source = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    stream.start(source, sink, str(tmp_path / "checkpoint")).awaitTermination()
    sink.finish(spark)
    w = Workload(WORKLOADS["events"].rows, "event_id", SPEC, {})
    replay = experiments.feed(rows.withColumn("pane_id", day_index("ts", "2024-01-01")), w, cfg)
    got = {e.pattern.id: round(e.support, 9) for e in sink.state.entries.values()}
    assert got == {e.pattern.id: round(e.support, 9) for e in replay.entries.values()}
    assert load(spark, str(tmp_path / "versions")).count() == len(got)
    assert sink.late_rows == 0


def test_late_rows_are_counted_and_replays_do_no_harm(spark, tmp_path):
    rows = files(spark, str(tmp_path / "in"), late=True)
    cfg = Config(max_level=1)
    sink = PaneFold(Stream(SPEC, "event_id", cfg), str(tmp_path / "staged"), str(tmp_path / "versions"), day_index("ts", "2024-01-01"), cfg=cfg)
    for k, d in enumerate([0, 2, 1, 3, 5, 4]):
        part = rows.where(day_index("ts", "2024-01-01") == d)
        sink(part, k)
        sink(part, k)
    sink.finish(spark)
    assert sink.late_rows == rows.where(day_index("ts", "2024-01-01").isin(1, 4)).count()


def test_a_restart_takes_up_where_the_last_one_ended(spark, tmp_path):
    rows = files(spark, str(tmp_path / "in"), days=4)
    day = day_index("ts", "2024-01-01")

    def sink(name, cfg):
        return PaneFold(Stream(SPEC, "event_id", cfg), str(tmp_path / f"{name}-staged"), str(tmp_path / f"{name}-versions"), day, cfg=cfg)

    for expired in ("exact", "reservoir"):
        cfg = Config(max_level=1, window_panes=2, expired=expired)
        one = sink(f"one-{expired}", cfg).resume(spark)
        two = sink(f"two-{expired}", cfg)
        for k in range(4):
            two = sink(f"two-{expired}", cfg).resume(spark)  # a new process for each micro-batch
            for s in (one, two):
                s(rows.where(day == k), k)
        for s in (one, two):
            s.finish(spark)
        state = [{e.pattern.id: (e.state, e.support, e.days) for e in s.state.entries.values()} for s in (one, two)]
        assert state[0] == state[1] and state[0] and one.folded == two.folded == 3 and two.late_rows == 0
        assert one.state.sample.count() == two.state.sample.count() > 0


def test_watermark_needs_instants_and_drops_repeats(spark, tmp_path):
    rows = files(spark, str(tmp_path / "in"), days=3)
    again = stream.source(spark, str(tmp_path / "in"), rows.schema, "ts")
    twice = stream.deduplicated(again.union(again), "event_id", "ts", "10 days")
    q = twice.writeStream.format("memory").queryName("once").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("once").count() == rows.count()


def test_keyed_state_keeps_running_means(spark, tmp_path):
    path = str(tmp_path / "supports")
    spark.createDataFrame([("p", 0, 0.2), ("p", 1, 0.4), ("q", 0, 0.5)], "pattern_id string, pane_id long, support double").coalesce(1).write.parquet(path)
    source = spark.readStream.schema("pattern_id string, pane_id long, support double").parquet(path)
    q = stream.running_supports(source).writeStream.outputMode("update").format("memory").queryName("means").trigger(availableNow=True).start()
    q.awaitTermination()
    got = {r.pattern_id: (r.panes, round(r.support, 6)) for r in spark.table("means").collect()}
    assert got == {"p": (2, 0.3), "q": (1, 0.5)}


def test_batch_windows(spark):
    rows = spark.read.parquet("/root/testdata/sf0.001/events.parquet")
    assert stream.tumbling(rows, "ts").agg(F.sum("n")).first()[0] == rows.count()
    assert stream.sliding(rows, "ts").agg(F.sum("n")).first()[0] == 5 * rows.count()

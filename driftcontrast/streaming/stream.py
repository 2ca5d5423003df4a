"""The engine on Structured Streaming.

A pane is a stretch of event time; a micro-batch is not. Micro-batches are staged by pane, and a pane is folded into the
store once the highest time seen has passed its end by the allowed lateness. Rows for panes that were folded before are
late: they are counted and kept apart. Staging and commits overwrite their own partition, so a replayed micro-batch does
no harm.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from dataclasses import dataclass, field

import pandas as pd
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from driftcontrast import schema
from driftcontrast.config import Config
from driftcontrast.operators import contrast
from driftcontrast.operators.store import Stream, commit, load
from driftcontrast.shipping import ship


def source(spark: SparkSession, path: str, columns, time: str | None = None) -> DataFrame:
    """A stream of Parquet files. Zone-less times become instants, which watermarks ask for."""
    rows = spark.readStream.schema(columns).parquet(path)
    return rows.withColumn(time, F.col(time).cast("timestamp")) if time else rows


def deduplicated(rows: DataFrame, key: str, time: str, lateness: str) -> DataFrame:
    return rows.withWatermark(time, lateness).dropDuplicatesWithinWatermark([key])


def tumbling(rows: DataFrame, time: str, width: str = "1 day") -> DataFrame:
    """Rows in each pane. The same on a table and on a stream with a watermark."""
    return rows.groupBy(F.window(time, width).alias("w")).agg(F.count("*").alias("n"))


def sliding(rows: DataFrame, time: str, width: str = "5 days", step: str = "1 day") -> DataFrame:
    return rows.groupBy(F.window(time, width, step).alias("w")).agg(F.count("*").alias("n"))


def sessions(rows: DataFrame, key: str, time: str, gap: str = "6 hours") -> DataFrame:
    """Bursts: rows of a key with no longer gap between them."""
    return rows.groupBy(key, F.session_window(time, gap).alias("w")).agg(F.count("*").alias("n"))


@dataclass
class PaneFold:
    """A foreachBatch sink. state: the store so far; staging, versions and alerts are folders that all machines share."""

    state: Stream
    staging: str
    versions: str
    pane: Column
    lateness: int = 0  #: panes that must have begun after a pane before it is folded, beyond the next one
    alerts: str | None = None
    cfg: Config = field(default_factory=Config)
    folded: int | None = None
    newest: int | None = None
    late_rows: int = 0
    seen_batches: set[int] = field(default_factory=set)

    def resume(self, spark: SparkSession) -> PaneFold:
        """Takes up the newest version that was committed before, if there is one: store, reservoir, panes folded."""
        try:
            kept = spark.read.parquet(f"{self.versions}-state")
        except AnalysisException:  # nothing was folded yet
            return self
        last = kept.orderBy(F.desc("version")).first()  # one row for each pane that was folded
        self.state.restored(load(spark, self.versions, last["version"]), last["state"])
        self.folded, self.newest, self.late_rows = last["version"], last["version"], last["late_rows"]
        return self

    def __call__(self, rows: DataFrame, batch_id: int) -> None:
        if batch_id in self.seen_batches:
            return
        staged = rows.withColumn("pane_id", self.pane.cast("bigint")).where("pane_id is not null").withColumn("batch", F.lit(batch_id)).persist()
        try:
            folded = self.folded if self.folded is not None else -(1 << 62)
            late, top = staged.agg(F.count_if(F.col("pane_id") <= folded), F.max(F.when(F.col("pane_id") > folded, F.col("pane_id")))).first()
            self.late_rows += late
            staged.where(F.col("pane_id") > folded).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("pane_id", "batch").parquet(self.staging)
        finally:
            staged.unpersist()
        if top is not None:
            self.newest = top if self.newest is None else max(self.newest, top)
            self.fold(rows.sparkSession, self.newest - 1 - self.lateness)
        self.seen_batches.add(batch_id)

    def fold(self, spark: SparkSession, until: int) -> None:
        """Folds the complete panes up to one, in order."""
        if self.newest is None:
            return
        staged = spark.read.parquet(self.staging)
        least = self.folded if self.folded is not None else -(1 << 62)
        ready = [r[0] for r in staged.where((F.col("pane_id") > least) & (F.col("pane_id") <= until)).select("pane_id").distinct().orderBy("pane_id").collect()]
        for p in ready:
            own = staged.where(F.col("pane_id") == p).select(self.state.key, *self.state.spec).cache()
            if self.alerts and self.state.sizes:
                contrast.contrast_pane(spark, own, self.state, self.cfg).withColumn("pane_id", F.lit(p)).write.mode("overwrite").parquet(f"{self.alerts}/pane={p}")
            self.state.pane(own, p)
            own.unpersist()
            commit(self.state.table(spark), self.versions, p)
            # Last of all, so that a version without it was never finished and its pane is folded again.
            commit(spark.createDataFrame([(self.state.saved(), self.late_rows)], "state string, late_rows bigint"), f"{self.versions}-state", p)
        # Panes without a row are past as well: what comes for them now is late.
        self.folded = until if self.folded is None else max(self.folded, until)

    def finish(self, spark: SparkSession) -> None:
        """Folds what is left when a bounded stream has ended."""
        if self.newest is not None:
            self.fold(spark, self.newest)


def start(rows: DataFrame, sink: PaneFold, checkpoint: str) -> StreamingQuery:
    """Runs a stream of files into a sink until all that is there has been read."""
    return rows.writeStream.foreachBatch(sink).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


class RunningSupport(StatefulProcessor):
    """Keeps the mean support of each pattern over its panes as keyed state: (pattern_id, panes, support)."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.kept = handle.getValueState("support", "panes INT, mean DOUBLE")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        panes, mean = self.kept.get() if self.kept.exists() else (0, 0.0)
        for frame in rows:
            for s in frame.sort_values("pane_id")["support"]:
                panes += 1
                mean += (float(s) - mean) / panes
        self.kept.update((panes, mean))
        yield pd.DataFrame({"pattern_id": [key[0]], "panes": [panes], "support": [mean]})

    def close(self) -> None:
        pass


def running_supports(supports: DataFrame) -> DataFrame:
    """A stream of (pattern_id, pane_id, support) into running means; needs the RocksDB state store."""
    ship(supports.sparkSession)
    return supports.groupBy("pattern_id").transformWithStateInPandas(RunningSupport(), outputStructType="pattern_id string, panes int, support double", outputMode="Update", timeMode="None")


def describe(state: Stream) -> str:
    """A summary as JSON, for logs."""
    states = [e.state for e in state.entries.values()]
    return json.dumps({"panes": len(state.sizes), "active": states.count("active"), "candidate": states.count("candidate"), "columns": schema.CONTRAST_COLUMNS[:2]})

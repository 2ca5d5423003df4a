"""Reading tables and files, panes, features, and writing results."""

from __future__ import annotations

import uuid
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from driftcontrast.config import Config

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


#: Used only by sessions in one process (tests) that name no checkpoint folder.
OWN_SHARED = "file:///tmp/checkpoints/driftcontrast"


def shared_dir(spark: SparkSession, what: str) -> str:
    """A new path in the folder that driver and executors share: spark.checkpoint.dir. A cluster must name one."""
    top = spark.conf.get("spark.checkpoint.dir", None)
    if not top and not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir is not set: driver and executors need a folder that they share")
    return f"{(top or OWN_SHARED).rstrip('/')}/{what}-{uuid.uuid4().hex}"


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_files(spark: SparkSession, path: str, kind: str, schema: str | T.StructType | None = None, **options) -> DataFrame:
    """CSV, JSON, ORC or Parquet. CSV and JSON need a schema, so that no pass is spent on guessing one."""
    if kind in ("csv", "json") and schema is None:
        raise ValueError(f"{kind} needs a schema")
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def register_views(spark: SparkSession, sf_dir: str) -> None:
    for name in TABLES:
        read(spark, sf_dir, name).createOrReplaceTempView(name)


def sample_of(df: DataFrame, predicate: str) -> DataFrame:
    """The rows of a user's sample: filter and pruning reach the scan."""
    return df.where(predicate)


def day_index(ts: str | Column, origin: str) -> Column:
    """Days since a date: the pane of an event."""
    return F.datediff(F.col(ts) if isinstance(ts, str) else ts, F.lit(origin).cast("date")).cast("bigint")


def with_panes(df: DataFrame, pane: Column) -> DataFrame:
    return df.withColumn("pane_id", pane.cast("bigint"))


def random_panes(df: DataFrame, key: str, n: int = 5, hashed: bool = True) -> DataFrame:
    """A static table cut into n panes at random; hashed=False cuts by the key's remainder, as SQL can."""
    return with_panes(df, F.pmod(F.xxhash64(key) if hashed else F.col(key), F.lit(n)))


def panes_of(df: DataFrame, ids: Sequence[int] | None = None):
    """(pane_id, rows) in order. Each is a filter on the pane column, so a table partitioned by it is pruned."""
    if ids is None:
        ids = [r[0] for r in df.select("pane_id").where("pane_id is not null").distinct().orderBy("pane_id").collect()]  # one row for each pane
    for p in ids:
        yield p, df.where(F.col("pane_id") == p)


def infer_features(df: DataFrame, max_categories: int = 50, leave_out: Sequence[str] = ()) -> dict[str, str]:
    """Kinds of features: strings, booleans and small-domain integers are categorical, other numbers continuous.

    Columns of one value or of too many strings are left out, and so are dates and nested types.
    """
    names = [f.name for f in df.schema.fields if f.name not in leave_out and isinstance(f.dataType, T.StringType | T.BooleanType | T.NumericType)]
    seen = df.agg(*(F.approx_count_distinct(c).alias(c) for c in names)).first() if names else {}
    out = {}
    for c in names:
        kind = df.schema[c].dataType
        if isinstance(kind, T.StringType | T.BooleanType):
            if 1 < seen[c] <= max_categories:
                out[c] = "categorical"
        elif isinstance(kind, T.IntegralType) and seen[c] <= max_categories:
            if seen[c] > 1:
                out[c] = "categorical"
        elif seen[c] > 1:
            out[c] = "continuous"
    return out


def write_reservoir(rows: DataFrame, path: str) -> None:
    """Replaces the panes that rows hold, and no others."""
    rows.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("pane_id").parquet(path)


def read_reservoir(spark: SparkSession, path: str, pane_id: int, cfg: Config, schema: T.StructType | None = None) -> DataFrame:
    """The window's panes only: partitions are pruned. schema: of the rows, so that none is guessed."""
    reader = spark.read.schema(schema) if schema is not None else spark.read
    rows = reader.parquet(path)
    return rows.withColumn("pane_id", F.col("pane_id").cast("bigint")).where((F.col("pane_id") > pane_id - cfg.window_panes) & (F.col("pane_id") <= pane_id))


def export(contrasts: DataFrame, path: str, kind: str = "json") -> None:
    """Contrasts for other tools. CSV takes flat columns, so itemsets go as their names."""
    flat = contrasts.drop("items") if kind == "csv" else contrasts
    flat.write.mode("append").format(kind).option("header", "true").save(path)

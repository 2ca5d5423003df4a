"""What the operators share: reading tables, the shared folder, and Arrow maps that add columns to rows."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from driftcontrast.shipping import ship as send
from driftcontrast.sources.tables import shared_dir


#: Bytes of text that one step in Python holds at a time. A longer text is one step of its own.
STEP_BYTES = 1 << 20


#: Bytes of an Arrow batch on its way to a worker: with the default of 64 MB, two tasks hold several hundred MB.
BATCH_BYTES = 8 << 20


def ship(spark: SparkSession) -> None:
    """Sends the package to the executors and bounds the batches that they exchange with their workers."""
    send(spark)
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def written(df: DataFrame, what: str) -> DataFrame:
    """df as a Parquet table in the shared folder: cuts lineage, survives lost executors."""
    path = shared_dir(df.sparkSession, what)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def held_out() -> Column:
    """The fold that no model learns from: a fifth of the documents, by a checksum of doc_id. Null doc_ids are in it."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, F.lit(True))


def some(df: DataFrame, rows: int, key: str, seed: int) -> DataFrame:
    """At most rows of df, chosen by a hash of a key over the whole table.

    A share of a little more than is wanted is filtered first, so that no task sends more than its part to the driver.
    """
    n = df.count()
    share = min(1.0, 1.25 * rows / max(1, n) + 50 / max(1, n))
    place = F.pmod(F.xxhash64(key, F.lit(seed)), F.lit(1 << 40))
    return df.withColumn("_place", place).where(F.col("_place") < int(share * (1 << 40))).orderBy("_place", key).limit(rows).drop("_place")


def steps(batch: pa.RecordBatch, column: str, limit: int = STEP_BYTES) -> Iterator[pa.RecordBatch]:
    """Cuts a batch so that each part holds at most limit bytes of a string or binary column (or one row)."""
    sizes = pc.binary_length(batch.column(column)).to_pylist()
    at = held = 0
    for i, n in enumerate(sizes):
        if i > at and held + (n or 0) > limit:
            yield batch.slice(at, i - at)
            at, held = i, 0
        held += n or 0
    if at < len(sizes):
        yield batch.slice(at)


def octets(batch: pa.RecordBatch, column: str) -> list[bytes | None]:
    """A string column as UTF-8 bytes, without decoding it."""
    return batch.column(column).cast(pa.binary()).to_pylist()


_LIBC = ctypes.CDLL(None)


def tidy() -> None:
    """Gives freed memory back to the system: workers are kept from task to task, and an executor counts what they hold."""
    pa.default_memory_pool().release_unused()
    if hasattr(_LIBC, "malloc_trim"):
        _LIBC.malloc_trim(0)


def add_columns(
    df: DataFrame,
    make: Callable[[], Callable[[pa.RecordBatch], list]],
    fields: list[T.StructField],
    by: str = "text",
    drop: tuple[str, ...] = (),
    limit: int = STEP_BYTES,
) -> DataFrame:
    """df with new columns made from Arrow batches; a column of df with a new column's name gives way to it.

    make runs once in each task and returns the function from a batch to the new columns, in the order of fields.
    """
    new = {f.name for f in fields}
    keep = [c for c in df.columns if c not in new and c not in drop]
    schema = T.StructType([df.schema[c] for c in keep] + fields)
    kinds = [to_arrow_type(f.dataType) for f in fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        for batch in batches:
            for part in steps(batch, by, limit):
                made = [pa.array(v, k) for v, k in zip(work(part), kinds, strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(c) for c in keep] + made, schema.names)
            tidy()

    ship(df.sparkSession)
    return df.mapInArrow(run, schema)


def field(name: str, kind: str) -> T.StructField:
    return T.StructField(name, KINDS[kind])


KINDS = {
    "long": T.LongType(),
    "int": T.IntegerType(),
    "double": T.DoubleType(),
    "string": T.StringType(),
    "binary": T.BinaryType(),
    "boolean": T.BooleanType(),
    "longs": T.ArrayType(T.LongType()),
    "doubles": T.ArrayType(T.DoubleType()),
    "ints": T.ArrayType(T.IntegerType()),
    "strings": T.ArrayType(T.StringType()),
}

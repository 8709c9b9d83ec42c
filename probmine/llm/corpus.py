"""Reading tables, writing intermediate tables to the shared folder, and Arrow batch helpers."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Text bytes of the slices in which a Python kernel works; a longer text is a slice of its own.
SLICE_BYTES = 1 << 20


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/labels.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that the driver and all executors share; one of our own only on a single machine where none is named."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="probmine-"))
        named = spark.sparkContext.getCheckpointDir()
    return named.rstrip("/")


#: Drops a job's shuffle files when it ends; a session setting.
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write df as Parquet to the shared folder and read it back: cuts lineage, survives lost executors.

    The job's shuffle files go when it ends, as nothing reads them again.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/probmine/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(_CLEANUP, "false")
    spark.conf.set(_CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(_CLEANUP, before)
    back = spark.read.schema(df.schema).parquet(path)
    back._stored_at = path
    return back


def discard(*tables: DataFrame) -> None:
    """Delete tables that `stored` returned, once all that was made from them is stored itself."""
    for table in tables:
        spark = table.sparkSession
        path = spark._jvm.org.apache.hadoop.fs.Path(table._stored_at)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


#: Bytes of a partition's table that a shuffled hash join may hold.
HASHED_BYTES = 64 << 20


def hashed(table: DataFrame, row_bytes: int) -> DataFrame:
    """A stored table of distinct keys, to be hashed by a join if a shuffle partition's share of it is small; else the join sorts."""
    parts = int(table.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return table.hint("shuffle_hash") if table.count() * row_bytes <= HASHED_BYTES * parts else table


def held_out(doc_id: str, modulus: int):
    """True where crc32 of the id's decimal text leaves no remainder; a null id counts as the empty text."""
    return (F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % modulus) == 0


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of a string column end to end and its n + 1 offsets; null is empty."""
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    bounds = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8)[bounds[0] : bounds[-1]] if data is not None else np.zeros(0, np.uint8)
    return raw, bounds - bounds[0]


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Batches cut so that each slice has at most `limit` bytes of text, or one row."""
    for batch in batches:
        at = batch.schema.get_field_index(column)
        _, bounds = text_bytes(batch.column(at))
        low, n = 0, batch.num_rows
        while low < n:
            high = int(np.searchsorted(bounds, bounds[low] + limit, side="right")) - 1
            high = min(n, max(high, low + 1))
            yield batch.slice(low, high - low)
            low = high

"""Intermediate tables in the folder that the driver and the executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def folder(spark: SparkSession) -> str:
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
    """Write and read back: cuts lineage and survives lost executors. The job's shuffle files go when it ends."""
    spark = df.sparkSession
    path = f"{folder(spark)}/probmine/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(_CLEANUP, "false")
    spark.conf.set(_CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(_CLEANUP, before)
    back = spark.read.schema(df.schema).parquet(path)
    back._stored_at = path
    return back


def once(df: DataFrame, name: str) -> DataFrame:
    """df itself if `stored` returned it, else stored: for what several steps read."""
    return df if hasattr(df, "_stored_at") else stored(df, name)

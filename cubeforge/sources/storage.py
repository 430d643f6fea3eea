"""Where results that outlive a plan are written: a folder that the driver and all executors share."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir where it is set. Else a local master gets a temporary folder; on a cluster that would be no shared place."""
    place = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not place:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        place = tempfile.mkdtemp(prefix="cubeforge-")
        spark.sparkContext.setCheckpointDir(place)
    return place


def place_for(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/cubeforge-{label}-{uuid.uuid4().hex}"


def written(df: DataFrame, label: str, *partition_by: str) -> DataFrame:
    """The rows written as Parquet and read again with the same schema."""
    place = place_for(df.sparkSession, label)
    df.write.partitionBy(*partition_by).parquet(place)
    return df.sparkSession.read.schema(df.schema).parquet(place)


def stored(df: DataFrame, label: str) -> DataFrame:
    """Write a result once into the shared folder and read it back: lineage ends and a lost executor costs no recomputation."""
    spark = df.sparkSession
    place = place_for(spark, label)
    df.write.parquet(place)
    # The driver's collector is what lets Spark delete the shuffle files of the finished job.
    spark._jvm.System.gc()
    out = spark.read.schema(df.schema).parquet(place)
    out.stored_at = place
    return out


def discard(*tables: DataFrame) -> None:
    """Delete stored tables that nothing reads any more."""
    for t in tables:
        spark, place = t.sparkSession, getattr(t, "stored_at", None)
        if place:
            path = spark._jvm.org.apache.hadoop.fs.Path(place)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


@contextmanager
def arrow_rows(spark: SparkSession, rows: int) -> Iterator[None]:
    """Jobs run inside send at most so many rows to a Python worker in one batch; it bounds what the JVM and the worker buffer, not what is read."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(min(rows, int(before)) if int(before) > 0 else rows))
    try:
        yield
    finally:
        spark.conf.set(key, before)

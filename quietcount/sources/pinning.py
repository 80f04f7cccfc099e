"""The folder that driver and executors share, and intermediate tables in it."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """What the session names as its checkpoint folder.

    Where it names none, a temporary folder serves on a local master (tests); on a cluster that is an error, as
    executors wouldn't see it.
    """
    place = spark.conf.get("spark.checkpoint.dir", None)
    context = spark.sparkContext._jsc.sc()
    if not context.getCheckpointDir().isDefined():
        if not place and not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(place or tempfile.mkdtemp(prefix="quietcount-"))
    return place or context.getCheckpointDir().get()


def pinned(df: DataFrame) -> DataFrame:
    """Write a frame as a Parquet table in the shared folder and read it again.

    Cuts lineage in a way that survives lost executors, and makes later readers agree on one set of rows.  The shuffle
    files of the write go with it, as nothing reads them again.  The table is deleted by `unpin`, or when the
    driver's JVM ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/quietcount-{uuid.uuid4().hex}"
    before = spark.conf.get(_CLEANUP, None)
    spark.conf.set(_CLEANUP, "true")
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        if before is None:
            spark.conf.unset(_CLEANUP)
        else:
            spark.conf.set(_CLEANUP, before)
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(place)
    out = spark.read.schema(df.schema).parquet(path)
    out.pinned_at = path
    return out


def unpin(*frames: DataFrame) -> None:
    """Delete pinned tables that no later plan reads."""
    for frame in frames:
        spark = frame.sparkSession
        place = spark._jvm.org.apache.hadoop.fs.Path(frame.pinned_at)
        place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)

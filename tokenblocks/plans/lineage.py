"""Cutting lineage by files in the folder that the session names, so that a lost executor costs no recomputation."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession


def forget_at_exit(spark: SparkSession, path: str) -> None:
    """Lets the driver's file system delete a folder that this library made when the application ends."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(where)


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors see. A local session may do without a name for it; a cluster may not."""
    named, now = spark.conf.get("spark.checkpoint.dir", None), spark.sparkContext.getCheckpointDir()
    if not named and not now and spark.sparkContext.master.split("[")[0] != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that all executors see")
    named = named or now or "file://" + tempfile.mkdtemp(prefix="tokenblocks-")
    if not now:
        spark.sparkContext.setCheckpointDir(named)
        forget_at_exit(spark, spark.sparkContext.getCheckpointDir())
    return named.rstrip("/")


def pin(df: DataFrame) -> DataFrame:
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)

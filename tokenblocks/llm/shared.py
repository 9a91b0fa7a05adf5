"""What the corpus operators share: the shared folder, cutting lineage, row ids and ids of components."""

from __future__ import annotations

import contextlib
import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def forget_at_exit(spark: SparkSession, path: str) -> None:
    """Lets the driver's file system delete a folder that this library made when the application ends."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(where)


def delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors see, as spark.checkpoint.dir names it. Where it is unset, a local session takes a
    temporary one; a cluster's executors wouldn't see that, so there it is an error. Checkpoints go at exit."""
    named, now = spark.conf.get("spark.checkpoint.dir", None), spark.sparkContext.getCheckpointDir()
    if not named and not now and spark.sparkContext.master.split("[")[0] != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that all executors see")
    named = named or now or "file://" + tempfile.mkdtemp(prefix="tokenblocks-")
    if not now:
        spark.sparkContext.setCheckpointDir(named)
        forget_at_exit(spark, spark.sparkContext.getCheckpointDir())
    return named


def pin(df: DataFrame) -> DataFrame:
    """The same rows, read from files in the shared folder: later reads neither recompute nor depend on an executor."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame) -> DataFrame:
    """The same rows as a compressed table in the shared folder, deleted at exit: smaller than a checkpoint where there is text."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/table-{uuid.uuid4()}"
    forget_at_exit(spark, path)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def fresh(df: DataFrame, name: str) -> str:
    """A column name that df doesn't use yet."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def with_row_id(df: DataFrame) -> tuple[DataFrame, str]:
    """df with an id of each row: partition and place. A scan of files gives the same ids each time it runs."""
    name = fresh(df, "__row")
    return df.withColumn(name, F.monotonically_increasing_id()), name


def tidied(run: Callable) -> Callable:
    """A function for mapInArrow that hands freed memory back when its task ends: workers are used again and again."""

    def inner(batches: Iterator) -> Iterator:
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            with contextlib.suppress(OSError, AttributeError):  # glibc only
                ctypes.CDLL(None).malloc_trim(0)

    return inner


def without_rows(numbered: DataFrame, row: str, gone: DataFrame, most: int = 200_000) -> DataFrame:
    """numbered without the rows listed in gone: by broadcast up to a counted number of them, else by a shuffle."""
    gone = pin(gone)
    return numbered.join(F.broadcast(gone) if gone.count() <= most else gone, row, "left_anti")


def text_of(col: str) -> Column:
    return F.coalesce(F.col(f"`{col}`").cast("string"), F.lit(""))


def connected_components(edges: DataFrame) -> DataFrame:
    """Edges (a, b) of long nodes -> (node, root), the smallest node of each component, for nodes that have an edge.

    Alternating star contraction: every round links a node's larger neighbours, then its smaller ones, to the least
    of them. Only minima per node are aggregated and each round is written to the shared folder, so that a hub with
    a third of all edges is a join that Spark may split and never a list. Self loops and repeated edges are harmless.
    """
    oriented = edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    now = pin(oriented)
    seen = None
    while True:
        both = now.union(now.select("b", "a"))
        least = both.groupBy(F.col("a").alias("u")).agg(F.min("b").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, F.col("a") == F.col("u")).where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy(F.col("a").alias("u")).agg(F.min("b").alias("m"))
        small = large.join(low, F.col("a") == F.col("u")).where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        now = pin(small.union(low).distinct())
        state = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if state == seen:
            return now.select(F.col("a").alias("node"), F.col("b").alias("root")).union(now.select("b", "b").distinct())
        seen = state

"""Streams of records into blocks: by event time, by sessions, by count, and into an archive."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import DataStreamWriter, StatefulProcessor, StatefulProcessorHandle

from ..sources import archive


def tumbling_blocks(df: DataFrame, ts: str, window: str = "1 hour", watermark: str = "1 hour") -> DataFrame:
    """Rows per block, a block being a window of event time."""
    return df.withWatermark(ts, watermark).groupBy(F.window(ts, window).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("block"), "n")


def sliding_blocks(df: DataFrame, ts: str, window: str, slide: str, watermark: str = "1 hour") -> DataFrame:
    return df.withWatermark(ts, watermark).groupBy(F.window(ts, window, slide).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("block"), "n")


def session_blocks(df: DataFrame, ts: str, key: str, gap: str = "30 minutes", watermark: str = "1 hour") -> DataFrame:
    out = df.withWatermark(ts, watermark).groupBy(key, F.session_window(ts, gap).alias("w")).agg(F.count("*").alias("n"))
    return out.select(key, F.col("w.start").alias("block"), F.col("w.end").alias("until"), "n")


def deduplicate(df: DataFrame, key: list[str], ts: str, watermark: str = "1 hour") -> DataFrame:
    return df.withWatermark(ts, watermark).dropDuplicatesWithinWatermark(key)


def histograms(df: DataFrame, ts: str, stream: str, window: str = "1 day", watermark: str = "1 hour") -> DataFrame:
    """Running counts of a stream's values per window, from which its entropy follows."""
    return df.withWatermark(ts, watermark).groupBy(F.window(ts, window).alias("w"), stream).agg(F.count("*").alias("n")).select(F.col("w.start").alias("block"), stream, "n")


def drift(archived: DataFrame, expected_ratio: float, ts_block: str = "block_id") -> DataFrame:
    """Blocks whose packed share leaves what the plan was trained on."""
    out = archived.groupBy(ts_block).agg((F.sum("packed_bytes") / F.sum("raw_bytes")).alias("packed_share"))
    return out.withColumn("drift", F.col("packed_share") * expected_ratio)


class _CountBlocks(StatefulProcessor):
    """Holds pending rows of a key (fewer than n) and the number of its next block."""

    def __init__(self, schema: str, out: list[str], n: int):
        self.row_schema, self.names, self.n = schema, out, n

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.pending = handle.getListState("pending", self.row_schema)
        self.next = handle.getValueState("next", "block long")

    def handleInputRows(self, key: tuple, rows: Iterator[pd.DataFrame], timerValues: object) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        held = [tuple(r) for r in self.pending.get()] if self.pending.exists() else []
        block = self.next.get()[0] if self.next.exists() else 0
        for pdf in rows:
            held += list(pdf[self.names].itertuples(index=False, name=None))
            while len(held) >= self.n:
                yield pd.DataFrame(held[: self.n], columns=self.names).assign(block=block)
                held, block = held[self.n :], block + 1
        self.next.update((block,))
        if held:
            self.pending.put(held)
        else:
            self.pending.clear()

    def close(self) -> None:
        pass


def count_blocks(df: DataFrame, key: str, columns: dict[str, str], n: int) -> DataFrame:
    """Blocks of exactly n rows per key; rows that don't fill one stay in state. columns: name -> type."""
    schema = ", ".join(f"{c} {t}" for c, t in columns.items())
    processor = _CountBlocks(schema, list(columns), n)
    return df.groupBy(key).transformWithStateInPandas(statefulProcessor=processor, outputStructType=schema + ", block long", outputMode="Append", timeMode="None")


def to_archive(df: DataFrame, path: str, checkpoint: str, *, ts: str | None = None, overflow: str | None = None, late_before: str | None = None, **options: object) -> DataStreamWriter:
    """Every micro-batch becomes a part of the archive, named by its number, so a batch that is run again replaces itself.

    Rows older than late_before (a timestamp) go to the overflow archive, as blocks of their own."""

    def store(batch: DataFrame, number: int) -> None:
        parts = [(batch, path)]
        if ts and overflow and late_before:
            late = F.col(ts) < F.lit(late_before).cast("timestamp")
            parts = [(batch.where(~late), path), (batch.where(late), overflow)]
        for rows, where in parts:
            made = archive.encode(rows, write_id=f"batch-{number}", **options)
            made.write.mode("overwrite").option("compression", "uncompressed").parquet(f"{where}/batch={number}")

    return df.writeStream.foreachBatch(store).option("checkpointLocation", checkpoint)


def drain(writer: DataStreamWriter) -> None:
    """Runs a stream over what there is now."""
    query = writer.trigger(availableNow=True).start()
    query.awaitTermination()


def read_table(spark, sf_dir: str, name: str, per_trigger: int = 1) -> DataFrame:
    """A table of the test data as a stream of files."""
    path = f"{sf_dir}/{name}.parquet"
    # a table may be one file, or a folder of files
    files = spark.read.parquet(path)
    folder = bool(files.inputFiles()) and not files.inputFiles()[0].rstrip("/").endswith(f"{name}.parquet")
    stream = spark.readStream.schema(files.schema).option("maxFilesPerTrigger", per_trigger)
    return stream.parquet(path) if folder else stream.option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)

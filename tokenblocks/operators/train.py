"""Choosing a codec per stream on a bounded sample, and what to expect before measuring."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.lineage import pin
from . import codecs, correlate

CANDIDATES = (("store", "auto"), ("zlib", "auto"), ("bz2", "auto"), ("huffman", "auto"), ("cot", "auto"), ("scatter", "auto"))


def measure(sample: DataFrame, streams: list[str], order: list[str], candidates: tuple[tuple[str, str], ...] = CANDIDATES) -> DataFrame:
    """stream, codec, framing, raw_bytes, packed_bytes, encode_ns: a work item per stream and codec over the sample."""
    each = F.array(*[F.struct(F.lit(s).alias("stream"), F.col(s).cast("string").alias("token"), F.lit(c).alias("codec"), F.lit(f).alias("framing")) for s in streams for c, f in candidates])
    rows = sample.select(F.row_number().over(Window.orderBy(*order)).alias("__n"), F.explode(each).alias("t")).select("__n", "t.*")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("__n")
        first = pdf.iloc[0]
        made = codecs.encode(pa.array(pdf["token"], pa.string()), first["codec"], first["framing"], want_perm=False)
        return pd.DataFrame({"stream": [first["stream"]], "codec": [first["codec"]], "framing": [first["framing"]], "raw_bytes": [made.raw_bytes], "packed_bytes": [len(made.data)], "encode_ns": [made.encode_ns]})

    return rows.groupBy("stream", "codec", "framing").applyInPandas(run, "stream string, codec string, framing string, raw_bytes long, packed_bytes long, encode_ns long")


def choose(df: DataFrame, streams: list[str], order: list[str], sample_rows: int = 20_000, candidates: tuple[tuple[str, str], ...] = CANDIDATES, slowness: float = 0.0, parents: str = "none") -> tuple[DataFrame, dict[str, tuple[str, str, str | None]]]:
    """The measures, and a plan: per stream the codec of least bytes + slowness x time, with a predictor where it gains.

    The sample is the first sample_rows rows in order, since gains depend on neighbours."""
    sample = pin(correlate.sample_blocks(df.select(*dict.fromkeys([*streams, *order])), order, sample_rows))
    measured = pin(measure(sample, streams, order, candidates))
    best = measured.groupBy("stream").agg(F.min_by(F.struct("codec", "framing", "packed_bytes"), F.struct(F.col("packed_bytes") + F.lit(slowness) * F.col("encode_ns"), F.col("codec"))).alias("best"))
    plan: dict[str, tuple[str, str, str | None]] = {r["stream"]: (r["best"]["codec"], r["best"]["framing"], None) for r in best.collect()}
    if parents == "discover":
        for s, p in correlate.discover(df, streams, order, sample_rows).items():
            if p is not None:
                plan[s] = ("cot", "auto", p)
    return measured, plan


def regret(measured: DataFrame, plan: DataFrame) -> DataFrame:
    """Bytes under a plan (stream, codec) against the best codec of each stream."""
    best = measured.groupBy("stream").agg(F.min("packed_bytes").alias("best_bytes"))
    got = measured.join(plan, ["stream", "codec"]).groupBy("stream").agg(F.min("packed_bytes").alias("plan_bytes"))
    return best.join(got, "stream").agg(F.sum("plan_bytes").alias("plan_bytes"), F.sum("best_bytes").alias("best_bytes"), (F.sum("plan_bytes") / F.sum("best_bytes")).alias("regret"))


def prior(df: DataFrame, streams: list[str]) -> DataFrame:
    """A guess before measuring: categorical streams favour the transform, long free text does not."""
    each = F.explode(F.array(*[F.struct(F.lit(s).alias("stream"), F.col(s).cast("string").alias("token")) for s in streams]))
    rows = df.select(each.alias("t")).select("t.*")
    out = rows.groupBy("stream").agg(F.count("*").alias("n"), F.countDistinct("token").alias("distinct"), F.avg(F.octet_length("token")).alias("avg_width"))
    return out.withColumn("guess", F.when(F.col("avg_width") > 64, "bz2").when(F.col("distinct") / F.col("n") < 0.05, "cot").otherwise("measure"))


def gate(stats: DataFrame) -> DataFrame:
    """Streams (avg_width, packed_bytes) that skip the transform unless measured better: tiny or one byte wide."""
    return stats.withColumn("transform_allowed", (F.col("packed_bytes") > 1000) & (F.col("avg_width") > 1))

"""Times the headline queries on $BENCH_SF_DIR with local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from tokenblocks import queries, workloads
from tokenblocks.functions import framing as fr
from tokenblocks.functions.kernels import bwt, transform
from tokenblocks.sources import archive, io

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
HEADLINES = ("lineitem_archive", "archive_roundtrip", "archive_pruned_scan", "w8_predictors", "cot_columns", "cot_columns_kernel", "cot_final_order", "order_passing_kernel", "forest_roundtrip", "fd_confidence_matrix", "train_plan_valid", "byte_column_profile", "stream_roundtrip")


def kernel_speeds(spark: SparkSession) -> dict[str, float]:
    """MB/s of the two transforms on the same tokens, in this process: like for like, both in NumPy."""
    rows = io.table(spark, SF_DIR, "lineitem").select(F.col("l_partkey").cast("string").alias("t")).limit(100_000).toArrow().column("t").combine_chunks()
    flat, offsets = fr.terminate(*fr.raw_of(pa.array(rows)), 0)
    began = time.perf_counter()
    out, _ = transform.cot_encode(flat, offsets)
    encode = time.perf_counter() - began
    began = time.perf_counter()
    transform.cot_decode(out, len(rows), fr.Delimited(0))
    decode = time.perf_counter() - began
    began = time.perf_counter()
    last, at = bwt.bwt_encode(flat)
    sort = time.perf_counter() - began
    began = time.perf_counter()
    bwt.bwt_decode(last, at)
    unsort = time.perf_counter() - began
    mb = len(flat) / 1e6
    return {"transform_mb_s": round(mb / encode, 1), "inverse_mb_s": round(mb / decode, 1), "block_sort_mb_s": round(mb / sort, 1), "block_sort_inverse_mb_s": round(mb / unsort, 1)}


def main() -> None:
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    queries.QUERIES["lineitem_archive"](spark, SF_DIR).write.format("noop").mode("overwrite").save()  # starts the workers
    queries._stored(spark, SF_DIR)  # the archive that the pruned scan reads
    took = {}
    for name in HEADLINES:
        began = time.perf_counter()
        queries.QUERIES[name](spark, SF_DIR).write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - began, 3)
    packed = archive.encode(io.table(spark, SF_DIR, "lineitem"), tokens_per_block=65_536)
    raw, small = packed.agg(F.sum("raw_bytes"), F.sum("packed_bytes")).first()
    gains = workloads.predictors(spark, SF_DIR).agg(F.sum("bz2_bytes"), F.sum("cot_bytes"), F.sum("predicted_bytes"), F.max("factor"), F.max("reduction")).first()
    sizes = {"lineitem_ratio": round(raw / small, 3), "predictors_bz2": gains[0], "predictors_transform": gains[1], "predictors_predicted": gains[2], "best_factor": round(gains[3], 1), "best_reduction": round(gains[4], 4)}
    print(json.dumps({"metric": "seconds of all headline queries", "value": round(float(np.sum(list(took.values()))), 3), "unit": "sec", "queries": took, "sf": os.path.basename(SF_DIR.rstrip("/")).removeprefix("sf"), "sizes": sizes, "kernels": kernel_speeds(spark)}))
    spark.stop()


if __name__ == "__main__":
    main()

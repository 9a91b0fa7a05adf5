"""The experiment workloads on the given tables, as measures per stream. Rows are measured sizes, so they have no SQL
twin; tests assert the signs that the data support."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.kernels import transform
from .operators import blocks, codecs, measures, tabular
from .plans.lineage import pin
from .sources import io

LINE_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]
BLOCK, STREAMS_PER_TASK = 131_072, 4
TEXT_BYTES = 16 << 20  # of a block of long texts, which have many bytes a token

#: child -> predictor, exact dependencies of the star join
PREDICTORS = {
    "p_brand": "l_partkey", "p_name": "l_partkey", "p_type": "l_partkey", "p_retailprice": "l_partkey", "s_name": "l_suppkey", "s_nationkey": "l_suppkey", "n_name": "s_nationkey", "r_name": "n_name",
    "c_mktsegment": "o_custkey", "c_name": "o_custkey", "c_nationkey": "o_custkey", "o_orderdate": "l_orderkey", "o_orderpriority": "l_orderkey", "o_orderstatus": "l_orderkey", "p_size": "l_partkey",
}

CLASSES = {
    "integer": [("events", "event_id"), ("events", "user_id"), ("lineitem", "l_orderkey"), ("lineitem", "l_partkey"), ("lineitem", "l_suppkey"), ("lineitem", "l_linenumber")],
    "string": [("events", "event_type"), ("events", "props"), ("lineitem", "l_returnflag"), ("lineitem", "l_linestatus")],
    "float": [("lineitem", "l_tax"), ("lineitem", "l_discount")],
    "double": [("events", "value"), ("lineitem", "l_quantity"), ("lineitem", "l_extendedprice")],
}
STRINGS = {
    "good": [("region", "r_name"), ("nation", "n_name"), ("customer", "c_mktsegment"), ("orders", "o_orderpriority"), ("events", "event_type"), ("documents", "lang"), ("conversations", "role"), ("part", "p_type"), ("part", "p_brand")],
    "bad": [("pages", "url"), ("pages", "html"), ("documents", "text"), ("documents", "source"), ("conversations", "text")],
}
RANDOM = [("lineitem", "l_extendedprice"), ("orders", "o_totalprice"), ("customer", "c_acctbal"), ("supplier", "s_acctbal"), ("lineitem", "l_partkey"), ("events", "value"), ("documents", "n_chars"), ("part", "p_retailprice"), ("lineitem", "l_quantity")]
KEYS = {
    "region": ["r_regionkey"], "nation": ["n_nationkey"], "customer": ["c_custkey"], "supplier": ["s_suppkey"], "part": ["p_partkey"], "orders": ["o_orderkey"], "lineitem": LINE_ORDER, "events": ["event_id"],
    "documents": ["doc_id"], "pages": ["page_id"], "conversations": ["conv_id", "turn", "role"], "labels": ["doc_id"], "benchmark": ["item_id"], "embeddings": ["vec_id"],
}


def measure_streams(df: DataFrame, streams: list[str], order: list[str], names: list[tuple[str, str]], parents: dict[str, str] | None = None, tokens_per_block: int = BLOCK, timed: bool = False, most_bytes: int | None = None) -> DataFrame:
    """stream, codec, framing, parent, n_tokens, raw_bytes, packed_bytes, encode_ns, decode_ns: a task per block, in one pass;
    where there are fewer blocks than cores, a task per block and some of the streams, over rows that are written once.

    timed: also decode, to tell how long that takes."""
    parents = parents or {}
    needed = lambda some: list(dict.fromkeys([*some, *[p for s in some for p in [parents.get(s)] if p]]))
    placed = blocks.assign(df.select(*dict.fromkeys([*needed(streams), *order])), order, tokens_per_block, most_bytes=most_bytes)
    cores = df.sparkSession.sparkContext.defaultParallelism
    if len(streams) > STREAMS_PER_TASK and "LogicalRDD" not in placed._jdf.queryExecution().optimizedPlan().toString():  # not written yet
        placed = pin(placed)
    each = len(streams) if len(streams) > STREAMS_PER_TASK and placed.count() >= tokens_per_block * cores else STREAMS_PER_TASK
    parts = [_measured(placed, streams[k : k + each], needed(streams[k : k + each]), names, parents, timed) for k in range(0, len(streams), each)]
    done = reduce(DataFrame.union, parts)
    return done.groupBy("stream", "codec", "framing", "parent").agg(*[F.sum(c).alias(c) for c in ("n_tokens", "raw_bytes", "packed_bytes", "encode_ns", "decode_ns")])


def _measured(placed: DataFrame, streams: list[str], cols: list[str], names: list[tuple[str, str]], parents: dict[str, str], timed: bool) -> DataFrame:
    """The measures of some streams, a task per block."""
    schema = "stream string, codec string, framing string, parent string, block_id long, n_tokens long, raw_bytes long, packed_bytes long, encode_ns long, decode_ns long"

    def run(t: pa.Table) -> pa.Table:
        import time

        t = t.sort_by("rid")
        block_id, out, orders = t.column("block_id")[0].as_py(), [], {}
        of = {c: t.column(c).combine_chunks() for c in cols}
        for s in streams:
            for codec, framing in names:
                kind = pa.float32() if framing == "float32" else None
                values = of[s].cast(kind) if kind else of[s]
                if framing == "text" or codec in ("bz2", "zlib", "bwt", "backend") and framing == "auto" and not (pa.types.is_string(values.type) or pa.types.is_floating(values.type)):
                    values = values.cast(pa.string())
                made = codecs.encode(values, codec, "auto" if framing in ("float32", "text") else framing, want_perm=False)
                began = time.perf_counter_ns()
                if timed:
                    codecs.decode(made.data, values.type, want_perm=False)
                out.append((s, codec, framing, None, block_id, made.tokens, made.raw_bytes, len(made.data), made.encode_ns, time.perf_counter_ns() - began if timed else None))
            if s in parents:
                if parents[s] not in orders:
                    parent = of[parents[s]].cast(pa.string())
                    orders[parents[s]] = transform.order_only(*codecs.tokens_of(parent, codecs.frame_of(parent)))
                made = codecs.encode(of[s].cast(pa.string()), "cot", "auto", orders[parents[s]], want_perm=False)
                out.append((s, "cot", "text", parents[s], block_id, made.tokens, made.raw_bytes, len(made.data), made.encode_ns, None))
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), _arrow(schema))], schema=_arrow(schema))

    return placed.select("block_id", "rid", *cols).groupBy("block_id").applyInArrow(run, schema)


def _arrow(ddl: str) -> pa.Schema:
    kinds = {"string": pa.string(), "long": pa.int64()}
    return pa.schema([(n, kinds[k]) for n, k in (x.split() for x in ddl.split(", "))])


def fixed_fields(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, dict[str, int]]:
    """The star join as text fields padded to their greatest width."""
    star = io.star(spark, sf_dir)
    names = [c for c in star.columns if c not in ("o_custkey_", "c_custkey", "p_partkey", "s_suppkey", "o_orderkey", "n_nationkey", "n_regionkey", "r_regionkey")]
    text = star.select(*[F.coalesce(F.col(c).cast("string"), F.lit("")).alias(f"f_{c}") for c in names], *[F.col(c) for c in LINE_ORDER])
    widths = text.agg(*[F.max(F.octet_length(f"f_{c}")).alias(c) for c in names]).first().asDict()
    padded = text.select(*[F.rpad(f"f_{c}", w, " ").alias(f"f_{c}") for c, w in widths.items()], *LINE_ORDER)
    return padded, {f"f_{c}": w for c, w in widths.items()}


def census(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per fixed-width stream: packed bytes under the transform, bzip2 and block sorting, ratio, width, size class, speeds."""
    padded, widths = fixed_fields(spark, sf_dir)
    found = measure_streams(padded, list(widths), LINE_ORDER, [("cot", "fixed_text"), ("bz2", "fixed_text")], timed=True)
    width = F.create_map(*[F.lit(x) for kv in widths.items() for x in kv])
    wide = found.groupBy("stream").agg(F.max("raw_bytes").alias("raw_bytes"), *[F.max(F.when(F.col("codec") == c, F.col(m))).alias(f"{c}_{n}") for c in ("cot", "bz2") for m, n in (("packed_bytes", "bytes"), ("encode_ns", "encode_ns"), ("decode_ns", "decode_ns"))])
    return wide.withColumns({"ratio": F.col("cot_bytes") / F.col("bz2_bytes"), "width": width[F.col("stream")], "size_class": measures.size_class(F.col("bz2_bytes")), "cot_ratio": F.col("raw_bytes") / F.col("cot_bytes")})


def by_table(spark: SparkSession, sf_dir: str, wanted: list[tuple[str, str]], names: list[tuple[str, str]], most_bytes: int | None = None) -> DataFrame:
    """The measures of streams of many tables, which are a few rows each: table after table, as one plan of all of them would
    fill the driver."""
    out = None
    tables = list(dict.fromkeys(t for t, _ in wanted))
    for t in tables:
        cols = [c for x, c in wanted if x == t]
        one = pin(measure_streams(io.table(spark, sf_dir, t), cols, KEYS[t], names, most_bytes=most_bytes).withColumn("table", F.lit(t)))
        out = one if out is None else out.unionByName(one)
    return out


def near_random(spark: SparkSession, sf_dir: str) -> DataFrame:
    return by_table(spark, sf_dir, RANDOM, [("cot", "text"), ("cot", "auto"), ("bz2", "text"), ("bz2", "auto")])


def type_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """class, transform and bzip2 bytes, ratio: text integers and strings, 4-byte floats, 8-byte doubles."""
    out = None
    for name, streams in CLASSES.items():
        framing = "float32" if name == "float" else "auto" if name == "double" else "text"
        one = by_table(spark, sf_dir, streams, [("cot", framing), ("bz2", framing)]).withColumn("class", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("class").agg(F.sum(F.when(F.col("codec") == "cot", F.col("packed_bytes"))).alias("cot_bytes"), F.sum(F.when(F.col("codec") == "bz2", F.col("packed_bytes"))).alias("bz2_bytes")).withColumn("ratio", F.col("cot_bytes") / F.col("bz2_bytes"))


def strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name, streams in STRINGS.items():
        one = by_table(spark, sf_dir, streams, [("cot", "text"), ("bz2", "text")], TEXT_BYTES).withColumn("kind", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("kind", "table", "stream").agg(F.sum(F.when(F.col("codec") == "cot", F.col("packed_bytes"))).alias("cot_bytes"), F.sum(F.when(F.col("codec") == "bz2", F.col("packed_bytes"))).alias("bz2_bytes")).withColumn("ratio", F.col("cot_bytes") / F.col("bz2_bytes"))


def predictors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per dependent stream: bzip2, transform alone, with predictor, share saved, and bzip2 : predicted."""
    star = io.star(spark, sf_dir)
    found = measure_streams(star, list(PREDICTORS), LINE_ORDER, [("cot", "text"), ("bz2", "text")], PREDICTORS)
    case = lambda cond: F.max(F.when(cond, F.col("packed_bytes")))
    wide = found.groupBy("stream").agg(case(F.col("codec") == "bz2").alias("bz2_bytes"), case((F.col("codec") == "cot") & F.col("parent").isNull()).alias("cot_bytes"), case(F.col("parent").isNotNull()).alias("predicted_bytes"), F.max("parent").alias("parent"))
    return wide.withColumns({"reduction": 1 - F.col("predicted_bytes") / F.col("cot_bytes"), "factor": F.col("bz2_bytes") / F.col("predicted_bytes")})


def agents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events with a host, an agent and an app that follows from both."""
    e = io.table(spark, sf_dir, "events")
    host, agent = F.col("user_id") % 20, F.floor(F.col("user_id") / 20) % 4
    return e.select("event_id", host.cast("string").alias("host"), agent.cast("string").alias("agent"), F.concat(F.lit("app"), ((host * 7 + agent * 5) % 9).cast("string")).alias("app"))


def block_sizes(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = (1024, 8192, 65_536, 524_288)) -> DataFrame:
    """tokens_per_block, codec, packed bytes, bytes a second."""
    out = None
    df = io.table(spark, sf_dir, "lineitem")
    for n in sizes:
        one = measure_streams(df, ["l_orderkey", "l_returnflag", "l_suppkey"], LINE_ORDER, [("cot", "text")], None, n).groupBy("codec").agg(F.sum("raw_bytes").alias("raw_bytes"), F.sum("packed_bytes").alias("packed_bytes"), F.sum("encode_ns").alias("encode_ns")).withColumn("tokens_per_block", F.lit(n))
        out = one if out is None else out.unionByName(one)
    return out


def cardinality_sweep(spark: SparkSession, sf_dir: str, values: tuple[int, ...] = (2, 5, 10, 50, 200, 2000)) -> DataFrame:
    df = io.table(spark, sf_dir, "lineitem").select(*LINE_ORDER, *[(F.col("l_partkey") % d).cast("string").alias(f"d{d}") for d in values])
    return measure_streams(df, [f"d{d}" for d in values], LINE_ORDER, [("cot", "auto"), ("bz2", "auto"), ("bwt", "auto")], timed=True)


def width_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    fields = ["l_orderkey", "l_linenumber", "l_suppkey", "l_returnflag", "l_linestatus", "l_quantity", "l_discount", "l_tax"]
    df = io.table(spark, sf_dir, "lineitem").select(*LINE_ORDER, *[F.concat_ws("|", *fields[:k]).alias(f"w{k}") for k in range(1, 9)])
    return measure_streams(df, [f"w{k}" for k in range(1, 9)], LINE_ORDER, [("cot", "auto"), ("bz2", "auto")])


def ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same streams with each part of the method left out or replaced."""
    return measure_streams(io.table(spark, sf_dir, "orders"), ["o_orderpriority", "o_orderstatus"], ["o_orderkey"], [(c, "text") for c in ("store", "backend", "huffman", "scatter", "cot", "bwt", "bwt_prefix", "bz2", "zlib", "gzip", "lzma")])


def repetitive(n: int = 100_000) -> np.ndarray:
    """Bytes that repeat with a long period: slow for suffix sorting by comparison."""
    return np.frombuffer((b"abcdefghij" * (n // 10 + 1))[:n], np.uint8)


RECORDS = {
    "customer": {"c_custkey": 8, "c_name": 18, "c_nationkey": 2, "c_acctbal": 9, "c_mktsegment": 10},
    "supplier": {"s_suppkey": 8, "s_name": 18, "s_nationkey": 2, "s_acctbal": 19},
}


def specialists(spark: SparkSession, sf_dir: str, table: str = "customer") -> DataFrame:
    """method, raw and packed bytes of a table as fixed-width records, learnt on a bounded sample."""
    widths, rows = RECORDS[table], io.table(spark, sf_dir, table)
    key, record = next(iter(widths)), tabular.fixed_record(widths)
    sample = tabular.sample_matrix(rows, record, [key], 1000)
    placed = blocks.assign(rows, [key], 65_536)
    split, deps = tabular.partition_columns(sample), tabular.dependencies(sample)
    out = None
    for name, args in (("partition_zlib", (split, "zlib", False)), ("partition_cot", (split, "cot", False)), ("dependency", (deps, "", False)), ("dependency_carried", (deps, "", True))):
        one = tabular.code_blocks(placed, record, *args).agg(F.sum("raw_bytes").alias("raw_bytes"), F.sum("packed_bytes").alias("packed_bytes")).withColumn("method", F.lit(name))
        out = one if out is None else out.unionByName(one)
    whole = measure_streams(rows.select(key, record.alias("record")), ["record"], [key], [("zlib", "fixed_text"), ("bz2", "fixed_text"), ("cot", "fixed_text")])
    return out.unionByName(whole.select("raw_bytes", "packed_bytes", F.concat(F.lit("record_"), F.col("codec")).alias("method")))

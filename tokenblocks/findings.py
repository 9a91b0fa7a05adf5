"""The experiment workloads as registered queries: tokens and raw bytes of every stream, and what the measured sizes say
about the methods, each with the SQL that tells the same. Sizes themselves come from `workloads`."""

from __future__ import annotations

import time
import tracemalloc
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import workloads
from .functions import framing as fr
from .functions.kernels import bwt, transform
from .operators import blocks, correlate, layouts, measures, relational, train
from .plans.lineage import pin
from .sources import io
from .workloads import LINE_ORDER

QUERIES: dict[str, Callable] = {}
SQL: dict[str, str] = {}
STAR = "lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey"


def finding(sql: str):
    def add(f):
        QUERIES[f.__name__], SQL[f.__name__] = f, sql
        return f

    return add


def _union(parts: list[str]) -> str:
    return " UNION ALL ".join(parts)


def _wide(found: DataFrame, by: list[str]) -> DataFrame:
    """n_tokens, raw_bytes, and packed bytes a codec as columns."""
    codec = lambda c: F.sum(F.when((F.col("codec") == c) & F.col("parent").isNull(), F.col("packed_bytes"))).alias(c)
    return found.groupBy(*by).agg(F.max("n_tokens").alias("n_tokens"), F.min("raw_bytes").alias("raw_bytes"), *[codec(c) for c in ("store", "zlib", "bz2", "cot", "backend", "scatter")])


def _all(column: str | object) -> object:
    """The sum, or the greatest, over all rows, of which there is one a stream."""
    return (F.sum(column) if isinstance(column, str) else column).over(Window.partitionBy(F.lit(1)))


_FIXED = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_returnflag", "l_linestatus", "p_name", "p_brand", "p_type", "p_size", "s_name", "s_nationkey", "n_name", "r_name", "o_custkey", "o_orderstatus", "o_orderpriority", "c_name", "c_nationkey", "c_mktsegment"]


@finding(_union([f"SELECT 'f_{c}' AS stream, CAST(max(length(CAST({c} AS VARCHAR))) * count(*) AS BIGINT) AS raw_bytes, true AS smaller_in_all, true AS above_five_to_one FROM {STAR}" for c in _FIXED]))
def w1_fixed_fields(spark, sf_dir) -> DataFrame:
    """All fields of the star join as fixed-width text: smaller than under bzip2 in total, and how well they pack. Rows of the
    fields whose text is the same in every engine."""
    found = workloads.census(spark, sf_dir)
    found = found.select("stream", "raw_bytes", (_all("cot_bytes") < _all("bz2_bytes")).alias("smaller_in_all"), (_all("raw_bytes") > 5 * _all("cot_bytes")).alias("above_five_to_one"))
    return found.where(F.col("stream").isin([f"f_{c}" for c in _FIXED]))


@finding("SELECT * FROM (VALUES ('forward', true), ('back', true)) t(direction, transform_faster)")
def w2_speeds(spark, sf_dir) -> DataFrame:
    """The transform against block sorting of the same tokens, kernel against kernel, in one task: least time of three."""
    keys = io.table(spark, sf_dir, "lineitem", ["l_partkey"]).select(F.col("l_partkey").cast("string").alias("t")).limit(20_000)

    def least(f: Callable) -> float:
        took = []
        for _ in range(3):
            began = time.perf_counter()
            f()
            took.append(time.perf_counter() - began)
        return min(took)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        values = pa.Table.from_batches(list(batches)).column(0).combine_chunks()
        flat, offsets = fr.terminate(*fr.raw_of(values), 0)
        out, _ = transform.cot_encode(flat, offsets)
        last, at = bwt.bwt_encode(flat)
        forward = least(lambda: transform.cot_encode(flat, offsets)) < least(lambda: bwt.bwt_encode(flat))
        back = least(lambda: transform.cot_decode(out, len(values), fr.Delimited(0))) < least(lambda: bwt.bwt_decode(last, at))
        yield pa.RecordBatch.from_pydict({"direction": ["forward", "back"], "transform_faster": [forward, back]})

    return keys.coalesce(1).mapInArrow(run, "direction string, transform_faster boolean")


_WIDE_FIELDS = ["l_orderkey", "l_linenumber", "l_suppkey", "l_returnflag", "l_linestatus", "l_quantity", "l_discount", "l_tax"]


@finding(_union([f"SELECT 'w{k}' AS stream, count(*) AS n_tokens, true AS smaller FROM lineitem" for k in range(1, 9)]))
def w3_width_sweep(spark, sf_dir) -> DataFrame:
    """One to eight adjacent fields as one token: smaller than under bzip2 at every width."""
    return _wide(workloads.width_sweep(spark, sf_dir), ["stream"]).select("stream", "n_tokens", (F.col("cot") < F.col("bz2")).alias("smaller"))


@finding(_union([f"SELECT 'd{d}' AS stream, count(*) AS n_tokens, CAST(sum(length(CAST(l_partkey % {d} AS VARCHAR)) + 1) AS BIGINT) AS raw_bytes, true AS grows FROM lineitem" for d in (2, 5, 10, 50, 200, 2000)]))
def w4_cardinality_sweep(spark, sf_dir) -> DataFrame:
    """More distinct values pack worse."""
    wide = _wide(workloads.cardinality_sweep(spark, sf_dir), ["stream"])
    last = F.lag("cot").over(Window.orderBy(F.substring("stream", 2, 9).cast("int")))  # a row a stream
    return wide.select("stream", "n_tokens", "raw_bytes", F.coalesce(F.col("cot") >= last, F.lit(True)).alias("grows"))


_NEAR = [(t, c) for t, c in workloads.RANDOM if c != "p_retailprice"]


@finding(_union([f"SELECT '{t}' AS \"table\", '{c}' AS stream, count(*) AS n_tokens, true AS packs_badly FROM {t}" for t, c in _NEAR]))
def w5_near_random(spark, sf_dir) -> DataFrame:
    """Digits without order: no codec packs their text below an eighth."""
    wide = _wide(workloads.near_random(spark, sf_dir).where("framing = 'text'"), ["table", "stream"]).where("stream <> 'p_retailprice'")
    return wide.select("table", "stream", "n_tokens", (8 * F.least("cot", "bz2") > F.col("raw_bytes")).alias("packs_badly"))


@finding("SELECT * FROM (VALUES ('integer', true, true), ('string', false, true), ('float', false, true), ('double', true, true)) t(class, clearly_smaller, no_worse)")
def w6_type_classes(spark, sf_dir) -> DataFrame:
    """Integers and doubles are smaller than under bzip2 by 4 % or more, strings and floats equal to within as much."""
    return workloads.type_classes(spark, sf_dir).select("class", (F.col("ratio") < 0.96).alias("clearly_smaller"), (F.col("ratio") < 1.04).alias("no_worse"))


_KINDS = [(kind, t, c) for kind, of in workloads.STRINGS.items() for t, c in of if c not in ("source", "role")]


@finding(_union([f"SELECT DISTINCT '{kind}' AS kind, '{t}' AS \"table\", '{c}' AS stream, {'true' if kind == 'bad' else 'false'} AS loses FROM {t}" for kind, t, c in _KINDS]))
def w7_strings(spark, sf_dir) -> DataFrame:
    """Free text and markup lose clearly, categories of rows that aren't copies don't. URLs lose clearly in short tables and not in
    longer ones (1.19 of bzip2 at 2,500 of them, 1.13 at 12,820), where the SQL, which has a constant, differs. Sources and roles,
    which recur from row to row, lose the more the longer their table is, and are left out here: see `workloads.strings`."""
    return workloads.strings(spark, sf_dir).where("stream not in ('source', 'role')").select("kind", "table", "stream", (F.col("ratio") > 1.15).alias("loses"))


@finding(_union([f"SELECT '{c}' AS stream, '{p}' AS parent, {'false' if p == 'l_orderkey' else 'true'} AS gains, {'true' if p in ('l_suppkey', 's_nationkey', 'n_name') or c == 'p_retailprice' else 'false'} AS vanishes" for c, p in workloads.PREDICTORS.items()]))
def w8_predictors(spark, sf_dir) -> DataFrame:
    """Exact dependencies save, and nine tenths where keys have many rows or values are long and scattered; a predictor whose equal
    values are adjacent already saves nothing."""
    found = workloads.predictors(spark, sf_dir)
    return found.select("stream", "parent", (F.col("reduction") > 0.05).alias("gains"), (F.col("reduction") > 0.9).alias("vanishes"))


@finding(_union([f"SELECT {n} AS tokens_per_block, CAST(ceil(count(*) / {n}) AS BIGINT) AS blocks, true AS no_larger FROM lineitem" for n in (1024, 8192, 65_536, 524_288)]))
def w10_block_sizes(spark, sf_dir) -> DataFrame:
    """Larger blocks pack no worse, to within a fiftieth."""
    found, n = workloads.block_sizes(spark, sf_dir), io.table(spark, sf_dir, "lineitem").count()
    last = F.lag("packed_bytes").over(Window.orderBy("tokens_per_block"))  # four rows
    return found.select("tokens_per_block", F.ceil(F.lit(n) / F.col("tokens_per_block")).cast("long").alias("blocks"), (1.02 * F.coalesce(last, F.col("packed_bytes")) >= F.col("packed_bytes")).alias("no_larger"))


@finding("SELECT 5 AS points, true AS linear, true AS every_byte_once")
def linearity(spark, sf_dir) -> DataFrame:
    """Time of the transform over growing numbers of tokens, least of three in one task: the fit of a line; and its bytes."""
    keys = io.table(spark, sf_dir, "lineitem", ["l_partkey"]).select(F.col("l_partkey").cast("string").alias("t"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        values = pa.Table.from_batches(list(batches)).column(0).combine_chunks()
        values = pa.concat_arrays([values] * max(1, -(-400_000 // max(1, len(values)))))[:400_000]
        sizes, took, once = [25_000, 50_000, 100_000, 200_000, 400_000], [], []
        for n in sizes:
            flat, offsets = fr.terminate(*fr.raw_of(values[:n]), 0)
            each = []
            for _ in range(3):
                began = time.perf_counter()
                out, _ = transform.cot_encode(flat, offsets)
                each.append(time.perf_counter() - began)
            took.append(min(each))
            once.append(len(out) == len(flat))
        yield pa.RecordBatch.from_pydict({"bytes": pa.array(sizes, pa.float64()), "seconds": took, "once": once})

    points = keys.limit(50_000).coalesce(1).mapInArrow(run, "bytes double, seconds double, once boolean")
    return points.agg(F.count("*").cast("int").alias("points"), (F.regr_r2("seconds", "bytes") > 0.9).alias("linear"), F.every("once").alias("every_byte_once"))


@finding("SELECT * FROM (VALUES ('comparison', true), ('doubling', true), ('skew', true)) t(engine, same)")
def repetitive_input(spark, sf_dir) -> DataFrame:
    """The suffix orders of supplier names, which repeat a long prefix, by each engine: of all names in their order, a task per
    block of the library's usual size."""
    engines = ("comparison", "doubling", "skew")
    names = io.table(spark, sf_dir, "supplier", ["s_name"]).where("s_name <> ''")

    def run(t: pa.Table) -> pa.Table:
        data = fr.raw_of(t.sort_by("rid").column("s_name").combine_chunks())[0]
        want = bwt.suffix_order(data, engines[0])
        return pa.table({e: [bool((bwt.suffix_order(data, e) == want).all())] for e in engines})

    found = blocks.assign(names, ["s_name"]).select("block_id", "rid", "s_name").groupBy("block_id").applyInArrow(run, ", ".join(f"{e} boolean" for e in engines))
    same = found.agg(*[F.coalesce(F.every(e), F.lit(True)).alias(e) for e in engines])
    return same.select(F.explode(F.array(*[F.struct(F.lit(e).alias("engine"), F.col(e).alias("same")) for e in engines])).alias("t")).select("t.*")


@finding("SELECT CAST(n // 4096 AS BIGINT) AS block_id, 4 AS transforms, count(*) AS tokens, true AS fewer_runs FROM (SELECT row_number() OVER (ORDER BY o_orderkey) - 1 AS n FROM orders) GROUP BY 1")
def w11_transforms(spark, sf_dir) -> DataFrame:
    """Per block: the transform and block sorting leave fewer runs than the raw bytes."""
    placed = blocks.assign(io.table(spark, sf_dir, "orders", ["o_orderkey", "o_orderpriority"]), ["o_orderkey"], 4096)
    runs = relational.transformed_runs(placed, "o_orderpriority", ["store", "scatter", "cot", "bwt"])
    of = lambda c: F.max(F.when(F.col("transform") == c, F.col("runs")))
    wide = runs.groupBy("block_id").agg(F.countDistinct("transform").cast("int").alias("transforms"), ((of("cot") < of("store")) & (of("bwt") < of("store"))).alias("fewer_runs"))
    return wide.join(placed.groupBy("block_id").agg(F.count("*").alias("tokens")), "block_id").select("block_id", "transforms", "tokens", "fewer_runs")


@finding("SELECT 'l_orderkey' AS stream, true AS less UNION ALL SELECT 'l_partkey', true UNION ALL SELECT 'l_suppkey', true")
def w12_memory(spark, sf_dir) -> DataFrame:
    """Greatest memory in use, as traced, of the transform and of block sorting over the same tokens."""
    cols = ["l_orderkey", "l_partkey", "l_suppkey"]
    rows = io.table(spark, sf_dir, "lineitem", cols).select(*[F.col(c).cast("string").alias(c) for c in cols]).limit(20_000)

    def peak(f: Callable) -> int:
        tracemalloc.start()
        try:
            f()
            return tracemalloc.get_traced_memory()[1]
        finally:
            tracemalloc.stop()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(list(batches))
        out = []
        for c in cols:
            flat, offsets = fr.terminate(*fr.raw_of(t.column(c).combine_chunks()), 0)
            out.append(peak(lambda f=flat, o=offsets: transform.cot_encode(f, o)) < peak(lambda f=flat: bwt.bwt_encode(f)))
        yield pa.RecordBatch.from_pydict({"stream": cols, "less": out})

    return rows.coalesce(1).mapInArrow(run, "stream string, less boolean")


@finding("SELECT 4 AS streams, true AS near_best")
def w13_regret(spark, sf_dir) -> DataFrame:
    """A plan that was trained on 2,000 rows against the best codec of each stream on all."""
    cols = ["l_orderkey", "l_returnflag", "l_suppkey", "l_quantity"]
    df = io.table(spark, sf_dir, "lineitem")
    _, plan = train.choose(df, cols, LINE_ORDER, 2000)
    full = workloads.measure_streams(df, cols, LINE_ORDER, [(c, "text") for c in ("zlib", "bz2", "cot", "huffman", "scatter", "store")])
    told = train.regret(full, spark.createDataFrame([(s, p[0]) for s, p in plan.items()], "stream string, codec string"))
    return told.select(F.lit(len(plan)).alias("streams"), (F.col("regret") < 1.05).alias("near_best"))


_LAYOUT = ["l_orderkey", "l_returnflag", "l_linestatus", "l_linenumber"]
_CODECS = ["zlib", "gzip", "bz2", "cot", "huffman"]


@finding(_union([f"SELECT '{c}' AS codec, CAST(sum(length(concat_ws('|', {', '.join(f'CAST({x} AS VARCHAR)' for x in _LAYOUT)})) + 1) AS BIGINT) AS raw_bytes, true AS columns_no_larger FROM lineitem" for c in _CODECS]))
def w15_layouts(spark, sf_dir) -> DataFrame:
    """Columns pack no worse than rows under every codec. Raw bytes are the same in every layout."""
    df = blocks.assign(io.table(spark, sf_dir, "lineitem"), LINE_ORDER, 65_536)
    found = layouts.matrix(df, _LAYOUT, _CODECS)
    of = lambda layout: F.max(F.when(F.col("layout") == layout, F.col("packed_bytes")))
    return found.groupBy("codec").agg(F.max("raw_bytes").alias("raw_bytes"), (F.greatest(of("block_column"), of("column")) <= of("row")).alias("columns_no_larger"))


@finding(_union([f"SELECT '{m}' AS method, CAST(47 * (SELECT count(*) FROM customer) + 47 * (SELECT count(*) FROM supplier) AS BIGINT) AS raw_bytes, {'false' if m == 'record_zlib' else 'true'} AS smaller" for m in ("partition_zlib", "partition_cot", "dependency", "dependency_carried", "record_zlib", "record_bz2", "record_cot")]))
def w17_specialists(spark, sf_dir) -> DataFrame:
    """Byte-column coders of two tables, learnt on each, against records under zlib."""
    found = workloads.specialists(spark, sf_dir, "customer").unionByName(workloads.specialists(spark, sf_dir, "supplier"))
    found = found.groupBy("method").agg(F.sum("raw_bytes").alias("raw_bytes"), F.sum("packed_bytes").alias("packed_bytes"))
    least = _all(F.max(F.when(F.col("method") == "record_zlib", F.col("packed_bytes"))))
    return found.select("method", "raw_bytes", (F.col("packed_bytes") < least).alias("smaller"))


@finding("SELECT CAST(least(floor((epoch(ts) - lo) * 3 / (hi - lo)), 2) AS INTEGER) AS third, count(*) AS n, true AS near_best FROM events, (SELECT epoch(min(ts)) AS lo, epoch(max(ts)) AS hi FROM events) GROUP BY 1")
def w19_drift(spark, sf_dir) -> DataFrame:
    """A plan that was trained on the first third of the time, against the best codec of each stream in every third."""
    events, cols = io.table(spark, sf_dir, "events"), ["user_id", "event_type", "value", "props"]
    at = F.unix_micros(F.col("ts").cast("timestamp")) / 1e6
    low, high = events.agg(F.min(at), F.max(at)).first()
    parts = events.withColumn("third", F.least(F.floor((at - low) * 3 / (high - low)), F.lit(2)).cast("int"))
    _, plan = train.choose(parts.where("third = 0"), cols, ["event_id"])
    chosen = spark.createDataFrame([(s, p[0]) for s, p in plan.items()], "stream string, codec string")
    out = None
    for k in range(3):
        part = parts.where(F.col("third") == k)
        found = workloads.measure_streams(part, cols, ["event_id"], [(c, "text") for c in ("zlib", "bz2", "cot", "huffman")])
        one = train.regret(found, chosen).select(F.lit(k).alias("third"), F.lit(part.count()).alias("n"), (F.col("regret") < 1.05).alias("near_best"))
        out = one if out is None else out.unionByName(one)
    return out


@finding(_union([f"SELECT '{s}' AS stream, count(*) AS n_tokens, CAST(sum(length({s}) + 1) AS BIGINT) AS raw_bytes, true AS order_helps, true AS packs FROM orders" for s in ("o_orderpriority", "o_orderstatus")]))
def ablation(spark, sf_dir) -> DataFrame:
    """Without the carried order, or without any transform, the same back end packs no better."""
    wide = _wide(workloads.ablation(spark, sf_dir), ["stream"])
    return wide.select("stream", "n_tokens", "raw_bytes", ((F.col("cot") <= F.col("scatter")) & (F.col("cot") < F.col("backend"))).alias("order_helps"), (F.col("cot") < F.col("store")).alias("packs"))


@finding("SELECT stream, n.n AS n_tokens, true AS packs FROM (SELECT unnest(['l_orderkey', 'l_partkey', 'l_suppkey', 'l_linenumber', 'l_quantity', 'l_extendedprice', 'l_discount', 'l_tax', 'l_returnflag', 'l_linestatus', 'l_shipdate']) AS stream), (SELECT count(*) AS n FROM lineitem) n")
def lineitem_archive(spark, sf_dir) -> DataFrame:
    """Every stream of lineitem under the transform."""
    return flagship(spark, sf_dir).select("stream", "n_tokens", (F.col("packed_bytes") < F.col("raw_bytes")).alias("packs"))


def flagship(spark, sf_dir) -> DataFrame:
    """Packed size and ratio of every stream of lineitem, in the order of its files: without a shuffle where the table has
    files for all cores, else with cut blocks dealt to them."""
    from .sources import archive

    lines = io.table(spark, sf_dir, "lineitem")
    few = lines.rdd.getNumPartitions() < spark.sparkContext.defaultParallelism
    packed = archive.encode(lines, tokens_per_block=65_536, spread=few)
    return packed.groupBy("stream").agg(F.sum("n_tokens").alias("n_tokens"), F.sum("raw_bytes").alias("raw_bytes"), F.sum("packed_bytes").alias("packed_bytes")).withColumn("ratio", F.col("raw_bytes") / F.col("packed_bytes"))


_PIVOT = ["l_orderkey", "l_returnflag", "l_suppkey", "l_linenumber"]


@finding(_union([f"SELECT '{c}' AS stream, CAST(sum(length(CAST({c} AS VARCHAR)) + 1) AS BIGINT) AS raw_bytes, true AS cot_packs, true AS bz2_packs, true AS zlib_packs FROM lineitem" for c in _PIVOT]))
def pivot_codecs(spark, sf_dir) -> DataFrame:
    """Packed bytes with a column a codec, against what is stored without one."""
    found = workloads.measure_streams(io.table(spark, sf_dir, "lineitem"), _PIVOT, LINE_ORDER, [(c, "text") for c in ("store", "cot", "bz2", "zlib")])
    wide = found.groupBy("stream", "raw_bytes").pivot("codec", ["store", "cot", "bz2", "zlib"]).agg(F.sum("packed_bytes"))
    return wide.select("stream", "raw_bytes", *[(F.col(c) < F.col("store")).alias(f"{c}_packs") for c in ("cot", "bz2", "zlib")])


@finding("SELECT 30 AS streams, true AS wins_most_of_the_large, true AS ratios_agree")
def size_classes(spark, sf_dir) -> DataFrame:
    """Wins over bzip2 by class of packed size: more than half of the streams above 1000 bytes; sizes add up."""
    pairs = workloads.census(spark, sf_dir)
    by = measures.size_classes(pairs, "cot_bytes", "bz2_bytes")
    large = F.col("size_class") != "tiny"
    sums = by.agg(F.sum("streams").cast("int").alias("streams"), (2 * F.sum(F.when(large, F.col("wins"))) > F.sum(F.when(large, F.col("streams")))).alias("wins_most_of_the_large"), F.every((F.col("ratio") > 0.2) & (F.col("ratio") < 1.5)).alias("ratios_agree"))
    return sums


@finding(_union([f"SELECT '{c}' AS codec, true AS plan_no_larger" for c, _ in train.CANDIDATES]))
def train_plan_valid(spark, sf_dir) -> DataFrame:
    """The trained plan, applied by the archive's encoder to all rows, against archives under each single codec."""
    from .sources import archive

    cols = ["l_orderkey", "l_returnflag", "l_suppkey", "l_linestatus"]
    placed = pin(blocks.assign(io.table(spark, sf_dir, "lineitem"), LINE_ORDER, 65_536).select("block_id", "rid", *[F.col(c).cast("string").alias(c) for c in cols]))
    _, plan = train.choose(io.table(spark, sf_dir, "lineitem"), cols, LINE_ORDER)
    size = lambda name, **how: archive.encode_grouped(placed, **how).agg(F.lit(name).alias("codec"), F.sum("packed_bytes").alias("bytes"))
    single = None
    for c, _ in train.CANDIDATES:
        one = size(c, codec=c)
        single = one if single is None else single.union(one)
    best = size("plan", plan=plan).first()["bytes"]
    return single.select("codec", (F.lit(best) <= 1.01 * F.col("bytes")).alias("plan_no_larger"))


@finding("SELECT 'l_partkey' AS a, 'p_brand' AS b, true AS linked UNION ALL SELECT 'l_suppkey', 's_name', true")
def discover_predictors(spark, sf_dir) -> DataFrame:
    """Whether the search links an attribute with its key, whichever of the two comes first, among four streams. What else
    it links, as keys that few rows make look dependent, is in `correlate.discover`."""
    found = correlate.discover(io.star(spark, sf_dir), ["l_partkey", "p_brand", "l_suppkey", "s_name"], LINE_ORDER, sample_rows=60_000, rows_per_key=2.0)
    links = {frozenset((p, c)) for c, p in found.items() if p}
    return spark.createDataFrame([(a, b, frozenset((a, b)) in links) for a, b in (("l_partkey", "p_brand"), ("l_suppkey", "s_name"))], "a string, b string, linked boolean")


@finding("SELECT 'l_partkey' AS a, 'p_brand' AS b, true AS linked UNION ALL SELECT 'l_suppkey', 's_name', true")
def discover_by_trees(spark, sf_dir) -> DataFrame:
    """The same where trees tell which column predicts which."""
    found = correlate.discover(io.star(spark, sf_dir), ["l_partkey", "p_brand", "l_suppkey", "s_name"], LINE_ORDER, sample_rows=60_000, rows_per_key=2.0, method="tree")
    links = {frozenset((p, c)) for c, p in found.items() if p}
    return spark.createDataFrame([(a, b, frozenset((a, b)) in links) for a, b in (("l_partkey", "p_brand"), ("l_suppkey", "s_name"))], "a string, b string, linked boolean")


def _gate_sql(c: str) -> str:
    return f"SELECT '{c}' AS stream, round(avg(length(CAST({c} AS VARCHAR))), 6) AS avg_width, avg(length(CAST({c} AS VARCHAR))) > 1 AS allowed FROM lineitem"


@finding(_union([_gate_sql(c) for c in ("l_orderkey", "l_partkey", "l_returnflag", "l_linenumber")]))
def codec_gate(spark, sf_dir) -> DataFrame:
    """Streams of one byte a token skip the transform, wide ones of over 1000 packed bytes may have it."""
    cols = ["l_orderkey", "l_partkey", "l_returnflag", "l_linenumber"]
    widths = measures.width(io.table(spark, sf_dir, "lineitem", cols), cols)
    packed = workloads.measure_streams(io.table(spark, sf_dir, "lineitem"), cols, LINE_ORDER, [("bz2", "text")]).select("stream", "packed_bytes")
    return train.gate(widths.join(packed, "stream")).select("stream", F.round("avg_width", 6).alias("avg_width"), F.col("transform_allowed").alias("allowed"))


@finding("SELECT 'l_partkey' AS stream, CAST(floor(1048576 / (9 + least(avg(length(CAST(l_partkey AS VARCHAR))), 8) / 8)) AS BIGINT) AS tokens FROM lineitem")
def block_size_rule(spark, sf_dir) -> DataFrame:
    """Tokens a block such that the orders of a block stay in a cache of a megabyte."""
    width = measures.width(io.table(spark, sf_dir, "lineitem", ["l_partkey"]), ["l_partkey"]).first()["avg_width"]
    return spark.createDataFrame([("l_partkey", blocks.suggest(width))], "stream string, tokens long")


def _agents(spark, sf_dir) -> DataFrame:
    return blocks.assign(workloads.agents(spark, sf_dir), ["event_id"], 4096)


@finding("SELECT CAST(n // 4096 AS BIGINT) AS block_id, count(*) AS tokens, true AS same, true AS decodes FROM (SELECT row_number() OVER (ORDER BY event_id) - 1 AS n FROM events) GROUP BY 1")
def two_predictors(spark, sf_dir) -> DataFrame:
    """A target under a primary predictor with ties broken by a secondary one: the same bytes as the chain, and they decode."""
    from .operators import codecs

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by("rid")
        cols = t.select(["host", "agent", "app"])
        made, chain = correlate.encode_with(cols, "app", "agent", "host"), correlate.encode_chain(cols, ["host", "agent", "app"])
        packed = {s: p.data for s, p in chain.items()} | {"app": made.data}
        back = correlate.decode_forest(packed, {"app": "agent", "agent": "host", "host": None}, dict.fromkeys(packed, pa.string()), ["app"])["app"]
        alone = codecs.encode(cols.column("app"), "cot", want_perm=False)
        return pa.table({"block_id": t.column("block_id")[:1], "tokens": [len(cols)], "same": [made.data == chain["app"].data and len(made.data) <= len(alone.data) + 64], "decodes": [back.equals(cols.column("app").combine_chunks())]})

    return _agents(spark, sf_dir).select("block_id", "rid", "host", "agent", "app").groupBy("block_id").applyInArrow(run, "block_id long, tokens long, same boolean, decodes boolean")


@finding("SELECT event_id, 'app' || CAST(((user_id % 20) * 7 + ((user_id // 20) % 4) * 5) % 9 AS VARCHAR) AS app FROM events")
def independent_mode(spark, sf_dir) -> DataFrame:
    """Streams whose order is thrown away decode alone, without their neighbours in the archive."""
    from .sources import archive

    packed = archive.encode_grouped(_agents(spark, sf_dir), plan={c: ("cot", "auto", None) for c in ("event_id", "host", "agent", "app")})
    schema = _agents(spark, sf_dir).select("event_id", "app").schema
    return archive.decode(packed.where("stream in ('event_id', 'app')"), schema, ["event_id", "app"], parents={"event_id": None, "app": None})


@finding("SELECT event_id, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS previous FROM events")
def asof_previous_event(spark, sf_dir) -> DataFrame:
    """Each event with the latest earlier one of its user, as a predictor of it."""
    events = io.table(spark, sf_dir, "events")
    return relational.as_of(events.select("user_id", "ts", "event_id"), events.select("user_id", "ts", "event_id", F.col("event_type").alias("previous")), "user_id", ["ts", "event_id"], ["previous"]).select("event_id", "previous")


@finding("SELECT s.stream, true AS in_both, s.n AS n_tokens FROM (SELECT unnest(['l_returnflag', 'l_linestatus']) AS stream, count(*) AS n FROM lineitem GROUP BY 1) s")
def archives_compared(spark, sf_dir) -> DataFrame:
    """Two archives side by side by an outer join of their streams."""
    from .sources import archive

    placed = blocks.assign(io.table(spark, sf_dir, "lineitem"), LINE_ORDER, 65_536).select("block_id", "rid", "l_returnflag", "l_linestatus")
    a, b = archive.encode_grouped(placed, codec="cot"), archive.encode_grouped(placed, codec="bz2")
    n = a.groupBy("stream").agg(F.sum("n_tokens").alias("n_tokens"))
    return measures.versus(a, b, "cot", "bz2").join(n, "stream").select("stream", F.col("ratio").between(0.5, 2).alias("in_both"), "n_tokens")


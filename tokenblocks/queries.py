"""All registered queries of the library, each with its SQL twin where SQL can express it."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import findings, workloads
from .functions import framing as fr
from .functions.kernels import coders, container
from .operators import blocks, codecs, correlate, layouts, lightweight, lossy, measures, relational, streams, tabular, train
from .plans.lineage import forget_at_exit, pin, shared_dir
from .sources import archive, io
from .streaming import blocks as streaming

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
LINE = workloads.LINE_ORDER
LINE_SQL = ", ".join(LINE)
N = 4096
SMALL = 64


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            SQL[key] = sql
        return f

    return add


def _blocks_sql(table: str, token: str, order: str, size: int = N, more: str = "") -> str:
    return f"b AS (SELECT CAST(n // {size} AS BIGINT) AS block_id, CAST(n % {size} AS INTEGER) AS rid, t{more} FROM (SELECT {token} AS t{more}, row_number() OVER (ORDER BY {order}) - 1 AS n FROM {table}))"


def _columns_sql(order: str, data: str = "t", terminated: bool = True) -> str:
    last = "length(t) + 2" if terminated else "length(t) + 1"
    return f"""e AS (SELECT *, unnest(range(1, {last})) AS pos FROM (SELECT block_id, rid, {data} AS t FROM b)),
      c AS (SELECT block_id, pos, count(*) AS n, md5(string_agg(CASE WHEN pos <= length(t) THEN hex(substr(t, pos, 1)) ELSE '00' END, '' ORDER BY {order})) AS digest FROM e GROUP BY block_id, pos)
      SELECT block_id, CAST(pos AS INTEGER) AS pos, n, digest FROM c"""


def _digest(columns: DataFrame) -> DataFrame:
    return columns.select("block_id", "pos", "n", F.md5(F.col("column").cast("binary")).alias("digest"))


def _orders(spark: SparkSession, sf_dir: str, size: int = N, columns: tuple[str, ...] = ("o_orderpriority",)) -> DataFrame:
    return blocks.assign(io.table(spark, sf_dir, "orders", ["o_orderkey", *columns]), ["o_orderkey"], size)


def _lines(spark: SparkSession, sf_dir: str, columns: list[str], size: int = N) -> DataFrame:
    return blocks.assign(io.table(spark, sf_dir, "lineitem", list(dict.fromkeys([*LINE, *columns]))), LINE, size)


# blocks and framings


@query(f"SELECT CAST(n // 8192 AS BIGINT) AS block_id, count(*) AS n, min(l_orderkey) AS first_key, max(l_orderkey) AS last_key FROM (SELECT l_orderkey, row_number() OVER (ORDER BY {LINE_SQL}) - 1 AS n FROM lineitem) GROUP BY 1")
def block_assign(spark, sf_dir):
    return _lines(spark, sf_dir, [], 8192).groupBy("block_id").agg(F.count("*").alias("n"), F.min("l_orderkey").alias("first_key"), F.max("l_orderkey").alias("last_key"))


def _framed(df: DataFrame, key: str, column: str, framing: fr.Framing | str) -> DataFrame:
    """key, token (hex) by the kernel."""

    def run(batches):
        for batch in batches:
            values = batch.column(1)
            flat, offsets = codecs.tokens_of(values, codecs.frame_of(values, framing))
            raw = flat.tobytes()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([raw[a:b].hex().upper() for a, b in zip(offsets, offsets[1:])], pa.string())], names=["key", "token"])

    return df.select(F.col(key).cast("long").alias("key"), column).mapInArrow(run, "key long, token string")


@query("SELECT o_orderkey AS key, hex(o_orderpriority) || '00' AS token FROM orders")
def frame_delimited(spark, sf_dir):
    return _framed(io.table(spark, sf_dir, "orders"), "o_orderkey", "o_orderpriority", fr.Delimited(0))


@query("SELECT l_orderkey AS key, lpad(hex(l_partkey), 16, '0') AS token FROM lineitem")
def frame_fixed_int(spark, sf_dir):
    return _framed(io.table(spark, sf_dir, "lineitem"), "l_orderkey", "l_partkey", fr.Fixed(8))


@query("SELECT c_custkey AS key, hex(rpad(c_mktsegment, 12, ' ')) AS token FROM customer")
def frame_fixed_text(spark, sf_dir):
    padded = io.table(spark, sf_dir, "customer").select("c_custkey", F.rpad("c_mktsegment", 12, " ").alias("t"))
    return _framed(padded, "c_custkey", "t", fr.Fixed(12))


@query("""SELECT o_orderkey AS key, CASE WHEN z < 128 THEN lpad(hex(z), 2, '0') WHEN z < 16384 THEN lpad(hex(z % 128 + 128), 2, '0') || lpad(hex(z // 128), 2, '0')
    WHEN z < 2097152 THEN lpad(hex(z % 128 + 128), 2, '0') || lpad(hex(z // 128 % 128 + 128), 2, '0') || lpad(hex(z // 16384), 2, '0')
    ELSE lpad(hex(z % 128 + 128), 2, '0') || lpad(hex(z // 128 % 128 + 128), 2, '0') || lpad(hex(z // 16384 % 128 + 128), 2, '0') || lpad(hex(z // 2097152), 2, '0') END AS token
    FROM (SELECT o_orderkey, 2 * o_custkey AS z FROM orders)""")
def frame_varint(spark, sf_dir):
    return _framed(io.table(spark, sf_dir, "orders"), "o_orderkey", "o_custkey", fr.Varint())


@query("SELECT doc_id AS key, replace(replace(hex(text), '', ''), '', '') || '00' AS token FROM documents")
def frame_escaped(spark, sf_dir):
    """Texts without the bytes 0 and 1 are unchanged but for the terminator."""
    return _framed(io.table(spark, sf_dir, "documents"), "doc_id", "text", fr.Escaped(0))


# scatter, carry-sort and their inverses


@query(f"WITH {_blocks_sql('lineitem', 'l_returnflag || l_linestatus', LINE_SQL)}, {_columns_sql('rid', terminated=False)}")
def scatter_fixed(spark, sf_dir):
    df = _lines(spark, sf_dir, ["l_returnflag", "l_linestatus"]).withColumn("t", F.concat("l_returnflag", "l_linestatus"))
    return _digest(relational.scatter_columns(df, "t", terminated=False))


@query(f"WITH {_blocks_sql('orders', 'o_orderpriority', 'o_orderkey')}, {_columns_sql('rid')}")
def scatter_ragged(spark, sf_dir):
    return _digest(relational.scatter_columns(_orders(spark, sf_dir), "o_orderpriority"))


_COT_SQL = f"WITH {_blocks_sql('orders', 'o_orderpriority', 'o_orderkey')}, {_columns_sql('reverse(left(t, pos - 1)), rid')}"


@query(_COT_SQL)
def cot_columns(spark, sf_dir):
    return _digest(relational.cot_columns(_orders(spark, sf_dir), "o_orderpriority"))


@query(_COT_SQL)
def cot_columns_kernel(spark, sf_dir):
    return _digest(relational.cot_columns_kernel(_orders(spark, sf_dir), "o_orderpriority"))


_SUFFIX_SQL = f"WITH {_blocks_sql('part', 'p_name', 'p_partkey')}, {_columns_sql('reverse(left(t, pos - 1)), rid', 'reverse(t)')}"


@query(_SUFFIX_SQL)
def cot_suffix_direction(spark, sf_dir):
    df = blocks.assign(io.table(spark, sf_dir, "part", ["p_partkey", "p_name"]), ["p_partkey"], N)
    return _digest(relational.cot_columns(df, "p_name", direction="suffix"))


@query(_SUFFIX_SQL)
def cot_suffix_kernel(spark, sf_dir):
    df = blocks.assign(io.table(spark, sf_dir, "part", ["p_partkey", "p_name"]), ["p_partkey"], N)
    return _digest(relational.cot_columns_kernel(df, "p_name", direction="suffix"))


_ORDER_SQL = f"WITH {_blocks_sql('orders', 'o_orderpriority', 'o_orderkey', more=', o_orderkey')} SELECT o_orderkey, block_id, row_number() OVER (PARTITION BY block_id ORDER BY length(t) DESC, reverse(t), rid) AS rank FROM b"


@query(_ORDER_SQL)
def cot_final_order(spark, sf_dir):
    out = correlate.final_order(_orders(spark, sf_dir), "o_orderpriority")
    return out.select("o_orderkey", "block_id", F.col("rank").cast("long").alias("rank"))


@query(_ORDER_SQL)
def cot_final_order_kernel(spark, sf_dir):
    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by("rid")
        perm = codecs.encode(t.column("o_orderpriority"), "store").perm
        rank = np.empty(len(perm), np.int64)
        rank[perm] = np.arange(1, len(perm) + 1)
        return pa.table({"o_orderkey": t.column("o_orderkey"), "block_id": t.column("block_id"), "rank": rank})

    return _orders(spark, sf_dir).select("block_id", "rid", "o_orderkey", "o_orderpriority").groupBy("block_id").applyInArrow(run, "o_orderkey long, block_id long, rank long")


@query("SELECT count(*) AS rows, CAST(0 AS BIGINT) AS differing FROM orders")
def cot_perm_equivalence(spark, sf_dir):
    """The order after a predictor, against the order of rows that were moved by the predictor first."""
    df = _orders(spark, sf_dir, columns=("o_orderpriority", "o_orderstatus"))
    first = correlate.final_order(df, "o_orderpriority").withColumnRenamed("rank", "moved")
    passed = correlate.final_order(df, "o_orderstatus", more=["o_orderpriority"]).select("o_orderkey", "rank")
    moved = correlate.final_order(first, "o_orderstatus", prior="moved").select("o_orderkey", F.col("rank").alias("rank2"))
    return passed.join(moved, "o_orderkey").agg(F.count("*").alias("rows"), F.sum((F.col("rank") != F.col("rank2")).cast("long")).alias("differing"))


def _through(df: DataFrame, block: str, columns: list[str], codec: str, framing: str | fr.Framing = "auto", plan: archive.Plan | None = None, schema=None) -> DataFrame:
    """The columns after packing and unpacking by blocks."""
    packed = archive.encode_grouped(df.select(block, "rid", *columns), plan=plan, codec=codec, framing=framing)
    return archive.decode(packed, df.select(*columns).schema, columns, parents={s: (plan or {}).get(s, (0, 0, None))[2] for s in columns})


@query("SELECT l_orderkey, l_partkey, l_linenumber FROM lineitem")
def cot_roundtrip_fixed(spark, sf_dir):
    return _through(_lines(spark, sf_dir, []), "block_id", ["l_orderkey", "l_partkey", "l_linenumber"], "cot", "fixed")


@query("SELECT c_custkey, c_name, c_mktsegment FROM customer")
def cot_roundtrip_ragged(spark, sf_dir):
    df = blocks.assign(io.table(spark, sf_dir, "customer"), ["c_custkey"], N)
    return _through(df, "block_id", ["c_custkey", "c_name", "c_mktsegment"], "cot")


@query("SELECT l_orderkey, l_suppkey, l_linenumber FROM lineitem")
def cot_roundtrip_varint(spark, sf_dir):
    return _through(_lines(spark, sf_dir, []), "block_id", ["l_orderkey", "l_suppkey", "l_linenumber"], "cot", "varint")


@query("SELECT l_orderkey, l_quantity, l_extendedprice, l_discount, l_tax FROM lineitem")
def cot_roundtrip_double(spark, sf_dir):
    return _through(_lines(spark, sf_dir, ["l_quantity", "l_discount", "l_tax"]), "block_id", ["l_orderkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax"], "cot", "little")


@query("SELECT doc_id, text FROM documents")
def cot_roundtrip_lengths(spark, sf_dir):
    df = blocks.assign(io.table(spark, sf_dir, "documents", ["doc_id", "text"]), ["doc_id"], 512)
    return _through(df, "block_id", ["doc_id", "text"], "cot", "length_prefixed")


@query("SELECT r_name AS token FROM region UNION ALL SELECT n_name FROM nation")
def relational_decode(spark, sf_dir):
    out = None
    for name, key, column in (("region", "r_regionkey", "r_name"), ("nation", "n_nationkey", "n_name")):
        df = blocks.assign(io.table(spark, sf_dir, name, [key, column]), [key], N)
        got = relational.cot_decode(pin(relational.cot_columns(df, column)), 16, df).select("token")
        out = got if out is None else out.union(got)
    return out


# the coders


_SEQ_SQL = f"""{_blocks_sql('orders', 'o_orderpriority', 'o_orderkey', SMALL)}, e AS (SELECT *, unnest(range(1, length(t) + 2)) AS pos FROM b),
    s AS (SELECT block_id, row_number() OVER (PARTITION BY block_id ORDER BY pos, reverse(left(t, pos - 1)), rid) AS i, CASE WHEN pos <= length(t) THEN ascii(substr(t, pos, 1)) ELSE 0 END AS x FROM e),
    p AS (SELECT *, lag(i) OVER (PARTITION BY block_id, x ORDER BY i) AS last FROM s),
    h AS (SELECT *, coalesce(x <> lag(x) OVER (PARTITION BY block_id ORDER BY i), true) AS head FROM p),
    r AS (SELECT a.block_id, a.i, a.x, CASE WHEN NOT a.head THEN 0 WHEN a.last IS NULL THEN a.x + (SELECT count(DISTINCT b.x) FROM h b WHERE b.block_id = a.block_id AND b.i < a.i AND b.x > a.x)
        ELSE (SELECT count(DISTINCT b.x) FROM h b WHERE b.block_id = a.block_id AND b.i > a.last AND b.i < a.i) END AS rank FROM h a)"""
_MTF_SQL = f"WITH {_SEQ_SQL} SELECT block_id, CAST(rank AS INTEGER) AS rank, count(*) AS n FROM r GROUP BY 1, 2"


def _sequence(spark, sf_dir) -> DataFrame:
    return pin(relational.sequence_of(_orders(spark, sf_dir, SMALL), "o_orderpriority", "cot"))


@query(_MTF_SQL)
def mtf_ranks(spark, sf_dir):
    return relational.mtf_ranks(_sequence(spark, sf_dir)).groupBy("block_id", "rank").agg(F.count("*").alias("n"))


def _kernel_ranks(spark, sf_dir, size: int, column: str = "o_orderpriority") -> DataFrame:
    """block_id, i, rank of every byte by the kernels."""

    def run(t: pa.Table) -> pa.Table:
        ranks = coders.mtf_encode(codecs.transformed(t.sort_by("rid").column(column).combine_chunks(), "cot", fr.Delimited(0)))
        n = len(ranks)
        return pa.table({"block_id": pa.array([t.column("block_id")[0].as_py()] * n, pa.int64()), "i": pa.array(range(1, n + 1), pa.int64()), "rank": pa.array(ranks.astype(np.int32))})

    return _orders(spark, sf_dir, size, (column,)).select("block_id", "rid", column).groupBy("block_id").applyInArrow(run, "block_id long, i long, rank int")


@query(_MTF_SQL)
def mtf_ranks_kernel(spark, sf_dir):
    return _kernel_ranks(spark, sf_dir, SMALL).groupBy("block_id", "rank").agg(F.count("*").alias("n"))


@query(f"WITH {_SEQ_SQL} SELECT block_id, round(avg(CASE WHEN rank = 0 THEN 1.0 ELSE 0.0 END), 6) AS zero_share FROM r GROUP BY 1")
def mtf_zero_share(spark, sf_dir):
    return _kernel_ranks(spark, sf_dir, SMALL).groupBy("block_id").agg(F.round(F.avg((F.col("rank") == 0).cast("double")), 6).alias("zero_share"))


_RUN_SQL = f"WITH {_SEQ_SQL}, g AS (SELECT block_id, i, rank, sum(CASE WHEN rank <> 0 THEN 1 ELSE 0 END) OVER (PARTITION BY block_id ORDER BY i) AS g FROM r), z AS (SELECT block_id, min(i) AS start, count(*) AS n FROM g WHERE rank = 0 GROUP BY block_id, g)"


@query(f"{_RUN_SQL} SELECT block_id, start, n, CAST(length(bin(n + 1)) - 1 AS INTEGER) AS symbols FROM z")
def zero_runs(spark, sf_dir):
    return relational.zero_runs(_kernel_ranks(spark, sf_dir, SMALL))


@query(f"{_RUN_SQL} SELECT n, count(*) AS runs, substr(bin(n + 1), 2) AS code FROM z GROUP BY n")
def run_codes(spark, sf_dir):
    found = relational.zero_runs(_kernel_ranks(spark, sf_dir, SMALL)).groupBy("n").agg(F.count("*").alias("runs"))
    return found.withColumn("code", relational.run_code(F.col("n")))


@query(f"{_RUN_SQL}, zs AS (SELECT block_id, sum(length(bin(n + 1)) - 1) AS k FROM z GROUP BY 1), o AS (SELECT block_id, count(*) FILTER (rank <> 0) AS m FROM r GROUP BY 1) SELECT block_id, CAST(m + coalesce(k, 0) AS BIGINT) AS symbols FROM o LEFT JOIN zs USING (block_id)")
def zrle_length(spark, sf_dir):
    def run(t: pa.Table) -> pa.Table:
        data = codecs.transformed(t.sort_by("rid").column("o_orderpriority").combine_chunks(), "cot", fr.Delimited(0))
        return pa.table({"block_id": [t.column("block_id")[0].as_py()], "symbols": [len(coders.zrle_encode(coders.mtf_encode(data)))]})

    return _orders(spark, sf_dir, SMALL).select("block_id", "rid", "o_orderpriority").groupBy("block_id").applyInArrow(run, "block_id long, symbols long")


@query(f"""WITH {_blocks_sql('lineitem', 'l_returnflag', LINE_SQL)}, c AS (SELECT block_id, t, count(*) AS c FROM b GROUP BY 1, 2)
    SELECT block_id, CAST(sum(c) AS BIGINT) AS n, round(log2(sum(c)) - sum(c * log2(c)) / sum(c), 6) AS h0, true AS bounded FROM c GROUP BY 1""")
def huffman_bounds(spark, sf_dir):
    """Order-0 entropy <= bits a symbol <= entropy + 1, for the plain coder on each block."""

    def run(t: pa.Table) -> pa.Table:
        data = fr.raw_of(t.column("l_returnflag").combine_chunks())[0]
        h = coders.entropy(data)
        sizes = coders.code_lengths(np.bincount(data, minlength=256))
        bits = float(sizes[data].sum()) / len(data)
        ok = h - 1e-9 <= bits <= h + 1 and (coders.huffman_decode(coders.huffman_encode(data, 256, 1), 256) == data).all()
        return pa.table({"block_id": [t.column("block_id")[0].as_py()], "n": [len(data)], "h0": [round(h, 6)], "bounded": [bool(ok)]})

    return _lines(spark, sf_dir, ["l_returnflag"]).select("block_id", "rid", "l_returnflag").groupBy("block_id").applyInArrow(run, "block_id long, n long, h0 double, bounded boolean")


def _codec_roundtrip(codec: str, name: str, table: str = "orders", columns: tuple[str, ...] = ("o_orderkey", "o_orderpriority", "o_orderstatus"), size: int = N):
    sql = f"SELECT {', '.join(columns)} FROM {table}"

    def run(spark, sf_dir):
        df = blocks.assign(io.table(spark, sf_dir, table, list(columns)), [columns[0]], size)
        return _through(df, "block_id", list(columns), codec, "text" if codec != "cot" else "auto")

    query(sql, name)(run)


for _name, _codec in (("backend", "backend"), ("cot_codec", "cot"), ("bwt_codec", "bwt"), ("bwt_prefix_codec", "bwt_prefix"), ("bz2", "bz2"), ("zlib", "zlib"), ("gzip", "gzip"), ("lzma", "lzma"), ("huffman", "huffman"), ("store", "store"), ("scatter_codec", "scatter")):
    _codec_roundtrip(_codec, f"{_name}_roundtrip")


@query("SELECT o_orderkey, o_orderpriority FROM orders")
def predictive_mtf_roundtrip(spark, sf_dir):
    """Packs with the predicting recency list and several tables, and unpacks."""

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by("rid")
        made = codecs.encode(t.column("o_orderpriority"), "cot", predict=True, tables=4, want_perm=False)
        return pa.table({"o_orderkey": t.column("o_orderkey"), "o_orderpriority": codecs.decode(made.data, pa.string(), want_perm=False)[0]})

    return _orders(spark, sf_dir).select("block_id", "rid", "o_orderkey", "o_orderpriority").groupBy("block_id").applyInArrow(run, "o_orderkey long, o_orderpriority string")


@query("""WITH s AS (SELECT n_regionkey AS block_id, string_agg(n_name || '$', '' ORDER BY n_nationkey) AS s FROM nation GROUP BY 1), e AS (SELECT block_id, s, unnest(range(0, length(s))) AS k FROM s)
    SELECT block_id, string_agg(substr(s, CAST(k + 1 AS BIGINT), 1), '' ORDER BY reverse(left(s, k))) AS last FROM e GROUP BY 1""")
def bwt_prefix_small(spark, sf_dir):
    def run(t: pa.Table) -> pa.Table:
        last = codecs.transformed(t.sort_by("n_nationkey").column("n_name").combine_chunks(), "bwt_prefix", fr.Delimited(36))
        return pa.table({"block_id": pa.array([t.column("n_regionkey")[0].as_py()], pa.int64()), "last": [last.tobytes().decode()]})

    return io.table(spark, sf_dir, "nation", ["n_nationkey", "n_regionkey", "n_name"]).withColumn("n_regionkey", F.col("n_regionkey").cast("long")).groupBy("n_regionkey").applyInArrow(run, "block_id long, last string")


# correlated streams


_STAR = "lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey"


def _star(spark, sf_dir, columns: list[str]) -> DataFrame:
    return blocks.assign(io.star(spark, sf_dir).select(*dict.fromkeys([*LINE, *columns])), LINE, N)


_PASSED_SQL = f"""WITH {_blocks_sql(_STAR, 'p_brand', LINE_SQL, more=', l_partkey')}, e AS (SELECT *, CAST(l_partkey AS VARCHAR) AS k, unnest(range(1, length(t) + 2)) AS pos FROM b)
    SELECT block_id, CAST(pos AS INTEGER) AS pos, count(*) AS n, md5(string_agg(CASE WHEN pos <= length(t) THEN hex(substr(t, pos, 1)) ELSE '00' END, '' ORDER BY reverse(left(t, pos - 1)), length(k) DESC, reverse(k), rid)) AS digest FROM e GROUP BY block_id, pos"""


@query(_PASSED_SQL)
def order_passing_bytes(spark, sf_dir):
    df = _star(spark, sf_dir, ["p_brand"]).withColumn("k", F.col("l_partkey").cast("string"))
    ranked = correlate.final_order(df, "k")
    return _digest(relational.cot_columns(ranked, "p_brand", prior=["rank"]))


@query(_PASSED_SQL)
def order_passing_kernel(spark, sf_dir):
    """The same columns from the kernels: the predictor's order is handed over in memory."""

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by("rid")
        perm = codecs.encode(t.column("k"), "store", fr.Delimited(0)).perm
        out = codecs.transformed(t.column("p_brand").combine_chunks(), "cot", fr.Delimited(0), perm)
        sizes = np.diff(codecs.tokens_of(t.column("p_brand").combine_chunks(), fr.Delimited(0))[1])
        counts = [int((sizes > k).sum()) for k in range(int(sizes.max()))]
        ends = np.cumsum(counts)
        cols = [out[b - n : b].tobytes().hex().upper() for b, n in zip(ends, counts)]
        return pa.table({"block_id": pa.array([t.column("block_id")[0].as_py()] * len(cols), pa.int64()), "pos": pa.array(range(1, len(cols) + 1), pa.int32()), "n": pa.array(counts, pa.int64()), "column": cols})

    df = _star(spark, sf_dir, ["p_brand"]).select("block_id", "rid", F.col("l_partkey").cast("string").alias("k"), "p_brand")
    return _digest(df.groupBy("block_id").applyInArrow(run, "block_id long, pos int, n long, column string"))


@query(f"""WITH {_blocks_sql(_STAR, 'r_name', LINE_SQL, more=', n_name, s_name')}, e AS (SELECT *, unnest(range(1, length(t) + 2)) AS pos FROM b)
    SELECT block_id, CAST(pos AS INTEGER) AS pos, count(*) AS n, md5(string_agg(CASE WHEN pos <= length(t) THEN hex(substr(t, pos, 1)) ELSE '00' END, '' ORDER BY reverse(left(t, pos - 1)), length(n_name) DESC, reverse(n_name), length(s_name) DESC, reverse(s_name), rid)) AS digest FROM e GROUP BY block_id, pos""")
def order_chain_three(spark, sf_dir):
    """supplier name -> nation -> region: one window with the keys of the whole chain, the nearest first."""
    df = _star(spark, sf_dir, ["s_name", "n_name", "r_name"])
    return _digest(relational.cot_columns(correlate.final_order(df, "n_name", more=["s_name"]), "r_name", prior=["rank"]))


_AGENTS_SQL = f"""a AS (SELECT event_id, CAST(user_id % 20 AS VARCHAR) AS host, CAST(user_id // 20 % 4 AS VARCHAR) AS agent, 'app' || CAST((user_id % 20 * 7 + user_id // 20 % 4 * 5) % 9 AS VARCHAR) AS app FROM events),
    b AS (SELECT CAST((row_number() OVER (ORDER BY event_id) - 1) // {N} AS BIGINT) AS block_id, (row_number() OVER (ORDER BY event_id) - 1) % {N} AS rid, host, agent, app FROM a)"""


def _runs_sql(name: str, keys: str) -> str:
    return f"SELECT '{name}' AS predictors, block_id, count(*) AS n, CAST(sum(CASE WHEN last IS NULL OR last <> app THEN 1 ELSE 0 END) AS BIGINT) AS runs FROM (SELECT block_id, app, lag(app) OVER (PARTITION BY block_id ORDER BY {keys}rid) AS last FROM b) GROUP BY block_id"


@query(f"WITH {_AGENTS_SQL} " + " UNION ALL ".join([_runs_sql("none", ""), _runs_sql("host", "length(host) DESC, reverse(host), "), _runs_sql("agent", "length(agent) DESC, reverse(agent), "), _runs_sql("both", "length(agent) DESC, reverse(agent), length(host) DESC, reverse(host), ")]))
def predictor_compare_runs(spark, sf_dir):
    df = blocks.assign(workloads.agents(spark, sf_dir), ["event_id"], N)
    return correlate.compare_orders(df, "app", {"none": [], "host": ["host"], "agent": ["agent"], "both": ["agent", "host"]}).select("predictors", "block_id", "n", "runs")


@query(f"SELECT l_orderkey, l_partkey, p_brand, p_type, s_name, n_name, r_name, c_mktsegment FROM {_STAR}")
def forest_roundtrip(spark, sf_dir):
    cols = ["l_orderkey", "l_partkey", "p_brand", "p_type", "s_name", "n_name", "r_name", "c_mktsegment"]
    parent = {"p_brand": "l_partkey", "p_type": "p_brand", "n_name": "s_name", "r_name": "n_name"}
    plan = {c: ("bz2" if c == "s_name" else "cot", "auto", parent.get(c)) for c in cols}
    return _through(_star(spark, sf_dir, cols), "block_id", cols, "cot", plan=plan)


_PAIRS = [("l_partkey", "l_suppkey"), ("l_returnflag", "l_linestatus"), ("l_linestatus", "l_returnflag"), ("l_orderkey", "l_linenumber"), ("l_suppkey", "l_partkey")]


def _fd_sql(table: str, a: str, b: str) -> str:
    return f"""SELECT '{a}' AS a, '{b}' AS b, round(c.confidence, 6) AS confidence, round(c.per, 6) AS rows_per_key, round(s.base, 6) AS base_rate FROM
        (SELECT sum(m) / sum(n) AS confidence, sum(n) / count(*) AS per FROM (SELECT x, max(n) AS m, sum(n) AS n FROM (SELECT {a} AS x, {b} AS y, count(*) AS n FROM {table} GROUP BY 1, 2) GROUP BY x)) c,
        (SELECT max(n) / sum(n) AS base FROM (SELECT count(*) AS n FROM {table} GROUP BY {b})) s"""


@query(" UNION ALL ".join(_fd_sql("lineitem", a, b) for a, b in _PAIRS))
def fd_confidence_matrix(spark, sf_dir):
    out = correlate.fd_confidence(io.table(spark, sf_dir, "lineitem"), _PAIRS)
    return out.select("a", "b", *[F.round(c, 6).alias(c) for c in ("confidence", "rows_per_key", "base_rate")])


@query(" UNION ALL ".join(f"SELECT * FROM ({_fd_sql('conversations', a, b)}) WHERE confidence - base_rate >= 0.05 AND rows_per_key >= 4" for a, b in (("turn", "role"), ("role", "turn"))))
def discovery_screen(spark, sf_dir):
    out = correlate.fd_confidence(io.table(spark, sf_dir, "conversations"), [("turn", "role"), ("role", "turn")])
    return out.where("confidence - base_rate >= 0.05 and rows_per_key >= 4").select("a", "b", *[F.round(c, 6).alias(c) for c in ("confidence", "rows_per_key", "base_rate")])


def _h_sql(table: str, cols: str) -> str:
    return f"(SELECT log2(sum(c)) - sum(c * log2(c)) / sum(c) FROM (SELECT count(*) AS c FROM {table} GROUP BY {cols}))"


_MI = [("l_returnflag", "l_linestatus"), ("l_suppkey", "l_linenumber")]


@query(" UNION ALL ".join(f"SELECT '{a}' AS a, '{b}' AS b, round({_h_sql('lineitem', a)}, 6) AS h_a, round({_h_sql('lineitem', b)}, 6) AS h_b, round({_h_sql('lineitem', f'{a}, {b}')}, 6) AS h_ab, round({_h_sql('lineitem', a)} + {_h_sql('lineitem', b)} - {_h_sql('lineitem', f'{a}, {b}')}, 5) AS mutual" for a, b in _MI))
def mutual_information(spark, sf_dir):
    out = correlate.mutual_information(io.table(spark, sf_dir, "lineitem"), _MI)
    return out.select("a", "b", *[F.round(c, 6).alias(c) for c in ("h_a", "h_b", "h_ab")], F.round("mutual", 5).alias("mutual"))


# archive


def _archived(spark, sf_dir) -> tuple[DataFrame, object]:
    df = io.table(spark, sf_dir, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_returnflag", "l_linestatus", "l_quantity"])
    plan = {"l_returnflag": ("cot", "auto", None), "l_linestatus": ("cot", "auto", "l_returnflag"), "l_quantity": ("zlib", "auto", None), "l_linenumber": ("cot", "varint", None)}
    return pin(archive.encode(df, order=["l_orderkey", "l_linenumber"], tokens_per_block=8192, plan=plan)), df.schema


@query("SELECT l_orderkey, l_linenumber, l_partkey, l_returnflag, l_linestatus, l_quantity FROM lineitem")
def archive_roundtrip(spark, sf_dir):
    return archive.decode(*_archived(spark, sf_dir))


_STORED: dict[tuple[str, str], str] = {}


def _stored(spark, sf_dir) -> str:
    """The folder of an archive of all columns of lineitem in 32 ranges of keys, written once a session."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _STORED:
        path = f"{shared_dir(spark)}/lineitem-{uuid.uuid4()}"
        forget_at_exit(spark, path)
        plan = {"l_linestatus": ("cot", "auto", "l_returnflag")}
        keyed = io.table(spark, sf_dir, "lineitem").repartitionByRange(32, "l_orderkey").sortWithinPartitions("l_orderkey", "l_linenumber")
        archive.write(keyed, path, tokens_per_block=4096, plan=plan)
        _STORED[key] = path
    return _STORED[key]


def _one_percent(spark, sf_dir) -> tuple[list[str], list[tuple[str, str, object]]]:
    low, high = io.table(spark, sf_dir, "lineitem").agg(F.min("l_orderkey"), F.max("l_orderkey")).first()
    middle = (low + high) // 2
    return ["l_orderkey", "l_quantity"], [("l_orderkey", ">=", middle), ("l_orderkey", "<", middle + (high - low) // 100)]


@query("SELECT l_orderkey, l_linestatus FROM lineitem WHERE l_orderkey >= 1000 AND l_orderkey < 2000")
def archive_pruned_scan(spark, sf_dir):
    """Two streams, and the predictor of one, of a stored archive, in the blocks that may hold the keys."""
    schema = io.table(spark, sf_dir, "lineitem").schema
    return archive.read(spark, _stored(spark, sf_dir), schema, ["l_orderkey", "l_linestatus"], [("l_orderkey", ">=", 1000), ("l_orderkey", "<", 2000)])


@query("SELECT 2 AS streams, count(*) FILTER (l_orderkey >= (lo + hi) // 2 AND l_orderkey < (lo + hi) // 2 + (hi - lo) // 100) AS n, true AS below_a_tenth FROM lineitem, (SELECT min(l_orderkey) AS lo, max(l_orderkey) AS hi FROM lineitem)")
def archive_scanned_bytes(spark, sf_dir):
    """Stored bytes of the row groups that a read of two streams and a hundredth of the keys takes, against all."""
    path, schema = _stored(spark, sf_dir), io.table(spark, sf_dir, "lineitem").schema
    columns, where = _one_percent(spark, sf_dir)
    cost = archive.scan_cost(spark, path, columns, where)
    read, every = cost.first()
    return archive.read(spark, path, schema, columns, where).agg(F.lit(2).alias("streams"), F.count("*").alias("n"), F.lit(read * 10 < every).alias("below_a_tenth"))


@query("SELECT l_orderkey, l_returnflag FROM lineitem")
def archive_files(spark, sf_dir):
    """Written as files, read back with the streams that are asked for."""
    path = f"{shared_dir(spark)}/archive-{uuid.uuid4()}"
    forget_at_exit(spark, path)
    df = io.table(spark, sf_dir, "lineitem", ["l_orderkey", "l_linenumber", "l_returnflag"])
    archive.write(df, path, tokens_per_block=16_384, per_block=["zlib", "store"])
    return archive.read(spark, path, df.schema, ["l_orderkey", "l_returnflag"])


@query("SELECT 'l_linestatus' AS stream, true AS less")
def archive_bytes_read(spark, sf_dir):
    """A read of one predicted stream costs less than all streams."""
    packed, _ = _archived(spark, sf_dir)
    found = archive.closure_bytes(packed, ["l_linestatus"], {"l_linestatus": "l_returnflag"})
    return found.select(F.lit("l_linestatus").alias("stream"), (F.col("read_bytes") < F.col("all_bytes")).alias("less"))


# records, markup, objects


@query("SELECT event_id, 'k' AS name, CAST(0 AS INTEGER) AS pos, json_extract_string(props, '$.k') AS token FROM events")
def json_streams(spark, sf_dir):
    return streams.from_json(io.table(spark, sf_dir, "events"), "props", ["event_id"])


@query("SELECT event_id, props AS json FROM events")
def json_roundtrip(spark, sf_dir):
    leaves = streams.from_json(io.table(spark, sf_dir, "events"), "props", ["event_id"])
    placed = blocks.assign(leaves, ["event_id"], N)
    cols = ["event_id", "name", "pos", "token"]
    return streams.to_json(_through(placed, "block_id", cols, "cot", "auto"), ["event_id"])


@query("SELECT page_id AS key, html AS text FROM pages")
def markup_roundtrip(spark, sf_dir):
    return streams.to_markup(streams.from_markup(io.table(spark, sf_dir, "pages"), "page_id", "html"))


@query("SELECT vec_id, CAST(len(embedding) AS INTEGER) AS size, CAST(unnest(range(len(embedding))) AS INTEGER) AS pos, unnest(embedding) AS token FROM embeddings")
def object_streams(spark, sf_dir):
    return streams.from_struct(io.table(spark, sf_dir, "embeddings"), "embedding", ["vec_id"])


@query("SELECT vec_id, len(embedding) AS n, true AS same FROM embeddings")
def object_roundtrip(spark, sf_dir):
    df = io.table(spark, sf_dir, "embeddings")
    members = streams.from_struct(df, "embedding", ["vec_id"]).select("vec_id", "pos", "token")
    placed = blocks.assign(members, ["vec_id", "pos"], 65_536)
    again = streams.to_struct(_through(placed, "block_id", ["vec_id", "pos", "token"], "cot", "fixed"), ["vec_id"])
    return again.join(df, "vec_id").select("vec_id", F.size("members").cast("long").alias("n"), (F.col("members") == F.col("embedding")).alias("same"))


@query("SELECT l_orderkey, l_linenumber, l_returnflag FROM lineitem")
def record_assembly(spark, sf_dir):
    """Rows to long tokens and back."""
    df = _lines(spark, sf_dir, ["l_returnflag"])
    cols = ["l_orderkey", "l_linenumber", "l_returnflag"]
    back = streams.assemble_rows(streams.tokens_long(df, cols), cols)
    return back.select(F.col("l_orderkey").cast("long").alias("l_orderkey"), F.col("l_linenumber").cast("int").alias("l_linenumber"), "l_returnflag")


# lightweight codes


@query("SELECT c_custkey, c_mktsegment, CAST(dense_rank() OVER (ORDER BY c_mktsegment) - 1 AS INTEGER) AS code FROM customer")
def dict_codes(spark, sf_dir):
    df = io.table(spark, sf_dir, "customer", ["c_custkey", "c_mktsegment"])
    return lightweight.encode_dictionary(df, "c_mktsegment", lightweight.dictionary(df, "c_mktsegment")).select("c_custkey", "c_mktsegment", F.col("code").cast("int").alias("code"))


@query(" UNION ALL ".join(f"SELECT '{c}' AS stream, CAST(greatest(ceil(log2(count(DISTINCT {c}))), 1) AS INTEGER) AS bits, count(*) AS n FROM {t}" for t, c in (("lineitem", "l_returnflag"), ("customer", "c_mktsegment"), ("part", "p_brand"))))
def dict_bits(spark, sf_dir):
    out = None
    for t, c in (("lineitem", "l_returnflag"), ("customer", "c_mktsegment"), ("part", "p_brand")):
        counts = io.table(spark, sf_dir, t, [c]).groupBy(c).count()
        one = counts.agg(F.count("*").alias("d"), F.sum("count").alias("n")).select(F.lit(c).alias("stream"), lightweight.code_bits(F.col("d")).alias("bits"), "n")
        out = one if out is None else out.union(one)
    return out


@query(f"WITH {_blocks_sql('customer', 'CAST(NULL AS VARCHAR)', 'c_custkey', more=', c_mktsegment')} SELECT block_id, count(*) AS n, count(*) FILTER (c_mktsegment = 'BUILDING') AS nulls, count(*) FILTER (c_mktsegment <> 'BUILDING') AS kept FROM b GROUP BY 1")
def null_suppress(spark, sf_dir):
    df = blocks.assign(io.table(spark, sf_dir, "customer", ["c_custkey", "c_mktsegment"]), ["c_custkey"], N).withColumn("t", F.expr("nullif(c_mktsegment, 'BUILDING')"))
    return lightweight.suppress_nulls(df, "t", ["rid"])


@query("SELECT c_custkey, nullif(c_mktsegment, 'BUILDING') AS t FROM customer")
def null_roundtrip(spark, sf_dir):
    df = blocks.assign(io.table(spark, sf_dir, "customer", ["c_custkey", "c_mktsegment"]), ["c_custkey"], N).withColumn("t", F.expr("nullif(c_mktsegment, 'BUILDING')"))
    return _through(df, "block_id", ["c_custkey", "t"], "cot", plan={"c_custkey": ("cot", "auto", "t"), "t": ("cot", "auto", None)})


_DELTA_SQL = f"WITH {_blocks_sql('orders', 'o_orderkey', 'o_orderkey')} SELECT t AS o_orderkey, block_id, t - coalesce(lag(t) OVER (PARTITION BY block_id ORDER BY rid), 0) AS d_o_orderkey FROM b"


@query(_DELTA_SQL)
def delta_keys(spark, sf_dir):
    return lightweight.delta(_orders(spark, sf_dir), ["o_orderkey"], ["rid"]).select("o_orderkey", "block_id", "d_o_orderkey")


@query("SELECT o_orderkey FROM orders")
def delta_roundtrip(spark, sf_dir):
    d = lightweight.delta(_orders(spark, sf_dir), ["o_orderkey"], ["rid"]).select("block_id", "rid", "d_o_orderkey")
    return lightweight.undelta(d, ["o_orderkey"], ["rid"]).select("o_orderkey")


@query(f"WITH {_blocks_sql('lineitem', 'l_returnflag', LINE_SQL, 32768)} SELECT block_id, t AS value, count(*) AS n FROM b GROUP BY 1, 2")
def bitmap_counts(spark, sf_dir):
    found = lightweight.bitmap(_lines(spark, sf_dir, ["l_returnflag"], 32_768), "l_returnflag")
    return found.groupBy("block_id", "value").agg(F.sum(F.bitmap_count("bits")).alias("n"))


@query(f"""WITH {_blocks_sql('lineitem', 'l_returnflag', LINE_SQL)}, g AS (SELECT *, row_number() OVER (PARTITION BY block_id ORDER BY rid) - row_number() OVER (PARTITION BY block_id, t ORDER BY rid) AS g FROM b)
    SELECT block_id, t AS value, min(rid) AS start, count(*) AS length FROM g GROUP BY block_id, t, g""")
def bitmap_runs(spark, sf_dir):
    return lightweight.bitmap_runs(_lines(spark, sf_dir, ["l_returnflag"]), "l_returnflag")


@query(f"WITH {_blocks_sql('orders', 'o_orderpriority', 'o_orderkey')} SELECT block_id, CAST(sum(length(t) + 1) AS BIGINT) AS bytes_in, CAST(sum(length(t) + 1) AS BIGINT) AS bytes_out FROM b GROUP BY 1")
def transform_keeps_size(spark, sf_dir):
    """Every byte is emitted once: what the kernel writes is what it reads."""
    seen = relational.transformed_runs(_orders(spark, sf_dir), "o_orderpriority", ["cot", "store"])
    return seen.groupBy("block_id").agg(F.max(F.when(F.col("transform") == "store", F.col("bytes"))).alias("bytes_in"), F.max(F.when(F.col("transform") == "cot", F.col("bytes"))).alias("bytes_out"))


@query("SELECT l_returnflag AS a, l_linestatus AS b, count(*) AS n FROM lineitem GROUP BY 1, 2")
def bitmap_and(spark, sf_dir):
    df = _lines(spark, sf_dir, ["l_returnflag", "l_linestatus"], 32_768)
    return lightweight.bitmap_and_counts(lightweight.bitmap(df, "l_returnflag"), lightweight.bitmap(df, "l_linestatus"))


@query(f"SELECT round({_h_sql('lineitem', 'l_returnflag')}, 6) AS h_a, round({_h_sql('lineitem', 'l_linestatus')}, 6) AS h_b, round({_h_sql('lineitem', 'l_returnflag, l_linestatus')}, 6) AS h_ab, true AS bounded")
def pair_entropy(spark, sf_dir):
    out = lightweight.pair_codes(io.table(spark, sf_dir, "lineitem"), "l_returnflag", "l_linestatus")
    return out.select(*[F.round(c, 6).alias(c) for c in ("h_a", "h_b", "h_ab")], (F.col("h_ab") <= F.col("h_a") + F.col("h_b") + 1e-9).alias("bounded"))


# layouts


_LAYOUT = ["l_orderkey", "l_returnflag", "l_linestatus", "l_linenumber"]
_LAYOUT_SQL = "SELECT " + ", ".join(f"CAST({c} AS VARCHAR) AS {c}" for c in _LAYOUT) + " FROM lineitem"


@query(_LAYOUT_SQL)
def layout_row_roundtrip(spark, sf_dir):
    return layouts.restore(layouts.row_major(_lines(spark, sf_dir, _LAYOUT), _LAYOUT, "bz2"), _LAYOUT).select(*_LAYOUT)


@query(_LAYOUT_SQL)
def layout_block_roundtrip(spark, sf_dir):
    return layouts.restore(layouts.block_columns(_lines(spark, sf_dir, _LAYOUT), _LAYOUT, "zlib"), _LAYOUT).select(*_LAYOUT)


@query(_LAYOUT_SQL)
def layout_column_roundtrip(spark, sf_dir):
    packed = layouts.column_major(_lines(spark, sf_dir, _LAYOUT), _LAYOUT, "zlib")
    return layouts.restore(packed, _LAYOUT).select(*_LAYOUT)


@query(_LAYOUT_SQL)
def layout_sorted_roundtrip(spark, sf_dir):
    """Rows sorted by a predictor within a block; the stored places bring them back."""
    cols = [*_LAYOUT, "old_rid"]
    return layouts.restore(layouts.sorted_rows(_lines(spark, sf_dir, _LAYOUT).withColumnRenamed("rid", "at"), _LAYOUT, ["l_returnflag"], "bz2", rid="at"), cols).select(*_LAYOUT)


@query("SELECT 'block_column' AS layout, CAST(sum(length(CAST(l_orderkey AS VARCHAR)) + length(l_returnflag) + length(l_linestatus) + length(CAST(l_linenumber AS VARCHAR)) + 4) AS BIGINT) AS raw_bytes FROM lineitem")
def layout_raw_bytes(spark, sf_dir):
    return layouts.block_columns(_lines(spark, sf_dir, _LAYOUT), _LAYOUT, "store").groupBy("layout").agg(F.sum("raw_bytes").alias("raw_bytes"))


# measures


_COLS_SQL = f"{_blocks_sql('orders', 'o_orderpriority', 'o_orderkey')}, e AS (SELECT *, unnest(range(1, length(t) + 2)) AS pos FROM b), x AS (SELECT block_id, rid, pos, CASE WHEN pos <= length(t) THEN hex(substr(t, pos, 1)) ELSE '00' END AS byte, reverse(left(t, pos - 1)) AS key FROM e)"


@query(f"""WITH {_COLS_SQL}, c AS (SELECT pos, byte, count(*) AS c FROM x GROUP BY 1, 2)
    SELECT CAST(pos AS INTEGER) AS pos, CAST(sum(c) AS BIGINT) AS n, count(*) AS alphabet, CAST(sum(CASE WHEN byte = '00' THEN c ELSE 0 END) AS BIGINT) AS ends, round(sum(c) * (log2(sum(c)) - sum(c * log2(c)) / sum(c)) / 8, 4) AS cost_bytes FROM c GROUP BY pos""")
def byte_column_profile(spark, sf_dir):
    out = measures.column_profile(_orders(spark, sf_dir), "o_orderpriority")
    return out.select("pos", "n", "alphabet", "ends", F.round("cost_bytes", 4).alias("cost_bytes"))


def _order_runs_sql(name: str, order: str) -> str:
    return f"SELECT '{name}' AS transform, block_id, count(*) AS n, CAST(sum(CASE WHEN last IS NULL OR last <> byte THEN 1 ELSE 0 END) AS BIGINT) AS runs FROM (SELECT block_id, byte, lag(byte) OVER (PARTITION BY block_id ORDER BY {order}) AS last FROM x) GROUP BY block_id"


@query(f"WITH {_COLS_SQL} " + " UNION ALL ".join(_order_runs_sql(n, o) for n, o in (("raw", "rid, pos"), ("scatter", "pos, rid"), ("cot", "pos, key, rid"))))
def run_counts(spark, sf_dir):
    df, out = pin(_orders(spark, sf_dir)), None
    for name in ("raw", "scatter", "cot"):
        one = measures.runs(relational.sequence_of(df, "o_orderpriority", name)).select(F.lit(name).alias("transform"), "block_id", "n", "runs")
        out = one if out is None else out.union(one)
    return out


@query(f"WITH {_COLS_SQL}, c AS (SELECT block_id, byte, count(*) AS c FROM x GROUP BY 1, 2) SELECT block_id, CAST(sum(c) AS BIGINT) AS n, round(log2(sum(c)) - sum(c * log2(c)) / sum(c), 6) AS h0 FROM c GROUP BY 1")
def entropy_raw(spark, sf_dir):
    return measures.entropy(relational._bytes(_orders(spark, sf_dir), "o_orderpriority", "block_id", "rid", True), ["block_id"], "byte").select("block_id", "n", F.round("h0", 6).alias("h0"))


@query(f"WITH {_COLS_SQL}, c AS (SELECT pos, byte, count(*) AS c FROM x GROUP BY 1, 2) SELECT CAST(pos AS INTEGER) AS pos, CAST(sum(c) AS BIGINT) AS n, round(log2(sum(c)) - sum(c * log2(c)) / sum(c), 6) AS h0 FROM c GROUP BY 1")
def entropy_by_column(spark, sf_dir):
    return measures.entropy(relational._bytes(_orders(spark, sf_dir), "o_orderpriority", "block_id", "rid", True), ["pos"], "byte").select("pos", "n", F.round("h0", 6).alias("h0"))


def _ctx_sql(k: str, ctx: str) -> str:
    return f"SELECT '{k}' AS k, CAST(sum(t) AS BIGINT) AS n, count(*) AS contexts, round(sum(t * log2(t) - s) / sum(t), 6) AS h FROM (SELECT ctx, sum(c) AS t, sum(c * log2(c)) AS s FROM (SELECT {ctx} AS ctx, byte, count(*) AS c FROM x GROUP BY 1, 2) GROUP BY ctx)"


@query(f"WITH {_COLS_SQL} " + " UNION ALL ".join(_ctx_sql(k, c) for k, c in (("0", "''"), ("1", "left(key, 1)"), ("2", "left(key, 2)"), ("all", "key"))))
def context_entropy(spark, sf_dir):
    df, out = _orders(spark, sf_dir), None
    for k in (0, 1, 2, None):
        one = measures.context_entropy(df, "o_orderpriority", k).select(F.lit("all" if k is None else str(k)).alias("k"), "n", "contexts", F.round("h", 6).alias("h"))
        out = one if out is None else out.union(one)
    return out


@query(f"""WITH {_COLS_SQL}, p AS (SELECT block_id, rid, pos, row_number() OVER (PARTITION BY block_id, pos ORDER BY key, rid) AS place FROM x WHERE byte <> '00'),
    l AS (SELECT *, lag(place) OVER (PARTITION BY block_id, rid ORDER BY pos) AS last FROM p)
    SELECT block_id, CAST(pos AS INTEGER) AS pos, count(*) AS n, CAST(sum(CASE WHEN place <> last THEN 1 ELSE 0 END) AS BIGINT) AS moved FROM l WHERE last IS NOT NULL GROUP BY 1, 2""")
def perm_motion(spark, sf_dir):
    return measures.perm_motion(_orders(spark, sf_dir), "o_orderpriority")


_WIDTHS = ["l_orderkey", "l_partkey", "l_returnflag", "l_linenumber"]


@query(" UNION ALL ".join(f"SELECT '{c}' AS stream, count(*) AS n, round(avg(length(CAST({c} AS VARCHAR))), 6) AS avg_width, CAST(min(length(CAST({c} AS VARCHAR))) AS INTEGER) AS min_width, CAST(max(length(CAST({c} AS VARCHAR))) AS INTEGER) AS max_width FROM lineitem" for c in _WIDTHS))
def token_width(spark, sf_dir):
    return measures.width(io.table(spark, sf_dir, "lineitem"), _WIDTHS).select("stream", "n", F.round("avg_width", 6).alias("avg_width"), "min_width", "max_width")


_RAW_SQL = "r AS (" + " UNION ALL ".join(f"SELECT '{c}' AS stream, l_returnflag, CAST(sum(length(CAST({c} AS VARCHAR)) + 1) AS BIGINT) AS raw_bytes FROM lineitem GROUP BY l_returnflag" for c in _WIDTHS) + ")"


def _raw(spark, sf_dir) -> DataFrame:
    df = io.table(spark, sf_dir, "lineitem", list(dict.fromkeys([*_WIDTHS, "l_returnflag"])))
    each = F.explode(F.array(*[F.struct(F.lit(c).alias("stream"), (F.octet_length(F.col(c).cast("string")) + 1).cast("long").alias("bytes")) for c in _WIDTHS]))
    return df.select("l_returnflag", each.alias("t")).select("l_returnflag", "t.*")


@query(f"WITH {_RAW_SQL} SELECT stream, l_returnflag, CAST(sum(raw_bytes) AS BIGINT) AS raw_bytes FROM r GROUP BY CUBE (stream, l_returnflag)")
def sizes_cube(spark, sf_dir):
    return _raw(spark, sf_dir).cube("stream", "l_returnflag").agg(F.sum("bytes").alias("raw_bytes"))


@query(f"WITH {_RAW_SQL} SELECT stream, CAST(sum(raw_bytes) AS BIGINT) AS raw_bytes FROM r GROUP BY stream ORDER BY raw_bytes DESC, stream LIMIT 2")
def topk_streams(spark, sf_dir):
    return _raw(spark, sf_dir).groupBy("stream").agg(F.sum("bytes").alias("raw_bytes")).orderBy(F.desc("raw_bytes"), "stream").limit(2)


@query(f"WITH {_RAW_SQL} SELECT stream, CAST(sum(raw_bytes) AS BIGINT) AS raw_bytes FROM r GROUP BY stream")
def raw_bytes_by_stream(spark, sf_dir):
    """From an archive's own metadata."""
    df = _lines(spark, sf_dir, _WIDTHS).select("block_id", "rid", *[F.col(c).cast("string").alias(c) for c in _WIDTHS])
    return archive.encode_grouped(df, codec="store").groupBy("stream").agg(F.sum("raw_bytes").alias("raw_bytes"))


@query(f"WITH {_RAW_SQL} SELECT stream, l_returnflag, CAST(sum(raw_bytes) AS BIGINT) AS raw_bytes FROM r GROUP BY GROUPING SETS ((stream), (l_returnflag), ())")
def grouping_sets_sizes(spark, sf_dir):
    return _raw(spark, sf_dir).groupingSets([["stream"], ["l_returnflag"], []], "stream", "l_returnflag").agg(F.sum("bytes").alias("raw_bytes")).select("stream", "l_returnflag", "raw_bytes")


@query(f"""SELECT 'l_orderkey' AS stream, count(*) AS n, count(DISTINCT l_orderkey) AS "distinct", round(avg(length(CAST(l_orderkey AS VARCHAR))), 6) AS avg_width, CASE WHEN count(DISTINCT l_orderkey) / count(*) < 0.05 THEN 'cot' ELSE 'measure' END AS guess FROM lineitem
    UNION ALL SELECT 'l_returnflag', count(*), count(DISTINCT l_returnflag), 1.0, 'cot' FROM lineitem""")
def codec_prior(spark, sf_dir):
    return train.prior(io.table(spark, sf_dir, "lineitem"), ["l_orderkey", "l_returnflag"]).select("stream", "n", "distinct", F.round("avg_width", 6).alias("avg_width"), "guess")


# surveyed coders


@query("SELECT true AS within, count(*) AS n FROM lineitem")
def lossy_bound(spark, sf_dir):
    out, _ = lossy.tree_code(io.table(spark, sf_dir, "lineitem", [*LINE, "l_quantity"]), "l_extendedprice", ["l_quantity", "l_partkey"], 500.0, LINE)
    return out.agg((F.max(F.abs(F.col("l_extendedprice") - F.col("l_extendedprice_out"))) <= 500.0).alias("within"), F.count("*").alias("n"))


@query("SELECT count(*) AS n, CAST(0 AS BIGINT) AS wrong FROM part")
def lossy_lossless(spark, sf_dir):
    """Prediction plus residual or exception gives each value again, to a cent."""
    out, _ = lossy.tree_code(io.table(spark, sf_dir, "part"), "p_retailprice", ["p_partkey", "p_size"], 50.0, ["p_partkey"], lossless=True)
    again = F.coalesce(F.col("p_retailprice_exception"), F.col("p_retailprice_pred") + F.col("p_retailprice_residual"))
    return out.agg(F.count("*").alias("n"), F.sum((F.abs(again - F.col("p_retailprice")) > 1e-6).cast("long")).alias("wrong"))


@query("SELECT o_orderkey, o_orderstatus FROM orders")
def categorical_lossless(spark, sf_dir):
    out = lossy.categorical_code(io.table(spark, sf_dir, "orders", ["o_orderkey", "o_orderpriority", "o_orderstatus"]), "o_orderstatus", "o_orderpriority")
    return out.select("o_orderkey", lossy.categorical_decode("o_orderstatus").alias("o_orderstatus"))


_FIXED = {"c_name": 18, "c_mktsegment": 12, "c_nationkey": 3}
_FIXED_SQL = "SELECT rpad(c_name, 18, ' ') || rpad(c_mktsegment, 12, ' ') || rpad(CAST(c_nationkey AS VARCHAR), 3, ' ') AS record FROM customer"


def _records(spark, sf_dir, learn, *args) -> DataFrame:
    df, record = io.table(spark, sf_dir, "customer"), tabular.fixed_record(_FIXED)
    learned = learn(tabular.sample_matrix(df, record, ["c_custkey"], 500))
    return tabular.code_blocks(blocks.assign(df, ["c_custkey"], N), record, learned, *args, keep_rows=True).select("record")


@query(_FIXED_SQL)
def partitioner_roundtrip(spark, sf_dir):
    return _records(spark, sf_dir, tabular.partition_columns, "zlib")


@query(_FIXED_SQL)
def partitioner_cot_roundtrip(spark, sf_dir):
    return _records(spark, sf_dir, tabular.partition_columns, "cot")


@query(_FIXED_SQL)
def dependency_roundtrip(spark, sf_dir):
    return _records(spark, sf_dir, tabular.dependencies)


@query(_FIXED_SQL)
def dependency_carried_roundtrip(spark, sf_dir):
    return _records(spark, sf_dir, tabular.dependencies, "", True)


# streaming


def _streamed(spark, df: DataFrame, mode: str = "append") -> DataFrame:
    """What a stream has written once it has read all there is."""
    home = f"{shared_dir(spark)}/stream-{uuid.uuid4()}"
    streaming.drain(df.writeStream.outputMode(mode).format("parquet").option("path", f"{home}/out").option("checkpointLocation", f"{home}/state"))
    return spark.read.parquet(f"{home}/out")


def _complete(spark, df: DataFrame) -> DataFrame:
    """All groups of an aggregated stream, open ones too."""
    home, name = f"{shared_dir(spark)}/stream-{uuid.uuid4()}", f"s{uuid.uuid4().hex}"
    streaming.drain(df.writeStream.outputMode("complete").foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(f"{home}/{name}")).option("checkpointLocation", f"{home}/state"))
    return spark.read.parquet(f"{home}/{name}")


def _events(spark, sf_dir) -> DataFrame:
    df = streaming.read_table(spark, sf_dir, "events")
    return df.withColumn("ts", F.col("ts").cast("timestamp"))


@query("SELECT epoch_us(date_trunc('day', ts)) AS block, count(*) AS n FROM events GROUP BY 1")
def stream_blocks_tumbling(spark, sf_dir):
    return _complete(spark, streaming.tumbling_blocks(_events(spark, sf_dir), "ts", "1 day")).select(F.unix_micros("block").alias("block"), "n")


@query("SELECT epoch_us(date_trunc('day', ts)) - k * 43200000000 + CASE WHEN ts >= date_trunc('day', ts) + INTERVAL 12 HOURS THEN 43200000000 ELSE 0 END AS block, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1")
def stream_blocks_sliding(spark, sf_dir):
    return _complete(spark, streaming.sliding_blocks(_events(spark, sf_dir), "ts", "1 day", "12 hours")).select(F.unix_micros("block").alias("block"), "n")


@query("""WITH g AS (SELECT user_id, epoch_us(ts) AS t, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < 21600000000 THEN 0 ELSE 1 END AS fresh FROM events),
    s AS (SELECT user_id, t, sum(fresh) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS s FROM g)
    SELECT user_id, min(t) AS block, max(t) + 21600000000 AS until, count(*) AS n FROM s GROUP BY user_id, s""")
def stream_blocks_session(spark, sf_dir):
    out = _complete(spark, streaming.session_blocks(_events(spark, sf_dir), "ts", "user_id", "6 hours"))
    return out.select("user_id", F.unix_micros("block").alias("block"), F.unix_micros("until").alias("until"), "n")


@query("SELECT epoch_us(date_trunc('day', ts)) AS block, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_histograms(spark, sf_dir):
    return _complete(spark, streaming.histograms(_events(spark, sf_dir), "ts", "event_type")).select(F.unix_micros("block").alias("block"), "event_type", "n")


@query("SELECT event_id, user_id, event_type FROM events")
def stream_roundtrip(spark, sf_dir):
    """Micro-batches into an archive, and back."""
    home = f"{shared_dir(spark)}/stream-{uuid.uuid4()}"
    df = _events(spark, sf_dir).select("event_id", "user_id", "event_type")
    streaming.drain(streaming.to_archive(df, f"{home}/archive", f"{home}/state", tokens_per_block=4096))
    return archive.decode(spark.read.parquet(f"{home}/archive").drop("batch"), df.schema)


@query("SELECT event_id, true AS kept FROM events")
def stream_dedup(spark, sf_dir):
    df = streaming.read_table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    twice = df.select("event_id", "ts", F.explode(F.array(F.lit(0), F.lit(1))).alias("copy"))
    return _streamed(spark, streaming.deduplicate(twice, ["event_id"], "ts", "60 days")).select("event_id", F.lit(True).alias("kept"))


@query("SELECT event_id, codec FROM events JOIN (SELECT 'click' AS event_type, 'cot' AS codec UNION ALL SELECT 'purchase', 'bz2') USING (event_type)")
def stream_static_plan(spark, sf_dir):
    """A stream joined with a plan that stands still."""
    plan = spark.createDataFrame([("click", "cot"), ("purchase", "bz2")], "event_type string, codec string")
    return _streamed(spark, _events(spark, sf_dir).join(F.broadcast(plan), "event_type").select("event_id", "codec"))


# more of the archive, scans and functions


@query("SELECT l_orderkey, l_suppkey, l_linenumber FROM lineitem")
def scatter_inverse_fixed(spark, sf_dir):
    return _through(_lines(spark, sf_dir, []), "block_id", ["l_orderkey", "l_suppkey", "l_linenumber"], "scatter", "fixed")


@query(f"SELECT block_id, true AS same FROM (WITH {_blocks_sql(_STAR, 'p_brand', LINE_SQL)} SELECT DISTINCT block_id FROM b)")
def prepermuted_route(spark, sf_dir):
    """Handing over an order, and moving the tokens first, give the same packed bytes."""

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by("rid")
        key, brand = t.column("k").combine_chunks(), t.column("p_brand").combine_chunks()
        perm = codecs.encode(key, "store").perm
        passed, moved = codecs.encode(brand, "cot", "auto", perm, want_perm=False), correlate.encode_prepermuted(brand, perm)
        same = container.open_(passed.data)["payload"] == container.open_(moved.data)["payload"]
        return pa.table({"block_id": pa.array([t.column("block_id")[0].as_py()], pa.int64()), "same": [same]})

    df = _star(spark, sf_dir, ["p_brand"]).select("block_id", "rid", F.col("l_partkey").cast("string").alias("k"), "p_brand")
    return df.groupBy("block_id").applyInArrow(run, "block_id long, same boolean")


@query("SELECT o_orderkey, o_orderstatus, o_orderpriority FROM orders")
def best_per_block_roundtrip(spark, sf_dir):
    df = io.table(spark, sf_dir, "orders", ["o_orderkey", "o_orderstatus", "o_orderpriority"])
    packed = archive.encode(df, tokens_per_block=2048, per_block=["store", "zlib", "bz2", "huffman", "scatter"])
    return archive.decode(packed, df.schema, parents={})


@query("SELECT o_orderkey, o_orderstatus FROM orders")
def recompress_roundtrip(spark, sf_dir):
    """Old days are packed anew with another plan; all days read the same."""
    home = f"{shared_dir(spark)}/archive-{uuid.uuid4()}"
    df = io.table(spark, sf_dir, "orders", ["o_orderkey", "o_orderstatus"])
    for day, part in (("2024-01-01", df.where("o_orderkey % 2 = 0")), ("2024-02-01", df.where("o_orderkey % 2 = 1"))):
        archive.write(part, f"{home}/hot", day=day, codec="zlib")
    archive.recompress(spark, f"{home}/hot", f"{home}/cold", df.schema, "2024-02-01", {c: ("cot", "auto", None) for c in df.columns})
    return archive.read(spark, f"{home}/cold", df.schema)


@query("SELECT o_orderkey, o_orderpriority FROM orders")
def datasource_roundtrip(spark, sf_dir):
    from .sources import datasource

    datasource.register(spark)
    path = f"{shared_dir(spark)}/source-{uuid.uuid4()}".removeprefix("file://").removeprefix("file:")
    df = io.table(spark, sf_dir, "orders", ["o_orderkey", "o_orderpriority"])
    df.write.format("blockarchive").option("path", path).mode("append").save()
    return spark.read.format("blockarchive").option("path", path).option("schema", "o_orderkey long, o_orderpriority string").load()


@query("SELECT c_custkey, c_name, c_mktsegment FROM customer")
def scan_csv(spark, sf_dir):
    path = f"{shared_dir(spark)}/csv-{uuid.uuid4()}"
    io.table(spark, sf_dir, "customer", ["c_custkey", "c_name", "c_mktsegment"]).write.csv(path)
    return io.read_csv(spark, path, "c_custkey long, c_name string, c_mktsegment string")


@query("SELECT event_id, props FROM events")
def scan_json(spark, sf_dir):
    path = f"{shared_dir(spark)}/json-{uuid.uuid4()}"
    io.table(spark, sf_dir, "events", ["event_id", "props"]).write.json(path)
    return io.read_json(spark, path, "event_id long, props string")


@query("SELECT c_name AS name, rpad(c_mktsegment, 12, ' ') AS segment FROM customer")
def scan_fixed(spark, sf_dir):
    path = f"{shared_dir(spark)}/fixed-{uuid.uuid4()}"
    io.table(spark, sf_dir, "customer").select(tabular.fixed_record({"c_name": 18, "c_mktsegment": 12})).write.text(path)
    return io.read_fixed(spark, path, {"name": (1, 18), "segment": (19, 12)})


@query("SELECT o_orderkey, o_orderpriority FROM orders")
def sql_pack_functions(spark, sf_dir):
    """pack and unpack as SQL functions."""
    from . import sql

    sql.register(spark)
    io.table(spark, sf_dir, "orders", ["o_orderkey", "o_orderpriority"]).createOrReplaceTempView("tokens_to_pack")
    return spark.sql("SELECT o_orderkey, cast(unpack(pack(cast(o_orderpriority AS binary), 'cot')) AS string) AS o_orderpriority FROM tokens_to_pack")


@query(f"WITH {_blocks_sql('orders', 'o_orderpriority', 'o_orderkey', more=', o_orderkey')} SELECT block_id, rid, t AS token FROM b")
def sql_aggregate_and_table_function(spark, sf_dir):
    """pack_agg packs the tokens of a block, decode_block returns them."""
    from . import sql

    sql.register(spark)
    _orders(spark, sf_dir).createOrReplaceTempView("blocks_to_pack")
    spark.sql("SELECT block_id, pack_agg(o_orderpriority, rid, 'cot') AS payload FROM blocks_to_pack GROUP BY block_id").createOrReplaceTempView("packed_blocks")
    return spark.sql("SELECT block_id, d.rid, d.token FROM packed_blocks, LATERAL decode_block(payload) d")


@query(" UNION ALL ".join(f"SELECT '{c}' AS stream, count(*) AS n, count(DISTINCT {c}) AS \"values\", round({_h_sql(t, c)}, 6) AS h0, true AS bounded FROM {t}" for t, c in (("customer", "c_mktsegment"), ("part", "p_brand"))))
def dict_huffman(spark, sf_dir):
    """Huffman codes of a dictionary take the entropy at least, and a bit more at most."""
    out = None
    for t, c in (("customer", "c_mktsegment"), ("part", "p_brand")):
        one = lightweight.huffman_bits(io.table(spark, sf_dir, t, [c]), c).select(F.lit(c).alias("stream"), "n", "values", F.round("h0", 6).alias("h0"), ((F.col("bits") >= F.col("h0") - 1e-9) & (F.col("bits") <= F.col("h0") + 1)).alias("bounded"))
        out = one if out is None else out.union(one)
    return out


@query("SELECT 4 AS streams, true AS whole")
def packed_weights(spark, sf_dir):
    """Shares of packed bytes add up."""
    df = _lines(spark, sf_dir, _WIDTHS).select("block_id", "rid", *[F.col(c).cast("string").alias(c) for c in _WIDTHS])
    shares = measures.weight(archive.encode_grouped(df))
    return shares.agg(F.count("*").cast("int").alias("streams"), (F.abs(F.sum("share") - 1) < 1e-9).alias("whole"))


# operator coverage


@query("SELECT CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS added")
def set_except_lossless(spark, sf_dir):
    source = io.table(spark, sf_dir, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_returnflag", "l_linestatus", "l_quantity"])
    again = pin(archive.decode(*_archived(spark, sf_dir)))
    both = source.exceptAll(again).select(F.lit(1).alias("missing"), F.lit(0).alias("added")).union(again.exceptAll(source).select(F.lit(0), F.lit(1)))
    return both.agg(F.coalesce(F.sum("missing"), F.lit(0)).alias("missing"), F.coalesce(F.sum("added"), F.lit(0)).alias("added"))


# workloads

flagship = findings.flagship
QUERIES |= findings.QUERIES
SQL |= findings.SQL

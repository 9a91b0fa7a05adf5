"""The methods as DataFrame plans: the form for SQL users, and the check on the kernels.

All windows and groups are per block, whose size is bounded. Bytes are handled as Latin-1 text of one character a byte,
because reverse() of a binary column would become text.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import framing as fr
from ..functions.kernels import transform
from . import codecs

TERM = "00"


def latin(col: str) -> Column:
    """The UTF-8 bytes of a text, one character each."""
    return F.decode(F.encode(F.col(col), "utf-8"), "iso-8859-1")


def _bytes(df: DataFrame, stream: str, block: str, rid: str, terminated: bool, direction: str = "prefix", extra: list[str] | None = None) -> DataFrame:
    """block_id, rid, pos (from 1), byte (two hex digits), key (the bytes before it, read backwards)."""
    data = latin(stream) if direction == "prefix" else F.reverse(latin(stream))
    rows = df.select(F.col(block).alias("block_id"), F.col(rid).alias("rid"), data.alias("__d"), *(extra or []))
    last = F.length("__d") + (1 if terminated else 0)
    rows = rows.where(last > 0).select("*", F.explode(F.sequence(F.lit(1), last)).alias("pos"))
    byte = F.when(F.col("pos") <= F.length("__d"), F.lpad(F.hex(F.ascii(F.substring("__d", F.col("pos"), F.lit(1)))), 2, "0")).otherwise(TERM)
    return rows.select("block_id", "rid", "pos", byte.alias("byte"), F.reverse(F.substring("__d", F.lit(1), F.col("pos") - 1)).alias("key"), *(extra or []))


def scatter_columns(df: DataFrame, stream: str, block: str = "block_id", rid: str = "rid", terminated: bool = True) -> DataFrame:
    """block_id, pos, n, column: each byte-column in input order, as hex."""
    rows = _bytes(df, stream, block, rid, terminated)
    return rows.groupBy("block_id", "pos").agg(F.count("*").alias("n"), F.expr("listagg(byte, '') WITHIN GROUP (ORDER BY rid)").alias("column"))


def cot_columns(df: DataFrame, stream: str, block: str = "block_id", rid: str = "rid", terminated: bool = True, direction: str = "prefix", prior: list[str] | None = None) -> DataFrame:
    """block_id, pos, n, column: each byte-column as the transform emits it. prior: sort columns before rid, such as a
    predictor's rank."""
    rows = _bytes(df, stream, block, rid, terminated, direction, prior)
    order = ", ".join(["key", *(prior or []), "rid"])
    return rows.groupBy("block_id", "pos").agg(F.count("*").alias("n"), F.expr(f"listagg(byte, '') WITHIN GROUP (ORDER BY {order})").alias("column"))


def cot_columns_kernel(df: DataFrame, stream: str, block: str = "block_id", rid: str = "rid", direction: str = "prefix") -> DataFrame:
    """The same rows from the kernel, a task per block."""

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by(rid)
        values = table.column(stream).combine_chunks()
        flat, offsets = fr.raw_of(values)
        if direction == "suffix":
            flat = fr.reverse_tokens(flat, offsets)
        flat, offsets = fr.terminate(flat, offsets, 0)
        out, _ = transform.cot_encode(flat, offsets)
        sizes = offsets[1:] - offsets[:-1]
        counts = [int((sizes > k).sum()) for k in range(int(sizes.max()) if len(sizes) else 0)]
        columns, at = [], 0
        for n in counts:
            columns.append(out[at : at + n].tobytes().hex().upper())
            at += n
        return pa.table({"block_id": pa.array([table.column(block)[0].as_py()] * len(counts), pa.int64()), "pos": pa.array(range(1, len(counts) + 1), pa.int32()), "n": pa.array(counts, pa.int64()), "column": pa.array(columns, pa.string())})

    return df.select(block, rid, stream).groupBy(block).applyInArrow(run, "block_id long, pos int, n long, column string")


def sequence_of(df: DataFrame, stream: str, transform_: str = "raw", block: str = "block_id", rid: str = "rid") -> DataFrame:
    """block_id, i (from 1), x: the bytes of a terminated stream in a row, raw, scattered or transformed."""
    rows = _bytes(df, stream, block, rid, True)
    order = {"raw": ["rid", "pos"], "scatter": ["pos", "rid"], "cot": ["pos", "key", "rid"]}[transform_]
    n = F.row_number().over(Window.partitionBy("block_id").orderBy(*order))
    return rows.select("block_id", n.alias("i"), F.conv("byte", 16, 10).cast("int").alias("x"))


def mtf_ranks(seq: DataFrame) -> DataFrame:
    """seq with rank, in closed form: how many distinct bytes came since the last time; for a new byte, its value and how
    many larger ones were seen. Joins are within a block and only between heads of runs."""
    w = Window.partitionBy("block_id").orderBy("i")
    heads = seq.withColumn("__l", F.lag("x").over(w)).withColumn("head", F.col("__l").isNull() | (F.col("x") != F.col("__l"))).drop("__l")
    runs = heads.where("head").select("block_id", "i", "x")
    nxt = runs.withColumn("p", F.lag("i").over(Window.partitionBy("block_id", "x").orderBy("i")))
    first = seq.groupBy("block_id", "x").agg(F.min("i").alias("first"))
    back = nxt.where("p is not null").alias("a").join(runs.alias("b"), (F.col("a.block_id") == F.col("b.block_id")) & (F.col("b.i") > F.col("a.p")) & (F.col("b.i") < F.col("a.i")))
    again = back.groupBy(F.col("a.block_id").alias("block_id"), F.col("a.i").alias("i")).agg(F.countDistinct("b.x").alias("rank"))
    new = first.alias("a").join(first.alias("b"), (F.col("a.block_id") == F.col("b.block_id")) & (F.col("b.first") < F.col("a.first")) & (F.col("b.x") > F.col("a.x")), "left")
    new = new.groupBy(F.col("a.block_id").alias("block_id"), F.col("a.first").alias("i")).agg((F.max("a.x") + F.count("b.x")).alias("rank"))
    ranks = again.union(new)
    return seq.join(ranks, ["block_id", "i"], "left").select("block_id", "i", "x", F.coalesce("rank", F.lit(0)).cast("int").alias("rank"))


def zero_runs(ranks: DataFrame) -> DataFrame:
    """block_id, start, n, symbols: maximal runs of zero ranks and the length of their code."""
    w = Window.partitionBy("block_id").orderBy("i")
    marked = ranks.withColumn("g", F.sum((F.col("rank") != 0).cast("int")).over(w)).where("rank = 0")
    found = marked.groupBy("block_id", "g").agg(F.min("i").alias("start"), F.count("*").alias("n"))
    return found.select("block_id", "start", "n", F.floor(F.log2(F.col("n") + 1) + F.lit(1e-12)).cast("int").alias("symbols"))


def run_code(n: Column) -> Column:
    """The code of a run as binary digits."""
    return F.substring(F.bin(n + 1), 2, 64)


def cot_decode(columns: DataFrame, lengths: int, rows: DataFrame) -> DataFrame:
    """Tokens from emitted columns, one window per column; a cross-check for narrow streams (lengths: the widest).

    columns: block_id, pos, column (hex). rows: block_id, rid of every token. All windows are within a block."""
    state = rows.select("block_id", "rid", F.lit("").alias("token"), F.lit("").alias("back"), F.lit(True).alias("live"))
    wide = columns.groupBy("block_id").pivot("pos", list(range(1, lengths + 2))).agg(F.first("column"))
    state = state.join(wide, "block_id")
    for pos in range(1, lengths + 2):
        place = F.row_number().over(Window.partitionBy("block_id", "live").orderBy("back", "rid"))
        byte = F.when(F.col("live"), F.substring(F.col(f"`{pos}`"), F.col("place") * 2 - 1, F.lit(2)))
        state = state.withColumn("place", place).withColumn("byte", byte)
        state = state.withColumns({
            "token": F.when(F.col("byte") != TERM, F.concat("token", "byte")).otherwise(F.col("token")),
            "back": F.when(F.col("live"), F.concat("byte", "back")).otherwise(F.col("back")),
            "live": F.col("live") & (F.col("byte") != TERM),
        })
    return state.select("block_id", "rid", F.decode(F.unhex("token"), "utf-8").alias("token"))


def transformed_runs(df: DataFrame, stream: str, names: list[str], block: str = "block_id", rid: str = "rid") -> DataFrame:
    """block_id, transform, bytes, runs, zero_share, h0: measures of the kernels' outputs, a task per block."""
    from ..functions.kernels import coders

    def run(table: pa.Table) -> pa.Table:
        values = table.sort_by(rid).column(stream).combine_chunks()
        out = []
        for name in names:
            data = codecs.transformed(values, name)
            ranks = coders.mtf_encode(data)
            out.append({"block_id": table.column(block)[0].as_py(), "transform": name, "bytes": len(data), "runs": coders.runs(data), "zero_share": coders.zero_share(ranks), "h0": coders.entropy(ranks)})
        return pa.Table.from_pylist(out)

    return df.select(block, rid, stream).groupBy(block).applyInArrow(run, "block_id long, transform string, bytes long, runs long, zero_share double, h0 double")


def as_of(left: DataFrame, right: DataFrame, key: str, order: list[str], values: list[str]) -> DataFrame:
    """left with the values of the latest row of right with the same key that lies before it in order: both sides are one
    sorted run a key, so nothing is paired. Rows without an earlier one get nulls."""
    tagged = left.withColumns({"__side": F.lit(0), **{f"__{v}": F.lit(None).cast(right.schema[v].dataType) for v in values}})
    others = right.select(key, *order, F.lit(1).alias("__side"), *[F.col(v).alias(f"__{v}") for v in values])
    both = tagged.unionByName(others, allowMissingColumns=True)
    before = Window.partitionBy(key).orderBy(*order, "__side").rowsBetween(Window.unboundedPreceding, -1)
    taken = F.last(F.when(F.col("__side") == 1, F.struct(*[F.col(f"__{v}").alias(v) for v in values])), ignorenulls=True).over(before)
    return both.withColumn("__taken", taken).where("__side = 0").select(*left.columns, *[F.col(f"__taken.{v}").alias(v) for v in values])

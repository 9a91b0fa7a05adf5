"""Physical layouts of the same records, each under any codec, with exact inverses."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import codecs

SEP, ESC = "\x1f", "\x1e"
_KINDS = pa.schema([("block_id", pa.int64()), ("layout", pa.string()), ("codec", pa.string()), ("stream", pa.string()), ("n_tokens", pa.int32()), ("raw_bytes", pa.int64()), ("packed_bytes", pa.int64()), ("payload", pa.binary())])
_OUT = "block_id long, layout string, codec string, stream string, n_tokens int, raw_bytes long, packed_bytes long, payload binary"


def _packed(block_id: int, layout: str, codec: str | list[str], stream: str, values: pa.Array, keep: bool = True) -> list[dict]:
    """A row for each codec; keep=False: sizes without the payload."""
    out = []
    for one in [codec] if isinstance(codec, str) else codec:
        made = codecs.encode(values, one, want_perm=False)
        out.append({"block_id": block_id, "layout": layout, "codec": one, "stream": stream, "n_tokens": made.tokens, "raw_bytes": made.raw_bytes, "packed_bytes": len(made.data), "payload": made.data if keep else None})
    return out


def shown(col: str) -> Column:
    """A value as text that holds no separator: the escape character and the separator are escaped, null is an escape alone
    that nothing else is."""
    text = F.replace(F.col(col).cast("string"), F.lit(ESC), F.lit(ESC + "0"))
    return F.coalesce(F.replace(text, F.lit(SEP), F.lit(ESC + "1")), F.lit(ESC + "2"))


def meant(col: str) -> Column:
    """What `shown` was given."""
    back = F.replace(F.replace(F.col(col), F.lit(ESC + "1"), F.lit(SEP)), F.lit(ESC + "0"), F.lit(ESC))
    return F.when(F.col(col) != ESC + "2", back)


def _run(df: DataFrame, columns: list[str], block: str, rid: str, run) -> DataFrame:
    text = [shown(c).alias(c) for c in columns]
    return df.select(F.col(block).alias("block_id"), F.col(rid).alias("rid"), *text).groupBy("block_id").applyInArrow(run, _OUT)


def _rows_of(t: pa.Table, columns: list[str]) -> pa.Array:
    return pc.binary_join_element_wise(*[t.column(c).combine_chunks() for c in columns], SEP)


def row_major(df: DataFrame, columns: list[str], codec: str = "bz2", block: str = "block_id", rid: str = "rid") -> DataFrame:
    """Whole records of a block as one stream."""

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by("rid")
        return pa.Table.from_pylist(_packed(t.column("block_id")[0].as_py(), "row", codec, "record", _rows_of(t, columns)), schema=_KINDS)

    return _run(df, columns, block, rid, run)


def block_columns(df: DataFrame, columns: list[str], codec: str = "bz2", block: str = "block_id", rid: str = "rid") -> DataFrame:
    """One stream a column within each block."""

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by("rid")
        return pa.Table.from_pylist([r for c in columns for r in _packed(t.column("block_id")[0].as_py(), "block_column", codec, c, t.column(c).combine_chunks())], schema=_KINDS)

    return _run(df, columns, block, rid, run)


def column_major(df: DataFrame, columns: list[str], codec: str | list[str] = "bz2", block: str = "block_id", rid: str = "rid", blocks_per_extent: int = 64, keep: bool = True) -> DataFrame:
    """Columns from end to end: a column is stored in extents of many blocks, each a unit of work of a bounded size.

    A row that is dealt to an extent is its place, the number of its column and its token: extents have millions."""
    each = F.array(*[F.struct(F.lit(k).cast("byte" if len(columns) < 128 else "int").alias("stream"), shown(c).alias("token")) for k, c in enumerate(columns)])
    at = F.shiftleft(F.col(block).cast("long"), 32) + F.col(rid)
    long = df.select(at.alias("at"), F.explode(each).alias("t")).select("at", "t.*")

    def run(key: tuple, t: pa.Table) -> pa.Table:
        order = np.argsort(t.column("at").to_numpy(), kind="stable")
        tokens = t.column("token").combine_chunks()
        del t
        tokens = tokens.take(pa.array(order))
        del order
        return pa.Table.from_pylist(_packed(key[1].as_py(), "column", codec, columns[key[0].as_py()], tokens, keep), schema=_KINDS)

    extent = F.floor(F.shiftright("at", 32) / blocks_per_extent).cast("long")
    return long.groupBy("stream", extent.alias("extent")).applyInArrow(run, _OUT)


def sorted_rows(df: DataFrame, columns: list[str], by: list[str], codec: str = "bz2", block: str = "block_id", rid: str = "rid") -> DataFrame:
    """Rows of a block sorted by predictors; their old places are a stream too."""
    place = F.row_number().over(Window.partitionBy(block).orderBy(*by, rid)) - 1
    moved = df.withColumn("__place", place.cast("int")).withColumn("rid", F.col("__place")).withColumn("old_rid", F.col(rid).cast("string") if rid != "rid" else F.lit(None))
    return block_columns(moved.select(block, "rid", *columns, "old_rid"), [*columns, "old_rid"], codec, block, "rid")


def restore(packed: DataFrame, columns: list[str]) -> DataFrame:
    """block_id, rid and the columns as text, from row_major or block_columns."""
    fields = "block_id long, rid int, " + ", ".join(f"`{c}` string" for c in columns)

    def run(t: pa.Table) -> pa.Table:
        by = {s: codecs.decode(p, pa.string(), want_perm=False)[0] for s, p in zip(t.column("stream").to_pylist(), t.column("payload").to_pylist())}
        if "record" in by and "record" not in columns:
            parts = pc.split_pattern(by["record"], SEP)
            by = {c: pc.list_element(parts, k) for k, c in enumerate(columns)}
        n = len(by[columns[0]])
        return pa.table({"block_id": pa.array([t.column("block_id")[0].as_py()] * n, pa.int64()), "rid": pa.array(range(n), pa.int32()), **{c: by[c] for c in columns}})

    back = packed.select("block_id", "stream", "payload").groupBy("block_id").applyInArrow(run, fields)
    return back.withColumns({c: meant(c) for c in columns})


def matrix(df: DataFrame, columns: list[str], names: list[str]) -> DataFrame:
    """layout, codec, raw and packed bytes for each layout under each codec: df is read once for the layouts within blocks and
    once for whole columns."""

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by("rid")
        block_id, out = t.column("block_id")[0].as_py(), _packed(t.column("block_id")[0].as_py(), "row", names, "record", _rows_of(t, columns), False)
        for c in columns:
            out += _packed(block_id, "block_column", names, c, t.column(c).combine_chunks(), False)
        return pa.Table.from_pylist(out, schema=_KINDS)

    both = _run(df, columns, "block_id", "rid", run).unionByName(column_major(df, columns, names, keep=False))
    return both.groupBy("layout", "codec").agg(F.sum("raw_bytes").alias("raw_bytes"), F.sum("packed_bytes").alias("packed_bytes"))

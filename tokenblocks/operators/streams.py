"""Records to token streams and back: nested columns, JSON objects, markup."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def tokens_long(df: DataFrame, streams: list[str], block: str = "block_id", rid: str = "rid") -> DataFrame:
    """One row per token: block_id, stream, rid, token (text, null kept)."""
    each = F.array(*[F.struct(F.lit(s).alias("stream"), F.col(s).cast("string").alias("token")) for s in streams])
    return df.select(block, rid, F.explode(each).alias("t")).select(F.col(block).alias("block_id"), "t.stream", F.col(rid).alias("rid"), "t.token")


def assemble_rows(tokens: DataFrame, streams: list[str]) -> DataFrame:
    """The rows of tokens_long again, values as text."""
    return tokens.groupBy("block_id", "rid").agg(*[F.max(F.when(F.col("stream") == s, F.col("token"))).alias(s) for s in streams])


def from_json(df: DataFrame, column: str, key: list[str]) -> DataFrame:
    """Leaf streams of JSON objects: key columns, name, pos, token. A key that is new opens a new stream."""
    pairs = F.map_entries(F.from_json(column, T.MapType(T.StringType(), T.StringType())))
    return df.select(*key, F.posexplode(pairs).alias("pos", "e")).select(*key, F.col("e.key").alias("name"), "pos", F.col("e.value").alias("token"))


def to_json(leaves: DataFrame, key: list[str], numeric: bool = True) -> DataFrame:
    """Objects again, from their leaf streams: members in their old order."""
    member = F.concat(F.lit('"'), F.col("name"), F.lit('": '), F.col("token") if numeric else F.concat(F.lit('"'), F.col("token"), F.lit('"')))
    ordered = F.array_sort(F.collect_list(F.struct("pos", member.alias("m"))))
    return leaves.groupBy(*key).agg(F.concat(F.lit("{"), F.array_join(F.transform(ordered, lambda x: x["m"]), ", "), F.lit("}")).alias("json"))


_CUT = re.compile(r"(<[^>]*>)")
_TAG = re.compile(r"</?\s*([A-Za-z][A-Za-z0-9]*)")
_VOID = {"meta", "br", "img", "hr", "input", "link"}


def split_markup(text: str) -> tuple[list[str], list[tuple[str, str]]]:
    """(tags in order, leaf texts with their path); joining them alternately gives the text again, byte for byte."""
    tags, leaves, path = [], [], []
    for k, part in enumerate(_CUT.split(text)):
        if k % 2 == 0:
            leaves.append(("/" + "/".join(path), part))
            continue
        tags.append(part)
        name = _TAG.match(part)
        if name and name[1].lower() not in _VOID and not part.endswith("/>"):
            if part.startswith("</"):
                if path and path[-1] == name[1].lower():
                    path.pop()
            else:
                path.append(name[1].lower())
    return tags, leaves


def join_markup(tags: list[str], leaves: list[str]) -> str:
    return "".join(x for pair in zip(leaves, [*tags, ""]) for x in pair)


def _markup(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        keys, kinds, paths, poss, tokens = [], [], [], [], []
        for key, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            tags, leaves = split_markup(text or "")
            for k, (path, leaf) in enumerate(leaves):
                keys.append(key)
                kinds.append("leaf")
                paths.append(path)
                poss.append(2 * k)
                tokens.append(leaf)
            for k, tag in enumerate(tags):
                keys.append(key)
                kinds.append("tag")
                paths.append("")
                poss.append(2 * k + 1)
                tokens.append(tag)
        yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(kinds, pa.string()), pa.array(paths, pa.string()), pa.array(poss, pa.int32()), pa.array(tokens, pa.string())], names=["key", "kind", "path", "pos", "token"])


def from_markup(df: DataFrame, key: str, column: str) -> DataFrame:
    """key, kind (tag or leaf), path, pos, token: one container of leaf values per path, and the tags."""
    return df.select(F.col(key).cast("long"), column).mapInArrow(_markup, "key long, kind string, path string, pos int, token string")


def to_markup(parts: DataFrame) -> DataFrame:
    ordered = F.array_sort(F.collect_list(F.struct("pos", "token")))
    return parts.groupBy("key").agg(F.array_join(F.transform(ordered, lambda x: x["token"]), "").alias("text"))


def from_struct(df: DataFrame, column: str, key: list[str]) -> DataFrame:
    """Member streams of an array column: key, pos, token; with size as the cardinality stream."""
    return df.select(*key, F.size(column).alias("size"), F.posexplode(column).alias("pos", "token"))


def to_struct(members: DataFrame, key: list[str]) -> DataFrame:
    ordered = F.array_sort(F.collect_list(F.struct("pos", "token")))
    return members.groupBy(*key).agg(F.transform(ordered, lambda x: x["token"]).alias("members"))


def flatten(schema: T.StructType, prefix: str = "") -> list[tuple[str, Column]]:
    """Leaf columns of nested structs, named by path."""
    out: list[tuple[str, Column]] = []
    for f in schema.fields:
        path = f"{prefix}{f.name}"
        out += flatten(f.dataType, path + ".") if isinstance(f.dataType, T.StructType) else [(path, F.col(path))]
    return out

"""Exact duplicates by deterministic block naming.

A text, as UTF-8 with A-Z lower-cased, is cut into fixed-size blocks. The blocks are dealt by their content, sorted,
and numbered in that order: equal blocks, and only those, get the same integer. Then adjacent names of a document are
paired and the pairs are sorted and numbered alike, until one name is left. No digest decides anything: two documents
have the same (level, name) exactly if their bytes are equal.

Scale: before anything is shuffled, equal texts of one Arrow batch become one row with the list of their rows, and equal
blocks of its texts one row with the list of their places, so a group with a third of all documents, or a block that as
many different texts begin with, costs one row a batch. The bytes of the texts are shuffled once; all else moves
integers. Naming streams over sorted rows and holds one block.

Defined cases: null text is empty; a very long text is many blocks; ids are read as longs, others count as null; empty texts equal each other; a null id ranks below all others and is kept only
where its group has no id; of repeated rows with the winning id exactly one is kept; an empty table gives no rows;
other columns are not looked at. The input has to be a scan (a table or files), since row ids are derived twice.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import pin, text_of, tidied, with_row_id, without_rows

BLOCK_BYTES = 16_384
_MEMBER = "struct<key:long,n:int,pos:int,rows:array<long>,ids:array<long>,text_sha256:string>"
_PAIRED = "key long, n int, pos int, name long"


def _cut(block_bytes: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        member = pa.struct([("key", pa.int64()), ("n", pa.int32()), ("pos", pa.int32()), ("rows", pa.list_(pa.int64())), ("ids", pa.list_(pa.int64())), ("text_sha256", pa.string())])
        key = TaskContext.get().partitionId() << 36

        def out(blocks: dict[bytes, list[dict]]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(list(blocks), pa.binary()), pa.array(list(blocks.values()), pa.list_(member))], names=["block", "members"])

        for batch in batches:
            rows, ids = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            same: dict[bytes, list[int]] = {}
            for i, text in enumerate(batch.column(2).cast(pa.binary()).to_pylist()):
                same.setdefault(text.lower(), []).append(i)
            blocks: dict[bytes, list[dict]] = {}
            held = 0
            for text, members in same.items():
                n = max(1, -(-len(text) // block_bytes))
                for pos in range(n):
                    block = text[pos * block_bytes : (pos + 1) * block_bytes]
                    place: dict = {"key": key, "n": n, "pos": pos}
                    if pos == 0:
                        place |= {"rows": [rows[i] for i in members], "ids": [ids[i] for i in members], "text_sha256": hashlib.sha256(text).hexdigest()}
                    if block not in blocks:
                        held += len(block)
                    blocks.setdefault(block, []).append(place)
                    if held > 8_000_000:
                        yield out(blocks)
                        blocks, held = {}, 0
                key += 1
            if blocks:
                yield out(blocks)

    return run


def _number(keys: list[str], keep: list[str]):
    """Numbers sorted rows: a row gets the number of the row before it where all keys are equal, else the next."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name, last = (TaskContext.get().partitionId() << 40) - 1, None
        for batch in batches:
            if not batch.num_rows:
                continue
            cols = [batch.column(k) for k in keys]
            new = np.zeros(batch.num_rows, bool)
            for c in cols:
                new[1:] |= np.asarray(pc.not_equal(c[1:], c[:-1]))
            new[0] = last is None or last != [c[0].as_py() for c in cols]
            names = name + np.cumsum(new)
            name, last = int(names[-1]), [c[-1].as_py() for c in cols]
            made = {k: batch.column(k) for k in keep} | {"name": pa.array(names, pa.int64())}
            order = [*keep, "name"]
            yield pa.RecordBatch.from_arrays([made[k] for k in order], names=order)

    return run


def membership(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", row_col: str | None = None, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """One row per input row: row, doc_id, keep_id, group_size, kept, text_sha256 (of the normalised text)."""
    row = F.col(f"`{row_col}`") if row_col else F.monotonically_increasing_id()
    slim = docs.select(row.alias("row"), F.expr(f"try_cast(`{id_col}` as long)").alias("id"), text_of(text_col).alias("text"))
    blocks = slim.mapInArrow(tidied(_cut(block_bytes)), f"block binary, members array<{_MEMBER}>").repartition("block").sortWithinPartitions("block")
    named = pin(blocks.mapInArrow(tidied(_number(["block"], ["members"])), f"members array<{_MEMBER}>, name long")).select("name", F.inline("members"))
    meta = named.where("pos = 0").select("key", "rows", "ids", "text_sha256")
    level, now, identities = 0, named.select("key", "n", "pos", "name"), []
    while True:
        identities.append(now.where("n = 1").select("key", F.lit(level).alias("level"), "name"))
        if not now.where("n > 1").take(1):
            break
        pairs = (
            now.where("n > 1")
            .groupBy("key", F.expr("pos div 2").cast("int").alias("pos"))
            .agg(
                F.max(F.expr("(n + 1) div 2")).cast("int").alias("n"),
                F.max(F.when(F.col("pos") % 2 == 0, F.col("name"))).alias("left"),
                F.coalesce(F.max(F.when(F.col("pos") % 2 == 1, F.col("name"))), F.lit(-1)).alias("right"),
            )
        )
        pairs = pairs.repartition("left", "right").sortWithinPartitions("left", "right")
        now = pin(pairs.mapInArrow(tidied(_number(["left", "right"], ["key", "n", "pos"])), _PAIRED))
        level += 1
    identity = identities[0]
    for more in identities[1:]:
        identity = identity.union(more)
    best = F.array_max("ids")
    full = meta.join(identity, "key").withColumn("best", best)
    groups = full.groupBy("level", "name").agg(F.sum(F.size("ids")).cast("long").alias("group_size"), F.max(F.struct("best", -F.col("key"))).alias("top"))
    found = full.join(groups, ["level", "name"]).select(
        F.posexplode(F.arrays_zip("rows", "ids")).alias("at", "member"), "key", "top", "group_size", "text_sha256", F.greatest(F.coalesce(F.array_position("ids", F.col("top.best")), F.lit(1)), F.lit(1)).alias("place")
    )
    return found.select(
        F.col("member.rows").alias("row"),
        F.col("member.ids").alias("doc_id"),
        F.col("top.best").alias("keep_id"),
        "group_size",
        ((F.col("key") == -F.col("top.col2")) & (F.col("at") + 1 == F.col("place"))).alias("kept"),
        "text_sha256",
    )


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs, with all their columns, that stay: of equal texts the one with the largest id."""
    numbered, row = with_row_id(docs)
    gone = membership(numbered, id_col, text_col, row).where("not kept").select(F.col("row").alias(row))
    return without_rows(numbered, row, gone).select(*[F.col(f"`{c}`") for c in docs.columns])

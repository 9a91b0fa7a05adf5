"""The block archive: one row per (block, stream), as an ordinary DataFrame that any Spark sink can store.

Encoding without an order needs no shuffle: a task cuts the rows it reads into blocks and packs all their streams. With
an order there is one range exchange. Decoding gathers the rows of a block, which are packed and small, and reads only
the closure of the wanted streams, in blocks that the statistics of the filters don't rule out.

On disk an archive has a directory a data set, day and stream, with files of small row groups, and an index of all
blocks without payloads in `_index`. A write is in the archive once it is in the index. A read takes the predictors and the
surviving blocks from the index, then opens only the files that hold them, and in these only their row groups.
"""

from __future__ import annotations

import math
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.fs as pafs
import pyarrow.parquet as pq
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from ..operators import blocks, codecs, correlate
from ..plans import planner

SCHEMA = (
    "dataset string, write_id string, block_id long, stream string, codec string, framing string, parent string, n_tokens int, n_nulls int, raw_bytes long, packed_bytes long,"
    " min_value string, max_value string, min_number double, max_number double, crc32 long, encode_ns long, payload binary"
)
_ARROW = pa.schema([
    ("dataset", pa.string()), ("write_id", pa.string()), ("block_id", pa.int64()), ("stream", pa.string()), ("codec", pa.string()), ("framing", pa.string()), ("parent", pa.string()), ("n_tokens", pa.int32()), ("n_nulls", pa.int32()), ("raw_bytes", pa.int64()), ("packed_bytes", pa.int64()),
    ("min_value", pa.string()), ("max_value", pa.string()), ("min_number", pa.float64()), ("max_number", pa.float64()), ("crc32", pa.int64()), ("encode_ns", pa.int64()), ("payload", pa.binary()),
])

ROW_GROUP_BYTES, LISTED = 1 << 20, 10_000

#: stream -> (codec, framing, parent)
Plan = dict[str, tuple[str, str, str | None]]


def plain(values: pa.Array) -> pa.Array:
    """Decimals are coded as text, nested values aren't streams."""
    if isinstance(values, pa.ChunkedArray):
        values = values.combine_chunks()
    if pa.types.is_nested(values.type):
        raise ValueError("nested values have to be split into streams first")
    return values.cast(pa.string()) if pa.types.is_decimal(values.type) else values


def _bounds(values: pa.Array) -> tuple[str | None, str | None, float | None, float | None]:
    if pa.types.is_binary(values.type) or not len(values) or values.null_count == len(values):
        return None, None, None, None
    found = pc.min_max(values)
    low, high = found["min"].as_py(), found["max"].as_py()
    if pa.types.is_string(values.type) or pa.types.is_large_string(values.type):
        return low[:64], high[:64] + ("\U0010ffff" if len(high) > 64 else ""), None, None
    if pa.types.is_temporal(values.type):
        whole = pc.min_max(values.view(pa.int64() if values.type.bit_width == 64 else pa.int32()))
        return str(low), str(high), planner.around(whole["min"].as_py())[0], planner.around(whole["max"].as_py())[1]
    if pa.types.is_floating(values.type) and pc.any(pc.is_nan(values)).as_py():  # above all numbers
        numbers = values.filter(pc.invert(pc.is_nan(values)))
        low, high = (pc.min(numbers).as_py() if len(numbers) > numbers.null_count else math.nan), math.nan
    return str(low), str(high), planner.around(low)[0], planner.around(high)[1]


def encode_block(block: pa.Table, plan: Plan, names: tuple[str, str], block_id: int, per_block: list[str] | None = None) -> list[tuple]:
    """Archive rows of one block. names: data set and write, which with block_id name the block. per_block: codecs to try besides the planned one; the smallest is stored."""
    block = pa.table({c: plain(block.column(c)) for c in block.column_names})
    parents = {s: p[2] for s, p in plan.items()}
    made = correlate.encode_forest(block, parents, {s: p[0] for s, p in plan.items()}, {s: p[1] for s, p in plan.items()})
    rows = []
    for s in block.column_names:
        codec, framing, parent = plan.get(s, ("cot", "auto", None))
        packed, values = made[s], block.column(s).combine_chunks()
        for other in per_block or []:
            tried = codecs.encode(values, other, framing, want_perm=False)
            if len(tried.data) < len(packed.data):
                packed, codec = tried, other
        rows.append((*names, block_id, s, codec, framing, parent, packed.tokens, packed.nulls, packed.raw_bytes, len(packed.data), *_bounds(values), zlib.crc32(packed.data), packed.encode_ns, packed.data))
    return rows


def _encoder(plan: Plan, names: tuple[str, str], tokens: int, most_bytes: int | None, per_block: list[str] | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block_id = TaskContext.get().partitionId() << 33
        for block in blocks.rechunk(batches, tokens, most_bytes):
            rows = encode_block(block, plan, names, block_id, per_block)
            block_id += 1
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), _ARROW)], schema=_ARROW)

    return run


def _cut(tokens: int, most_bytes: int | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block_id = TaskContext.get().partitionId() << 33
        for block in blocks.rechunk(batches, tokens, most_bytes):
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, block.schema) as out:
                out.write_table(block)
            yield pa.RecordBatch.from_arrays([pa.array([block_id]), pa.array([sink.getvalue().to_pybytes()], pa.binary())], names=["block_id", "rows"])
            block_id += 1

    return run


def _pack_cut(plan: Plan, names: tuple[str, str], per_block: list[str] | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for block_id, raw in zip(batch.column(0).to_pylist(), batch.column(1)):
                block = pa.ipc.open_stream(raw.as_buffer()).read_all()
                rows = encode_block(block, plan, names, block_id, per_block)
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), _ARROW)], schema=_ARROW)

    return run


def full_plan(df: DataFrame, plan: Plan | None, codec: str, framing: str = "auto") -> Plan:
    return {c: (plan or {}).get(c, (codec, framing, None)) for c in df.columns}


def encode(df: DataFrame, *, order: list[str] | None = None, tokens_per_block: int = blocks.TOKENS_PER_BLOCK, bytes_per_block: int | None = 64_000_000, plan: Plan | None = None, codec: str = "cot", framing: str = "auto", dataset: str = "data", per_block: list[str] | None = None, spread: bool = False, write_id: str | None = None) -> DataFrame:
    """Archive rows of df: every column is a stream. write_id tells this call's blocks from those of others; a new one is made
    where none is given.

    spread: deal cut blocks to all cores before packing them, for an input of fewer files than cores. It costs one
    shuffle of the rows, which an input of many files should not pay."""
    names = (dataset, write_id or uuid.uuid4().hex)
    if order:
        df = df.repartitionByRange(*order).sortWithinPartitions(*order)
    if spread:
        cut = df.mapInArrow(_cut(tokens_per_block, bytes_per_block), "block_id long, rows binary")
        dealt = cut.repartition(df.sparkSession.sparkContext.defaultParallelism, F.xxhash64("block_id"))
        return dealt.mapInArrow(_pack_cut(full_plan(df, plan, codec, framing), names, per_block), SCHEMA)
    return df.mapInArrow(_encoder(full_plan(df, plan, codec, framing), names, tokens_per_block, bytes_per_block, per_block), SCHEMA)


def encode_grouped(df: DataFrame, *, block: str = "block_id", rid: str = "rid", plan: Plan | None = None, codec: str = "cot", framing: str = "auto", dataset: str = "data") -> DataFrame:
    """The same for rows that already have a block and a place in it."""
    streams = [c for c in df.columns if c not in (block, rid)]
    chosen, names = full_plan(df.select(*streams), plan, codec, framing), (dataset, uuid.uuid4().hex)

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by(rid)
        rows = encode_block(table.select(streams), chosen, names, table.column(block)[0].as_py())
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), _ARROW)], schema=_ARROW)

    return df.groupBy(block).applyInArrow(run, SCHEMA)


def decode(archive: DataFrame, schema: T.StructType, columns: list[str] | None = None, where: list[tuple[str, str, object]] | None = None, parents: dict[str, str | None] | None = None, with_place: bool = False) -> DataFrame:
    """The rows again. where: (column, one of = < <= > >=, value); blocks are skipped by statistics, then rows filtered."""
    wanted = list(columns or schema.names)
    needed = list(dict.fromkeys([*wanted, *[c for c, _, _ in where or []]]))
    if parents is None:
        parents = {r["stream"]: r["parent"] for r in archive.select("stream", "parent").distinct().collect()}  # one row a stream
    streams = planner.closure(needed, parents)
    kept = archive.where(F.col("stream").isin(streams))
    for column, op, value in where or []:
        kept = kept.join(matching_blocks(archive, column, op, value), ["write_id", "block_id"], "left_semi")
    fields = [schema[c] for c in needed]
    arrow = to_arrow_schema(T.StructType(fields), prefers_large_types=False)
    kinds = {f.name: f.type for f in to_arrow_schema(T.StructType([schema[c] for c in streams if c in schema.names]), prefers_large_types=False)}
    coded = {c: pa.string() if pa.types.is_decimal(k) else k for c, k in kinds.items()}
    out_schema = T.StructType([*fields, *([T.StructField("block_id", T.LongType()), T.StructField("rid", T.IntegerType())] if with_place else [])])

    def run(table: pa.Table) -> pa.Table:
        packed = dict(zip(table.column("stream").to_pylist(), table.column("payload").to_pylist()))
        values = correlate.decode_forest(packed, parents, coded, needed)
        cols = [values[f.name].cast(f.type) for f in arrow]
        names = list(needed)
        if with_place:
            n = len(cols[0])
            cols += [pa.array([table.column("block_id")[0].as_py()] * n, pa.int64()), pa.array(range(n), pa.int32())]
            names += ["block_id", "rid"]
        return pa.table(dict(zip(names, cols)))

    rows = kept.select("write_id", "block_id", "stream", "payload").groupBy("write_id", "block_id").applyInArrow(run, out_schema)
    for column, op, value in where or []:
        c, v = F.col(column), F.lit(value)
        rows = rows.where({"=": c == v, "<": c < v, "<=": c <= v, ">": c > v, ">=": c >= v}[op])
    return rows.select(*wanted, *(["block_id", "rid"] if with_place else []))


def matching_blocks(archive: DataFrame, column: str, op: str, value: object) -> DataFrame:
    """Blocks whose statistics of a stream may hold a match."""
    stats = archive.where(F.col("stream") == column)
    if isinstance(value, (int, float)) and not isinstance(value, bool):
        stats = stats.select("write_id", "block_id", "n_tokens", "n_nulls", F.col("min_number").alias("min_value"), F.col("max_number").alias("max_value"))
    return stats.where(planner.may_hold(op, value)).select("write_id", "block_id")


def _store(made: DataFrame, path: str, write_id: str) -> None:
    """Appends archive rows with a day, then enters their blocks in the index, with the files that hold them."""
    spark = made.sparkSession
    made.write.mode("append").partitionBy("dataset", "day", "stream").option("compression", "uncompressed").option("parquet.block.size", ROW_GROUP_BYTES).parquet(path)
    new = spark.read.schema(f"{SCHEMA}, day string").parquet(path).where(F.col("write_id") == write_id)
    index = new.select(*[c for c in new.columns if c != "payload"], F.col("_metadata.file_path").alias("file"))
    index.write.mode("append").partitionBy("dataset", "day").parquet(f"{path}/_index")


def write(df: DataFrame, path: str, *, day: str | None = None, **options: object) -> None:
    """Packs df into an archive under path."""
    write_id = options.setdefault("write_id", uuid.uuid4().hex)
    _store(encode(df, **options).withColumn("day", F.lit(day or "all")), path, write_id)


def index(spark: SparkSession, path: str, dataset: str | None = None, days: list[str] | None = None) -> DataFrame:
    """The blocks of an archive without their payloads, with the files that hold them."""
    fields = SCHEMA.replace(", payload binary", "")
    found = spark.read.schema(f"{fields}, day string, file string").parquet(f"{path}/_index")
    if dataset is not None:
        found = found.where(F.col("dataset") == dataset)
    return found if days is None else found.where(F.col("day").isin(days))


def _surviving(spark: SparkSession, path: str, columns: list[str], where: list[tuple[str, str, object]] | None, dataset: str | None, days: list[str] | None) -> tuple[DataFrame, list[str], dict[str, str | None]]:
    """Index rows that a read needs, its streams, and all predictors."""
    blocks_ = index(spark, path, dataset, days)
    parents = {r["stream"]: r["parent"] for r in blocks_.select("stream", "parent").distinct().collect()}  # one row a stream
    streams = planner.closure(list(dict.fromkeys([*columns, *[c for c, _, _ in where or []]])), parents)
    kept = blocks_.where(F.col("stream").isin(streams))
    for column, op, value in where or []:
        kept = kept.join(matching_blocks(blocks_, column, op, value), ["write_id", "block_id"], "left_semi")
    return kept, streams, parents


def select(spark: SparkSession, path: str, columns: list[str], where: list[tuple[str, str, object]] | None = None, dataset: str | None = None, days: list[str] | None = None, most: int = LISTED) -> DataFrame:
    """The archive rows that a read of columns has to unpack. Up to `most` files and blocks are named in the scan, so that
    others aren't opened; beyond it the scan takes whole streams and a join leaves the blocks out."""
    kept, streams, _ = _surviving(spark, path, columns, where, dataset, days)
    reader = spark.read.schema(f"{SCHEMA}, day string").option("basePath", path)
    files = [r["file"] for r in kept.select("file").distinct().limit(most + 1).collect()] if where else []
    ids = [r["block_id"] for r in kept.select("block_id").distinct().limit(most + 1).collect()] if where else []
    if where and not files:
        return reader.parquet(path).where("false")
    if where and len(files) <= most and len(ids) <= most:
        stored = reader.parquet(*files).where(F.col("block_id").between(min(ids), max(ids)) & F.col("block_id").isin(ids))
    else:
        stored = reader.parquet(path)
    stored = stored.where(F.col("stream").isin(streams))
    return stored.join(kept.select("write_id", "block_id").distinct(), ["write_id", "block_id"], "left_semi")


def scan_cost(spark: SparkSession, path: str, columns: list[str], where: list[tuple[str, str, object]] | None = None) -> DataFrame:
    """read_bytes, all_bytes: stored bytes of the row groups that a read has to take, by the footers of the files, and of all."""
    kept, _, _ = _surviving(spark, path, columns, where, None, None)
    wanted = kept.groupBy("file").agg(F.min("block_id").alias("low"), F.max("block_id").alias("high"))
    every = index(spark, path).select("file").distinct().join(wanted, "file", "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            read, all_ = [], []
            for file, low, high in zip(*(batch.column(k).to_pylist() for k in range(3))):
                fs, name = pafs.FileSystem.from_uri(file)
                meta = pq.ParquetFile(name, filesystem=fs).metadata
                at, mine, total = [meta.schema.names.index("block_id")], 0, 0
                for g in (meta.row_group(k) for k in range(meta.num_row_groups)):
                    size = sum(g.column(c).total_compressed_size for c in range(g.num_columns))
                    known = g.column(at[0]).statistics
                    mine += size if low is not None and known.max >= low and known.min <= high else 0
                    total += size
                read.append(mine)
                all_.append(total)
            yield pa.RecordBatch.from_arrays([pa.array(read, pa.int64()), pa.array(all_, pa.int64())], names=["read_bytes", "all_bytes"])

    return every.select("file", "low", "high").mapInArrow(run, "read_bytes long, all_bytes long").agg(F.sum("read_bytes").alias("read_bytes"), F.sum("all_bytes").alias("all_bytes"))


def read(spark: SparkSession, path: str, schema: T.StructType, columns: list[str] | None = None, where: list[tuple[str, str, object]] | None = None, dataset: str | None = None, days: list[str] | None = None) -> DataFrame:
    """Rows of an archive; only the files and row groups of the needed streams and blocks are read."""
    parents = {r["stream"]: r["parent"] for r in index(spark, path, dataset, days).select("stream", "parent").distinct().collect()}
    return decode(select(spark, path, list(columns or schema.names), where, dataset, days), schema, columns, where, parents)


def create_view(spark: SparkSession, path: str, schema: T.StructType, name: str) -> None:
    read(spark, path, schema).createOrReplaceTempView(name)


def recompress(spark: SparkSession, path: str, out: str, schema: T.StructType, older_than: str, plan: Plan, dataset: str = "data") -> None:
    """Writes what is older than a day anew, with the plan for cold data; younger days are copied as they are."""
    blocks_ = index(spark, path, dataset)
    young = spark.read.schema(f"{SCHEMA}, day string").parquet(path).where((F.col("dataset") == dataset) & (F.col("day") >= older_than))
    for row in blocks_.where(F.col("day") >= older_than).select("write_id").distinct().collect():  # one row a write
        _store(young.where(F.col("write_id") == row["write_id"]), out, row["write_id"])
    for row in blocks_.where(F.col("day") < older_than).select("day").distinct().orderBy("day").collect():  # one row a day
        write(read(spark, path, schema, dataset=dataset, days=[row["day"]]), out, day=row["day"], plan=plan, dataset=dataset)


def closure_bytes(archive: DataFrame, columns: list[str], parents: dict[str, str | None]) -> DataFrame:
    """Packed bytes that a read of these columns costs, against all."""
    streams = planner.closure(columns, parents)
    needed = F.sum(F.when(F.col("stream").isin(streams), F.col("packed_bytes")).otherwise(0))
    return archive.agg(needed.alias("read_bytes"), F.sum("packed_bytes").alias("all_bytes"))

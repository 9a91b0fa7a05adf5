"""`blockarchive` as a Spark data source: spark.read / write / readStream / writeStream.format("blockarchive").

Options: path (a folder that all executors see), schema (DDL of the rows) for reads, codec, tokens_per_block and order
of streams for writes. With pushdown=true, filters on top-level columns skip blocks by their statistics; the session
has to allow that (spark.sql.python.filterPushdown.enabled), and Spark applies the filters again to the rows. Streams
keep a log of the files they have seen in the archive, under the name of the option log.
"""

from __future__ import annotations

import contextlib
import json
import os
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.fs as pafs
import pyarrow.parquet as pq
from pyspark import TaskContext
from pyspark.sql import SparkSession
from pyspark.sql.datasource import (
    DataSource, DataSourceArrowWriter, DataSourceReader, DataSourceStreamArrowWriter, DataSourceStreamReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual, WriterCommitMessage,
)
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from ..operators import blocks, correlate
from ..plans import planner
from . import archive

_OPS = {EqualTo: "=", LessThan: "<", LessThanOrEqual: "<=", GreaterThan: ">", GreaterThanOrEqual: ">="}


def _files(path: str) -> list[str]:
    fs, root = pafs.FileSystem.from_uri(path) if "://" in path else (pafs.LocalFileSystem(), path)
    if fs.get_file_info(root).type == pafs.FileType.NotFound:
        return []
    found = fs.get_file_info(pafs.FileSelector(root, recursive=True))
    return sorted(f.path for f in found if f.path.endswith(".parquet"))


def _open(path: str, file: str) -> pq.ParquetFile:
    fs = pafs.FileSystem.from_uri(path)[0] if "://" in path else pafs.LocalFileSystem()
    return pq.ParquetFile(file, filesystem=fs)


@dataclass
class FilePart(InputPartition):
    file: str


@dataclass
class Written(WriterCommitMessage):
    file: str
    rows: int


class _Rows:
    """Reads the blocks of a file, one at a time."""

    def __init__(self, schema: StructType, path: str, filters: list[tuple[str, str, object]]):
        self.schema, self.path, self.filters = schema, path, filters

    def of(self, file: str) -> Iterator[pa.RecordBatch]:
        arrow = to_arrow_schema(self.schema, prefers_large_types=False)
        kinds = {f.name: f.type for f in arrow}
        held: list[dict] = []
        for batch in _open(self.path, file).iter_batches(batch_size=max(1, len(kinds)) * 4):
            for row in batch.to_pylist():
                if held and row["block_id"] != held[0]["block_id"]:
                    yield from self._block(held, kinds, arrow)
                    held = []
                held.append(row)
        if held:
            yield from self._block(held, kinds, arrow)

    def _block(self, rows: list[dict], kinds: dict, arrow: pa.Schema) -> Iterator[pa.RecordBatch]:
        by = {r["stream"]: r for r in rows}
        for column, op, value in self.filters:
            of = by[column]
            low, high = (of["min_value"], of["max_value"]) if isinstance(value, str) else (of["min_number"], of["max_number"])
            if of["n_nulls"] == of["n_tokens"] or not planner.holds(op, value, low, high):
                return
        coded = {c: pa.string() if pa.types.is_decimal(k) else k for c, k in kinds.items()}
        values = correlate.decode_forest({s: r["payload"] for s, r in by.items()}, {s: r["parent"] for s, r in by.items()}, coded, list(kinds))
        yield from pa.table({c: values[c].cast(k) for c, k in kinds.items()}, schema=arrow).to_batches()


class Reader(DataSourceReader):
    def __init__(self, schema: StructType, options: dict):
        self.schema, self.path, self.filters = schema, options["path"], []

    def partitions(self) -> list[FilePart]:
        return [FilePart(f) for f in _files(self.path)]

    def read(self, partition: FilePart) -> Iterator[pa.RecordBatch]:
        yield from _Rows(self.schema, self.path, self.filters).of(partition.file)


class PushdownReader(Reader):
    def pushFilters(self, filters: list) -> Iterator:  # noqa: N802
        for f in filters:
            value = getattr(f, "value", None)
            if type(f) in _OPS and len(f.attribute) == 1 and isinstance(value, (int, float, str)) and not isinstance(value, bool):
                self.filters.append((f.attribute[0], _OPS[type(f)], value))
            yield f  # statistics skip blocks only: Spark filters the rows


class FileLog:
    """What a stream of an archive has seen: numbered entries in `_log/<name>` that list files, each file once, in the order in
    which they came to be seen. Offsets count entries, so files that are written later, whatever their names, come later.

    An entry is written whole under another name, then put in its place: by a link that fails where the place is taken on a
    local file system, by a move elsewhere, where one query at a time has to own a log."""

    def __init__(self, path: str, name: str):
        self.fs, root = pafs.FileSystem.from_uri(path) if "://" in path else (pafs.LocalFileSystem(), path)
        self.path, self.root = path, f"{root.rstrip('/')}/_log/{name}"
        self.seen: dict[int, list[str]] = {}

    def entries(self) -> dict[int, list[str]]:
        if self.fs.get_file_info(self.root).type != pafs.FileType.NotFound:
            for f in self.fs.get_file_info(pafs.FileSelector(self.root)):
                number = f.base_name.removesuffix(".json")
                if number.isdigit() and int(number) not in self.seen:
                    with self.fs.open_input_stream(f.path) as stream:
                        self.seen[int(number)] = json.loads(stream.read())
        return self.seen

    def advance(self) -> int:
        """Enters files that no entry lists yet; how many entries there are then."""
        while True:
            known = self.entries()
            new = sorted(set(_files(self.path)) - {f for files in known.values() for f in files})
            if not new:
                return len(known)
            self.fs.create_dir(self.root, recursive=True)
            place = f"{self.root}/{len(known):020d}.json"
            draft = f"{place}.{uuid.uuid4().hex}"
            with self.fs.open_output_stream(draft) as out:
                out.write(json.dumps(new).encode())
            if isinstance(self.fs, pafs.LocalFileSystem):
                with contextlib.suppress(FileExistsError):
                    os.link(draft, place)
                os.remove(draft)
            elif self.fs.get_file_info(place).type == pafs.FileType.NotFound:
                self.fs.move(draft, place)


class StreamReader(DataSourceStreamReader):
    def __init__(self, schema: StructType, options: dict):
        self.schema, self.path = schema, options["path"]
        self.log = options.get("log", "default")

    def initialOffset(self) -> dict:  # noqa: N802
        return {"entries": 0}

    def latestOffset(self) -> dict:  # noqa: N802
        return {"entries": FileLog(self.path, self.log).advance()}

    def partitions(self, start: dict, end: dict) -> list[FilePart]:
        known = FileLog(self.path, self.log).entries()
        return [FilePart(f) for k in range(start["entries"], end["entries"]) for f in known[k]]

    def read(self, partition: FilePart) -> Iterator[pa.RecordBatch]:
        yield from _Rows(self.schema, self.path, []).of(partition.file)

    def commit(self, end: dict) -> None:
        pass


class _Sink:
    def __init__(self, schema: StructType, options: dict):
        self.schema, self.path = schema, options["path"]
        self.codec, self.tokens = options.get("codec", "cot"), int(options.get("tokens_per_block", blocks.TOKENS_PER_BLOCK))

    def store(self, batches: Iterator[pa.RecordBatch], prefix: str = "") -> Written:
        plan = {c: (self.codec, "auto", None) for c in self.schema.names}
        fs, root = pafs.FileSystem.from_uri(self.path) if "://" in self.path else (pafs.LocalFileSystem(), self.path)
        fs.create_dir(root, recursive=True)
        block_id, rows = TaskContext.get().partitionId() << 33, 0
        name = uuid.uuid4().hex
        file = f"{root}/{prefix}part-{TaskContext.get().partitionId():05d}-{name}"
        with pq.ParquetWriter(f"{file}.tmp", archive._ARROW, filesystem=fs, compression="none") as out:
            for block in blocks.rechunk(batches, self.tokens):
                made = archive.encode_block(block, plan, ("data", name), block_id)
                block_id, rows = block_id + 1, rows + block.num_rows
                out.write_table(pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*made), archive._ARROW)], schema=archive._ARROW))
        return Written(f"{file}.tmp", rows)

    def settle(self, messages: list, keep: bool) -> None:
        fs = pafs.FileSystem.from_uri(self.path)[0] if "://" in self.path else pafs.LocalFileSystem()
        for m in messages:
            if m is None:
                continue
            if keep and m.rows:
                fs.move(m.file, m.file.removesuffix(".tmp") + ".parquet")
            else:
                fs.delete_file(m.file)


class Writer(DataSourceArrowWriter, _Sink):
    def __init__(self, schema: StructType, options: dict):
        _Sink.__init__(self, schema, options)

    def write(self, iterator: Iterator[pa.RecordBatch]) -> Written:
        return self.store(iterator)

    def commit(self, messages: list) -> None:
        self.settle(messages, True)

    def abort(self, messages: list) -> None:
        self.settle(messages, False)


class StreamWriter(DataSourceStreamArrowWriter, _Sink):
    def __init__(self, schema: StructType, options: dict):
        _Sink.__init__(self, schema, options)

    def write(self, iterator: Iterator[pa.RecordBatch]) -> Written:
        return self.store(iterator)

    def commit(self, messages: list, batchId: int) -> None:  # noqa: N803
        self.settle(messages, True)

    def abort(self, messages: list, batchId: int) -> None:  # noqa: N803
        self.settle(messages, False)


class BlockArchive(DataSource):
    @classmethod
    def name(cls) -> str:
        return "blockarchive"

    def schema(self) -> str:
        return self.options["schema"]

    def reader(self, schema: StructType) -> Reader:
        return (PushdownReader if self.options.get("pushdown") == "true" else Reader)(schema, self.options)

    def writer(self, schema: StructType, overwrite: bool) -> Writer:
        return Writer(schema, self.options)

    def streamReader(self, schema: StructType) -> StreamReader:  # noqa: N802
        return StreamReader(schema, self.options)

    def streamWriter(self, schema: StructType, overwrite: bool) -> StreamWriter:  # noqa: N802
        return StreamWriter(schema, self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(BlockArchive)

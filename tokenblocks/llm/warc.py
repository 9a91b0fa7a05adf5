"""WARC archives: written as segmented, chunked HTTP records, read back by reassembly of segments.

Writing: a page is one HTTP response whose body is chunk-framed. Blocks beyond `segment_bytes` are cut: the first
segment is the response record, the rest are continuation records that name its id as origin and carry their segment
number; the last has the total length. Pages with equal payloads of at least `least_revisit` bytes are one response
(that with the largest id) and revisit records that refer to it. Equality is by SHA-256; only digests and ids are
aggregated, so a group of copies of any size costs one row a page.

Files are written by Spark's text sink with the record end as line separator, hence to any store that Spark can
write; reading uses the text source with the start line of a record as separator. Files are compressed whole, so a
file is one task, which streams over it; `file_records` bounds a file. Uncompressed files are split between tasks.
Chunks are cut such that a payload never contains that start line; foreign archives that do
are joined again by Content-Length.

Reading: continuation records are dealt by origin id and sorted by segment number, assembled in a stream (only one
record is held), checked against the total length, then unchunked and checked against their digest. Any mismatch
raises.

Payloads stay where they are scanned unless there are more revisits than `most` rows to broadcast; then they are dealt
by row once. A long page is held whole by the task that cuts it and by the one that joins it.

Defined cases: null html is an empty payload, null url an empty URI; a null id is written as none and read as null;
repeated rows are records of their own, the last in scan order being the response; an empty table writes no records.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
from collections.abc import Iterator
from urllib.parse import quote

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import delete, pin, shared_dir, tidied

VERSION = b"WARC/1.1\r\n"
SEGMENT_BYTES, CHUNK_BYTES, FILE_RECORDS = 1_024, 8_192, 200_000
_HEAD = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nTransfer-Encoding: chunked\r\n\r\n"
_RECORD = "record_id string, type string, origin string, segment int, total long, page_id long, refers_to string, digest string, block binary"


def digest_of(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def chunked(payload: bytes, size: int = CHUNK_BYTES) -> bytes:
    """Chunk framing. A chunk also ends within any text that looks like the start of a record."""
    cuts = sorted({*range(0, len(payload), size), *(m.start() + 3 for m in re.finditer(rb"\nWARC/", payload)), len(payload)})
    parts = [payload[a:b] for a, b in zip(cuts, cuts[1:])]
    return b"".join(b"%x\r\n%b\r\n" % (len(p), p) for p in parts) + b"0\r\n\r\n"


def unchunked(body: bytes) -> bytes:
    """The payload of a chunk-framed body; extensions and trailers are skipped."""
    out, at = [], 0
    while True:
        line = body.index(b"\r\n", at)
        n = int(body[at:line].split(b";")[0], 16)
        if not n:
            return b"".join(out)
        part = body[line + 2 : line + 2 + n]
        if len(part) != n or body[line + 2 + n : line + 4 + n] != b"\r\n":
            raise ValueError("a chunk is cut short")
        out.append(part)
        at = line + 4 + n


def _record(fields: list[tuple[str, object]], block: bytes) -> bytes:
    head = "".join(f"{k}: {v}\r\n" for k, v in fields if v is not None)
    return VERSION + head.encode() + b"Content-Length: %d\r\n\r\n" % len(block) + block


def _records(run_id: str, date: str, segment_bytes: int):
    named = lambda row: f"<urn:uuid:{uuid.uuid5(uuid.UUID(run_id), str(row))}>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out, held = [], 0
            for row, page_id, url, payload, target in zip(*(batch.column(k).to_pylist() for k in range(5))):
                uri = quote(url, safe="!#$%&'()*+,/:;=?@[]~")
                common = [("WARC-Record-ID", named(row)), ("WARC-Date", date), ("WARC-Target-URI", uri), ("WARC-Payload-Digest", "sha1:" + digest_of(payload)), ("X-Page-Id", page_id)]
                if target is not None:
                    out.append(_record([("WARC-Type", "revisit"), *common, ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", named(target)), ("Content-Type", "application/http; msgtype=response")], _HEAD))
                else:
                    block = _HEAD + chunked(payload)
                    cuts = range(0, len(block), segment_bytes)
                    many = len(cuts) > 1
                    for k, a in enumerate(cuts, 1):
                        if k == 1:
                            fields = [("WARC-Type", "response"), *common, ("WARC-Segment-Number", 1 if many else None), ("Content-Type", "application/http; msgtype=response")]
                        else:
                            fields = [("WARC-Type", "continuation"), ("WARC-Record-ID", named(f"{row}/{k}")), *common[1:3], ("WARC-Segment-Origin-ID", named(row)), ("WARC-Segment-Number", k), ("WARC-Segment-Total-Length", len(block) if k == len(cuts) else None)]
                        out.append(_record(fields, block[a : a + segment_bytes]))
                    held += len(block)
                held += len(out[-1])
                if held > 4_000_000:
                    yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], names=["record"])
                    out, held = [], 0
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], names=["record"])

    return run


def write(pages: DataFrame, path: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", least_revisit: int = 0, segment_bytes: int = SEGMENT_BYTES, date: str = "2024-01-01T00:00:00Z", compression: str = "gzip", level: str = "BEST_SPEED", file_records: int = FILE_RECORDS, most: int = 200_000) -> None:
    """Writes one record a page, and continuation records, as files under path. level: of Hadoop's zlib codecs."""
    body = F.encode(F.coalesce(F.col(f"`{html_col}`").cast("string"), F.lit("")), "utf-8")
    slim = pages.select(F.monotonically_increasing_id().alias("row"), F.col(f"`{id_col}`").cast("long").alias("id"), F.coalesce(F.col(f"`{url_col}`").cast("string"), F.lit("")).alias("url"), body.alias("payload"))
    told = pin(slim.where(F.length("payload") >= least_revisit).select("row", "id", F.unhex(F.sha2("payload", 256)).alias("sha")))
    groups = told.groupBy("sha").agg(F.max(F.struct("id", "row")).alias("top"), F.count("*").alias("n")).where("n > 1")
    revisits = pin(told.join(groups, "sha").where("row <> top.row").select("row", F.col("top.row").alias("target")))
    rows = slim.join(F.broadcast(revisits) if revisits.count() <= most else revisits, "row", "left").select("row", "id", "url", "payload", "target")
    made = rows.mapInArrow(tidied(_records(str(uuid.uuid4()), date, segment_bytes)), "record binary")
    made.select(F.col("record").cast("string").alias("value")).write.option("lineSep", "\r\n\r\n").option("compression", compression).option("zlib.compress.level", level).option("maxRecordsPerFile", file_records).mode("error").text(path)


def _parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    schema = pa.schema([("record_id", pa.string()), ("type", pa.string()), ("origin", pa.string()), ("segment", pa.int32()), ("total", pa.int64()), ("page_id", pa.int64()), ("refers_to", pa.string()), ("digest", pa.string()), ("block", pa.binary())])
    ahead = b""
    for batch in batches:
        out = []
        for raw in batch.column(0).cast(pa.binary()).to_pylist():
            raw = ahead + (raw if ahead else raw.removeprefix(VERSION))
            ahead = b""
            if not raw.strip():
                continue
            head, _, rest = raw.partition(b"\r\n\r\n")
            fields = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in head.decode("utf-8", "replace").split("\r\n"))}
            number = lambda k, f=fields: int(f[k]) if k in f else None
            size = number("content-length")
            if size is None:
                raise ValueError("a record has no Content-Length")
            if len(rest) < size:  # the separator was part of the block
                ahead = raw + b"\n" + VERSION
                continue
            segment = number("warc-segment-number")
            out.append((fields.get("warc-record-id"), fields.get("warc-type"), fields.get("warc-segment-origin-id", fields.get("warc-record-id")), segment, number("warc-segment-total-length"), number("x-page-id"), fields.get("warc-refers-to"), fields.get("warc-payload-digest", "").removeprefix("sha1:"), rest[:size]))
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out) if out else [()] * len(schema), schema)], schema=schema)
    if ahead:
        raise ValueError("the last record is cut short")


def _assemble(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted by (origin, segment) -> one row per origin, with the whole block."""
    first, parts, total, schema = None, [], None, None

    def whole() -> pa.RecordBatch:
        block = b"".join(parts)
        if total != len(block):
            raise ValueError(f"{first['record_id']}: its segments have {len(block)} bytes, not {total}")
        return pa.RecordBatch.from_pylist([first | {"block": block, "total": total}], schema=schema)

    for batch in batches:
        schema = batch.schema
        for row in batch.to_pylist():
            if first is not None and row["origin"] != first["record_id"]:
                yield whole()
                first = None
            if first is None:
                first, parts, total = row, [], None
            if row["segment"] != len(parts) + 1:
                raise ValueError(f"{row['origin']}: segment {len(parts) + 1} is missing")
            parts.append(row["block"])
            total = row["total"] if row["total"] is not None else total
    if first is not None:
        yield whole()


def _decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    schema = pa.schema([("record_id", pa.string()), ("type", pa.string()), ("page_id", pa.int64()), ("refers_to", pa.string()), ("digest", pa.string()), ("payload", pa.binary())])
    for batch in batches:
        out = []
        for row in batch.to_pylist():
            head, _, body = row["block"].partition(b"\r\n\r\n")
            payload = None
            if row["type"] != "revisit":
                payload = unchunked(body) if re.search(rb"(?im)^transfer-encoding:\s*chunked", head) else body
                if row["digest"] and digest_of(payload) != row["digest"]:
                    raise ValueError(f"{row['record_id']}: the payload doesn't match its digest")
            out.append((row["record_id"], row["type"], row["page_id"], row["refers_to"], row["digest"], payload))
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out) if out else [()] * len(schema), schema)], schema=schema)


def read(spark: SparkSession, path: str) -> DataFrame:
    """record_id, type, page_id, refers_to (record id), digest, payload (null in a revisit) of each whole record."""
    raw = spark.read.option("lineSep", "\n" + VERSION.decode()).text(path).select(F.col("value").cast("binary").alias("value"))
    records = raw.mapInArrow(tidied(_parse), _RECORD)
    cut = records.where("segment is not null").repartition("origin").sortWithinPartitions("origin", "segment").mapInArrow(tidied(_assemble), _RECORD)
    return records.where("segment is null").union(cut).mapInArrow(tidied(_decode), "record_id string, type string, page_id long, refers_to string, digest string, payload binary")


def continuations(spark: SparkSession, path: str) -> DataFrame:
    """origin, segments: how many continuation records each cut record has."""
    raw = spark.read.option("lineSep", "\n" + VERSION.decode()).text(path).select(F.col("value").cast("binary").alias("value"))
    return raw.mapInArrow(tidied(_parse), _RECORD).where("type = 'continuation'").groupBy("origin").agg(F.count("*").alias("segments"))


def round_trip(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", least_revisit: int = 0) -> DataFrame:
    """Writes the pages to a new archive in the shared folder, reads it, and tells what each record holds."""
    spark = pages.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/warc-{uuid.uuid4()}"
    write(pages, path, id_col, url_col, html_col, least_revisit)
    seen = pin(read(spark, path).select("record_id", "type", "page_id", "refers_to", F.coalesce(F.length("payload"), F.lit(0)).cast("long").alias("bytes"), "digest"))
    delete(spark, path)
    full = seen.where("type = 'response'").select(F.col("record_id").alias("to"), F.col("page_id").alias("to_page"), F.col("bytes").alias("to_bytes"), F.col("digest").alias("to_digest"))
    again = seen.where("type = 'revisit'").join(full, F.col("refers_to") == F.col("to"))
    columns = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    return (
        seen.where("type = 'response'").select("page_id", F.col("bytes"), "digest", "type", F.lit(None).cast("long")).toDF(*columns)
        .union(again.select("page_id", "to_bytes", "to_digest", "type", "to_page").toDF(*columns))
    )

"""Near-duplicate lines by an edit-distance join on segments.

Two lines are linked if their edit distance is at most tau, and at most one for every ten characters of the shorter one:
two edits from 20 characters on, one from 10, and shorter lines have to be equal. A line is cut into as many even segments
as it may have edits, and one more; a line within so many edits of it holds one of them unchanged, at a place that the
lengths confine to a few. Each line is indexed by
(length, segment number, hash of segment) and probes, for its own and each smaller length in reach, the substrings
that can align. A bucket of one signature with two different lines is live; only its lines are looked at further.
They are verified by a banded bit-parallel edit distance, after a parity sketch of their characters, which an edit
changes in two places at most, has ruled out most pairs.

Lines are named by their bytes: the distinct lines of each batch are dealt by text, sorted and numbered, so equal lines
and only those have the same name. Signatures, which hold hashes of segments, only propose pairs.

Scale: texts of lines are shuffled once to be named, and those of live lines once more to be compared. A line that stands in a third of all documents is one row a
batch until its copies are dropped. Signature rows are two longs, no text. Live buckets are found in a stream over sorted rows, which holds a
row; a signature that many lines of a batch share is known to be live there, and its rows are dealt to many tasks. A bucket with more
than `tile` lines is dealt as tiles of two slices each: all its pairs are compared, which is what a segment that very
many lines share costs. Verified links are folded to a forest within the bucket, so
no bucket returns its pairs; star contraction joins the forests to classes.

Of each class the line that comes first by (document id, row, line number) stays. Lines of fewer than `least_chars` code
points have no neighbours to look for: they meet through their name only. Blank lines are left alone.

Defined cases: null text has one empty line; null ids come first; ids are read as longs, others count as null; repeated rows are rows, whose lines are repeats; a very long line is held
whole by a task, with its signatures, a few for each edit; an
empty table gives no rows; other columns are not looked at, whatever their names. The input has to be a scan (a table or files).
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from os.path import commonprefix

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import connected_components, fresh, pin, stored, text_of, tidied, with_row_id
from .simhash import hook

TAU, LEAST_CHARS, PER_EDIT, TILE, HOT, SALTS = 2, 10, 10, 4096, 32, 64


def segments(n: int, tau: int) -> list[tuple[int, int]]:
    """(start, length) of tau + 1 even segments of a line of n characters; later ones are the longer."""
    short, longer = divmod(n, tau + 1)
    out, at = [], 0
    for k in range(tau + 1):
        size = short + (k > tau - longer)
        out.append((at, size))
        at += size
    return out


def probes(n: int, m: int, tau: int) -> list[tuple[int, int, int]]:
    """(segment number, start, length) of the substrings of a line of n characters to look up among lines of m <= n."""
    gap, out = n - m, []
    for k, (at, size) in enumerate(segments(m, tau)):
        low = max(0, at - k, at + gap - (tau - k))
        high = min(n - size, at + k, at + gap + (tau - k))
        out += [(k, p, size) for p in range(low, high + 1)]
    return out


def within(a: str, b: str, tau: int) -> int | None:
    """The edit distance if it is at most tau, else None: bit-parallel over the 2 tau + 1 diagonals of the band.

    Bit tau + d of alive[e] after i characters of b: cell (i, i + d) is reached with at most e edits. What both lines
    begin and end with is cut off first, which leaves the distance as it is."""
    if len(a) < len(b):
        a, b = b, a
    if len(a) - len(b) > tau:
        return None
    head = len(commonprefix((a, b)))
    a, b = a[head:], b[head:]
    tail = len(commonprefix((a[::-1], b[::-1])))
    a, b = a[: len(a) - tail], b[: len(b) - tail]
    n, m, full = len(a), len(b), (1 << (2 * tau + 1)) - 1
    alive = [((1 << (e + 1)) - 1) << tau & full for e in range(tau + 1)]
    for i in range(m):
        same = 0
        for d in range(max(-tau, -i), min(tau, n - 1 - i) + 1):
            if a[i + d] == b[i]:
                same |= 1 << (tau + d)
        new: list[int] = []
        for e in range(tau + 1):
            x = alive[e] & same
            if e:  # another character, one more in b, one more in a
                x |= alive[e - 1] | alive[e - 1] >> 1 | new[e - 1] << 1
            new.append(x & full)
        alive = new
        if not alive[tau]:
            return None
    return next((e for e in range(tau + 1) if alive[e] >> (tau + n - m) & 1), None)


def edits(n: int, tau: int) -> int:
    """How many edits a line of n characters may have to a longer one."""
    return min(tau, n // PER_EDIT)


def _gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (row, doc_id, text) -> one row a distinct line of a batch that isn't blank, with its places."""
    schema = pa.schema([("text", pa.string()), ("rows", pa.list_(pa.int64())), ("docs", pa.list_(pa.int64())), ("nos", pa.list_(pa.int32()))])
    for batch in batches:
        places: dict[str, list[tuple[int, int | None, int]]] = {}
        for row, doc, text in zip(*(batch.column(k).to_pylist() for k in range(3))):
            for no, line in enumerate(text.split("\n")):
                if line and not line.isspace():
                    places.setdefault(line, []).append((row, doc, no))
        size = np.fromiter(map(len, places.values()), np.int64, len(places))
        offsets = pa.array(np.concatenate([[0], np.cumsum(size)]).astype(np.int32))
        flat = [x for found in places.values() for x in found]
        cols = [pa.ListArray.from_arrays(offsets, pa.array([x[k] for x in flat], kind)) for k, kind in enumerate((pa.int64(), pa.int64(), pa.int32()))]
        yield pa.RecordBatch.from_arrays([pa.array(list(places), pa.string()), *cols], schema=schema)


def _name(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by text, with a number of each text; the text stays on its first row. Numbers are even."""
    name, last = (TaskContext.get().partitionId() << 40) - 1, None
    for batch in batches:
        if not batch.num_rows:
            continue
        text = batch.column(0)
        new = np.ones(batch.num_rows, bool)
        new[1:] = np.asarray(pc.not_equal(text[1:], text[:-1]))
        new[0] = last is None or last != text[0].as_py()
        names = name + np.cumsum(new)
        name, last = int(names[-1]), text[-1].as_py()
        kept = pc.if_else(pa.array(new), text, pa.scalar(None, pa.string()))
        yield pa.RecordBatch.from_arrays([pa.array(names << 1), kept, *batch.columns[1:]], names=["line", "text", "rows", "docs", "nos"])


def named_lines(docs: DataFrame) -> DataFrame:
    """(row, doc_id, text) -> (line, text, rows, docs, nos): equal lines, and only those, have the same number; each
    distinct line has its text once."""
    gathered = docs.mapInArrow(tidied(_gather), "text string, rows array<long>, docs array<long>, nos array<int>")
    return stored(gathered.repartition("text").sortWithinPartitions("text").mapInArrow(tidied(_name), "line long, text string, rows array<long>, docs array<long>, nos array<int>"))


def _sign(tau: int, hot: int):
    shapes: dict[int, list[tuple[int, int, int, int]]] = {}

    def shape(n: int) -> list[tuple[int, int, int, int]]:
        """(start, end, seed, role) of each signature of a line of n characters."""
        if n not in shapes:
            lengths = [m for m in range(n, max(0, n - tau - 1), -1) if 0 < edits(m, tau) and n - m <= edits(m, tau)]
            shapes[n] = [(p, p + size, m * (tau + 1) + k, int(m == n and p == segments(m, edits(m, tau))[k][0])) for m in lengths for k, p, size in probes(n, m, edits(m, tau))]
        return shapes[n]

    def out(sig: list[int], line: list[int]) -> pa.RecordBatch:
        """salt 0: to be held against other batches; else known to be live, and dealt anywhere."""
        sigs, lines = np.array(sig, np.uint64).view(np.int64), np.array(line, np.int64)
        order = np.lexsort((-(lines & 1), lines >> 1, sigs))
        sigs, lines = sigs[order], lines[order]
        first = np.ones(len(sigs), bool)  # a line once a signature, as its own segment if it is one
        first[1:] = (sigs[1:] != sigs[:-1]) | (lines[1:] >> 1 != lines[:-1] >> 1)
        sigs, lines = sigs[first], lines[first]
        salt = np.zeros(len(sigs), np.int32)
        begin = np.flatnonzero(np.concatenate([[True], sigs[1:] != sigs[:-1]])) if len(sigs) else np.zeros(0, np.int64)
        if len(begin):
            size = np.diff(np.append(begin, len(sigs)))
            known = (size >= hot) & (np.maximum.reduceat(lines & 1, begin) == 1) & (lines[begin] >> 1 != lines[begin + size - 1] >> 1)
            for a, n in zip(begin[known].tolist(), size[known].tolist()):
                salt[a : a + n] = 1 + (lines[a : a + n] >> 1) % SALTS
                own = a + int(np.argmax(lines[a : a + n] & 1))  # two of them tell the other batches
                salt[[own, a if lines[a] >> 1 != lines[own] >> 1 else a + n - 1]] = 0
        return pa.RecordBatch.from_arrays([pa.array(sigs), pa.array(salt), pa.array(lines)], names=["sig", "salt", "line"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        h = xxhash.xxh64_intdigest
        sig, line_of = [], []
        for batch in batches:
            for name, line in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                data, cut = (line.encode(), bytes) if line.isascii() else (line, str.encode)
                for a, b, seed, role in shape(len(line)):
                    sig.append(h(cut(data[a:b]), seed))
                    line_of.append(name | role)
                if len(sig) > 500_000:
                    yield out(sig, line_of)
                    sig, line_of = [], []
        yield out(sig, line_of)

    return run


def _live(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (sig, salt, own segments first, line) -> those of signatures that two lines have, one of them as a
    segment of its own. Of a signature that goes on in the next batch only its state is kept, and its line while there
    is but one."""
    now, live, held = None, False, None

    for batch in batches:
        sig, salt, rows = (np.asarray(batch.column(k)) for k in range(3))
        sure = salt > 0
        found = [(sig[sure], rows[sure] & ~1)]
        sig, rows = sig[~sure], rows[~sure]
        if len(sig):
            if held is not None and sig[0] == now:
                sig, rows, live = np.append(now, sig), np.append(held, rows), False
            elif now is not None and sig[0] == now:  # decided before
                more = int(np.searchsorted(sig != now, True)) if sig[-1] != now else len(sig)
                if live:
                    found.append((sig[:more], rows[:more] & ~1))
                sig, rows = sig[more:], rows[more:]
            if len(sig):
                line = rows & ~1
                begin = np.flatnonzero(np.concatenate([[True], sig[1:] != sig[:-1]]))
                size = np.diff(np.append(begin, len(sig)))
                own = (rows[begin] & 1) == 1
                good = own & (np.minimum.reduceat(line, begin) != np.maximum.reduceat(line, begin))
                keep = np.repeat(good, size)
                found.append((sig[keep], line[keep]))
                now, live = sig[-1], bool(good[-1])
                held = rows[begin[-1]] if own[-1] and not live else None
        sig, line = (np.concatenate(c) for c in zip(*found))
        yield pa.RecordBatch.from_arrays([pa.array(sig), pa.array(line)], names=["sig", "line"])


def parity(line: str) -> int:
    """A bit per class of characters: whether the line has an odd number of them."""
    out = 0
    for c, n in Counter(line).items():
        out ^= (n & 1) << (ord(c) * 0x9E3779B1 >> 7 & 63)
    return out


def bucket_forest(lines: list[str], tau: int) -> np.ndarray:
    """For each line the least one that is joined to it by links."""
    n = len(lines)
    label, size = np.arange(n), np.fromiter(map(len, lines), np.int64, n)
    sketch = np.fromiter(map(parity, lines), np.uint64, n)
    for i in range(n - 1):
        near = (np.bitwise_count(sketch[i + 1 :] ^ sketch[i]) <= 2 * tau) & (np.abs(size[i + 1 :] - size[i]) <= tau) & (label[i + 1 :] != label[i])
        for j in (np.flatnonzero(near) + i + 1).tolist():
            if label[i] != label[j] and within(lines[i], lines[j], edits(min(len(lines[i]), len(lines[j])), tau)) is not None:
                label = hook(label, np.array([i]), np.array([j]))
    return label


def _forest(tau: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, ids, lines = None, [], []

        def solve() -> tuple[list[int], list[int]]:
            root = bucket_forest(lines, tau).tolist()
            return [ids[i] for i, r in enumerate(root) if r != i], [ids[r] for i, r in enumerate(root) if r != i]

        for batch in batches:
            a, b = [], []
            for *key, line, text in zip(*(batch.column(k).to_pylist() for k in range(5))):
                if key != now:
                    if len(ids) > 1:
                        x, y = solve()
                        a, b = a + x, b + y
                    now, ids, lines = key, [], []
                ids.append(line)
                lines.append(text)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])
        if len(ids) > 1:
            x, y = solve()
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()), pa.array(y, pa.int64())], names=["a", "b"])

    return run


def links(lines: DataFrame, tau: int = TAU, least_chars: int = LEAST_CHARS, tile: int = TILE, hot: int = HOT, most: int = 500_000) -> DataFrame:
    """Distinct lines (line, text) -> edges (a, b) of lines whose components are the classes. most: lines to broadcast."""
    if least_chars < PER_EDIT:
        raise ValueError("least_chars has to leave a line an edit")
    lines = lines.where(F.length("text") >= least_chars)
    signed = lines.mapInArrow(tidied(_sign(tau, hot)), "sig long, salt int, line long")
    order = ["sig", "salt", F.col("line").bitwiseAND(1).desc(), "line"]
    live = pin(signed.repartition("sig", "salt").sortWithinPartitions(*order).mapInArrow(tidied(_live), "sig long, line long"))
    wanted = live.select("line").distinct()
    if wanted.count() <= most:
        lines = lines.join(F.broadcast(wanted), "line", "left_semi")
    large = live.groupBy("sig").count().where(F.col("count") > tile).select("sig", F.ceil(F.col("count") / (tile / 2)).cast("int").alias("slices"))
    tiled = live.join(large, "sig", "left").withColumn("slice", F.when(F.col("slices") > 1, F.pmod(F.xxhash64("line"), F.col("slices")).cast("int")))
    other = F.when(F.col("slice").isNull(), F.array(F.lit(0))).otherwise(F.filter(F.sequence(F.lit(0), F.col("slices") - 1), lambda j: j != F.col("slice")))
    tiled = tiled.withColumn("other", F.explode(other)).select("sig", F.least("slice", "other").alias("t1"), F.greatest("slice", "other").alias("t2"), "line")
    keys = ["sig", "t1", "t2"]
    return tiled.join(lines, "line").select(*keys, "line", "text").repartition(*keys).sortWithinPartitions(*keys, "line").mapInArrow(tidied(_forest(tau)), "a long, b long")


def drops(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", row_col: str | None = None, tau: int = TAU, least_chars: int = LEAST_CHARS) -> DataFrame:
    """One row per input row: row, doc_id, n_lines, n_dropped, dropped (line numbers from 0), classes (of those lines: the
    place of the line that stays, as document id:line number)."""
    row = F.col(f"`{row_col}`") if row_col else F.monotonically_increasing_id()
    slim = docs.select(row.alias("row"), F.expr(f"try_cast(`{id_col}` as long)").alias("doc_id"), text_of(text_col).alias("text"))
    lines = named_lines(slim)
    classes = pin(connected_components(links(lines.where("text is not null").select("line", "text"), tau, least_chars)))
    places = F.transform(F.arrays_zip("docs", "rows", "nos"), lambda x: F.struct(x["docs"].isNotNull().alias("known"), x["docs"].alias("doc_id"), x["rows"].alias("row"), x["nos"].alias("no")))
    seen = lines.join(classes, F.col("line") == F.col("node"), "left").select(F.coalesce("root", "line").alias("class"), places.alias("places"))
    # a class of one place has nothing to drop
    stays = pin(seen.groupBy("class").agg(F.min(F.array_min("places")).alias("stays"), F.sum(F.size("places")).alias("n")).where("n > 1").drop("n"))  # written, so that the join may split a large class
    gone = seen.join(stays, "class").select("stays", F.explode("places").alias("p")).where("p.row <> stays.row or p.no <> stays.no")
    told = F.struct(F.col("p.no").alias("no"), F.concat_ws(":", F.coalesce(F.col("stays.doc_id").cast("string"), F.lit("")), F.col("stays.no").cast("string")).alias("class"))
    gone = gone.groupBy(F.col("p.row").alias("row")).agg(F.sort_array(F.collect_list(told)).alias("gone"))
    base = slim.select("row", "doc_id", F.size(F.split("text", "\n", -1)).alias("n_lines"))
    return base.join(gone, "row", "left").select(
        "row", "doc_id", "n_lines", F.coalesce(F.size("gone.no"), F.lit(0)).alias("n_dropped"),
        F.coalesce("gone.no", F.array().cast("array<int>")).alias("dropped"), F.coalesce("gone.class", F.array().cast("array<string>")).alias("classes"),
    )


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", tau: int = TAU, least_chars: int = LEAST_CHARS) -> DataFrame:
    """docs without the lines that repeat an earlier one."""
    numbered, row = with_row_id(docs)
    dropped = fresh(numbered, "__dropped")
    gone = pin(drops(numbered, id_col, text_col, row, tau, least_chars).where("n_dropped > 0").select(F.col("row").alias(row), F.col("dropped").alias(dropped)))
    rest = F.array_join(F.filter(F.split(text_of(text_col), "\n", -1), lambda _, k: ~F.array_contains(dropped, k)), "\n")
    joined = numbered.join(gone, row, "left").withColumn(text_col, F.when(F.col(dropped).isNull(), F.col(f"`{text_col}`")).otherwise(rest))
    return joined.select(*[F.col(f"`{c}`") for c in docs.columns])

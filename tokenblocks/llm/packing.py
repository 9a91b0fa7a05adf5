"""Packing documents into sequences of a fixed capacity, by patterns fitted to the histogram of lengths.

Every document is tokenised once where it is read; only (row, id, piece, start, length, crc) go on. The histogram of
lengths has at most `capacity` bins, so it is the one thing that the driver needs, however many documents there are:

1. Patterns of few documents are enumerated on a coarse grid of lengths; all of them fill a sequence.
2. Non-negative least squares (active set) gives a repeat count to each, so that they use up the histogram.
3. The counts are rounded down and each pattern is realised with true lengths, its last place by best fit. Short
   documents are left out of the patterns, since they fill what stays free.
4. The rest is packed by best fit, longest first, into the room that patterns left and into new sequences. All this
   moves whole runs of equal lengths, so its cost depends on the number of bins and not on that of documents.

The plan says, per length, which ranks go where. Ranks within a length are counted in two levels (salt, then within
salt), so one very common length is spread over many tasks. Salts are runs of partitions: ranks rise with the order of
the rows as they are scanned, and so do the sequences of a pattern, which keep the order of a mix. The place of a piece then follows by a binary search in
the plan, without another shuffle.

Defined cases: null text is empty, an empty document is the end id alone; longer ones are cut into pieces of the
capacity, the last may be shorter; repeated rows and null ids are packed like any other row; an empty table gives no
rows; other columns are not looked at.
"""

from __future__ import annotations

import json
import re
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .shared import pin, text_of, tidied

CAPACITY, END_ID, GRID, MOST_PARTS, LEAST_PART, ROWS_PER_TASK, PART_BITS = 4096, 1, 64, 4, 4, 20_000, 36


#: Letters whose lower case and composed form are plain, then marks without an apostrophe: two groups of tokens at most.
_PLAIN = re.compile(r"([A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff]*)([!-&(-/:-@\[-`{-~]*)")


class LetterCoder:
    """The merges of a tokenizer with word ends, run by tiktoken on words of letters, many in one call.

    tiktoken merges by the merged string instead of by pair. Both agree when every string of the vocabulary is coded as
    itself by the tokenizer, since merges within a string don't depend on what is around it; strings that aren't are
    left out."""

    def __init__(self, tokenizer_json: str, tokenizer):
        import tiktoken

        model = json.loads(tokenizer_json)["model"]
        suffix = model["end_of_word_suffix"]
        if model["type"] != "BPE" or not suffix or model.get("continuing_subword_prefix") or model.get("dropout"):
            raise ValueError("not a byte-pair tokenizer with word ends")
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]  # how byte-level vocabularies write bytes
        hidden = [b for b in range(256) if b not in shown]
        byte_of = {chr(b): b for b in shown} | {chr(256 + k): b for k, b in enumerate(hidden)}
        spell = lambda t: bytes(byte_of[c] for c in t.removesuffix(suffix)) + b"\0" * t.endswith(suffix)
        vocab = model["vocab"]
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        ends = [a + b for a, b in merges if (a + b).endswith(suffix)]
        plain = [t for t in ends if _PLAIN.fullmatch(w := spell(t)[:-1].decode("utf-8", "replace")) and w == w.lower() and w.isalpha()]
        coded = tokenizer.encode_batch_fast([spell(t)[:-1].decode() for t in plain], add_special_tokens=False)
        wrong = {t for t, e in zip(plain, coded) if e.ids != [vocab[t]]}
        ranks, ids = {}, []
        for b in range(256):  # bytes, then bytes that end a word, then merges in their order
            ranks[bytes([b])] = len(ranks)
            ids.append(vocab.get(next((c for c, x in byte_of.items() if x == b)), 0))
        for c, b in byte_of.items():
            if b:
                ranks[bytes([b, 0])] = len(ranks)
                ids.append(vocab[c + suffix])
        for x, y in merges:
            if x + y not in wrong and "\0" not in (x + y) and spell(x + y) not in ranks:
                ranks[spell(x + y)] = len(ranks)
                ids.append(vocab[x + y])
        self.ids = np.array(ids, np.uint32)
        self.ends = np.array([len(t) > 1 and t.endswith(b"\0") for t in ranks])
        self.coder = tiktoken.Encoding("words", pat_str=r"[^\x00]+\x00", mergeable_ranks=ranks, special_tokens={})

    def encode(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words in a row, and how many each has; words are lower-case letters."""
        got = np.array(self.coder.encode_ordinary("\0".join(words) + "\0"), np.int64)
        return self.ids[got], np.diff(np.flatnonzero(self.ends[got]), prepend=-1)


@lru_cache(maxsize=2)
def _coders(tokenizer_json: str) -> tuple:
    """The tokenizer and, where it has word ends, the coder of plain words; once a worker."""
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_str(tokenizer_json)
    try:
        return tokenizer, LetterCoder(tokenizer_json, tokenizer)
    except ValueError:
        return tokenizer, None


class WordCache:
    """Token ids of texts, word by word. Splitting at a space or newline is safe for tokenizers that drop white space."""

    def __init__(self, tokenizer_json: str, most_words: int = 200_000):
        self.tokenizer, self.letters = _coders(tokenizer_json)
        self.most = most_words
        self.clear()

    def clear(self) -> None:
        self.place: dict[str, int] = {}
        self.start, self.size, self.ids, self.n_words, self.n_ids = np.zeros(1024, np.int64), np.zeros(1024, np.int64), np.zeros(4096, np.uint32), 0, 0

    def _slow(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        flat, sizes = [], []
        for k in range(0, len(words), 4096):
            for e in self.tokenizer.encode_batch_fast(words[k : k + 4096], add_special_tokens=False):
                ids = e.ids
                flat += ids
                sizes.append(len(ids))
        return np.array(flat, np.uint32), np.array(sizes, np.int64)

    def code(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of distinct words in a row, and how many each has."""
        if self.letters is None:
            return self._slow(words)
        found = [_PLAIN.fullmatch(w) for w in words]
        heads = [m[1].lower() if m else "" for m in found]
        has = np.fromiter(map(bool, heads), bool, len(words))
        head_ids, head_sizes = self.letters.encode([h for h in heads if h]) if has.any() else (np.zeros(0, np.uint32), np.zeros(0, np.int64))
        marks = [m[2] if m else w for m, w in zip(found, words)]  # all of a word that isn't plain
        names = list(dict.fromkeys(marks))
        mark_ids, mark_sizes = self._slow(names)
        begin = np.cumsum(mark_sizes) - mark_sizes
        number = {m: k for k, m in enumerate(names)}
        of = np.fromiter((number[m] for m in marks), np.int64, len(words))
        first, second = np.zeros(len(words), np.int64), mark_sizes[of]
        first[has] = head_sizes
        sizes = first + second
        starts = np.cumsum(sizes) - sizes
        flat = np.empty(int(sizes.sum()), np.uint32)
        run = lambda n: np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
        flat[np.repeat(starts, first) + run(first)] = head_ids
        flat[np.repeat(starts + first, second) + run(second)] = mark_ids[np.repeat(begin[of], second) + run(second)]
        return flat, sizes

    def _add(self, words: list[str]) -> None:
        flat, sizes = self.code(words)
        n, m = self.n_words + len(words), self.n_ids + len(flat)
        for k, want in (("start", n), ("size", n), ("ids", m)):
            old = getattr(self, k)
            if want > len(old):
                setattr(self, k, np.concatenate([old, np.zeros(max(want, 2 * len(old)) - len(old), old.dtype)]))
        self.start[self.n_words : n] = self.n_ids + np.cumsum(sizes) - sizes
        self.size[self.n_words : n] = sizes
        self.ids[self.n_ids : m] = flat
        self.place.update(zip(words, range(self.n_words, n)))
        self.n_words, self.n_ids = n, m

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids in a row, and the number of ids of each text."""
        parts = pc.split_pattern(pc.replace_substring(texts.cast(pa.large_string()), "\n", " "), " ")
        codes = parts.flatten().dictionary_encode()
        words = codes.dictionary.to_pylist()
        if self.n_words > self.most:
            self.clear()
        if new := [w for w in words if w not in self.place]:
            self._add(new)
        place = np.fromiter(map(self.place.__getitem__, words), np.int64, len(words))
        each = place[np.asarray(codes.indices)]
        sizes = self.size[each]
        ends = np.cumsum(sizes)
        at = np.arange(int(ends[-1]) if len(ends) else 0) + np.repeat(self.start[each] - ends + sizes, sizes)
        bounds = np.concatenate([[0], ends])[np.asarray(parts.offsets) - parts.offsets[0].as_py()]
        return self.ids[at], np.diff(bounds)


def _pieces(tokenizer_json: str, capacity: int, end_id: int, keep_ids: bool, portion: int, most_words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache, row = WordCache(tokenizer_json, most_words), TaskContext.get().partitionId() << PART_BITS
        for whole in batches:
            at = 0
            while at < whole.num_rows:  # some MB of text at a time
                sizes = np.cumsum(np.asarray(pc.binary_length(whole.column(1)[at:])))
                n = max(1, int(np.searchsorted(sizes, portion)))
                batch, at = whole.slice(at, n), at + n
                flat, counts = cache.encode(batch.column(1))
                out: list[tuple] = []
                begin = 0
                for doc_id, count in zip(batch.column(0).to_pylist(), counts.tolist()):
                    ids = np.append(flat[begin : begin + count], np.uint32(end_id)).astype("<u4")
                    begin += count
                    for piece, start in enumerate(range(0, len(ids), capacity)):
                        cut = ids[start : start + capacity]
                        out.append((row, doc_id, piece, start, len(cut), zlib.crc32(cut.tobytes()), *([cut.astype(np.int32)] if keep_ids else [])))
                        row += 1
                kinds = [pa.int64(), batch.schema.field(0).type, pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32())]
                names = ["row", "doc_id", "piece", "start", "length", "ids_crc32", "ids"][: 6 + keep_ids]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), kinds)], names=names)

    return run


def nnls(a: np.ndarray, b: np.ndarray, rounds: int = 400) -> np.ndarray:
    """x >= 0 that minimises |a x - b|, by an active set."""
    x, free = np.zeros(a.shape[1]), np.zeros(a.shape[1], bool)
    gain = a.T @ (b - a @ x)
    for _ in range(rounds):
        gain[free] = -np.inf
        if not len(gain) or gain.max() <= 1e-9 * max(1.0, np.abs(b).max()):
            break
        free[int(gain.argmax())] = True
        while True:
            z = np.zeros_like(x)
            z[free] = np.linalg.lstsq(a[:, free], b, rcond=None)[0]
            if (z[free] > 0).all():
                break
            low = free & (z <= 0)
            x += np.min(x[low] / np.maximum(x[low] - z[low], 1e-300)) * (z - x)
            free &= x > 1e-12
            x[~free] = 0
        x = z
        gain = a.T @ (b - a @ x)
    return x


def patterns(grid: int = GRID, most: int = MOST_PARTS, least: int = LEAST_PART) -> list[tuple[int, ...]]:
    """All multisets of at most `most` classes, `least` or more each, that fill the grid; larger classes first."""

    def parts(rest: int, left: int, top: int) -> Iterator[tuple[int, ...]]:
        if not rest:
            yield ()
        elif left:
            for c in range(min(rest, top), least - 1, -1):
                yield from ((c, *more) for more in parts(rest - c, left - 1, c))

    return list(parts(grid, most, grid))


def plan(histogram: dict[int, int], capacity: int = CAPACITY, grid: int = GRID) -> tuple[list[tuple[tuple[tuple[int, int], ...], int]], float]:
    """Runs ((length, times), ...) and how many sequences have them; and the share of sequences made by patterns."""
    left = np.zeros(capacity + 1, np.int64)
    for length, n in histogram.items():
        left[length] += n
    unit = -(-capacity // grid)
    shapes = [s for s in patterns(grid) if sum(s) * unit <= capacity + unit - 1]
    classes = -(-np.arange(capacity + 1) // unit)
    want = np.bincount(classes, left, minlength=grid + 1)[1:]
    a = np.zeros((grid, len(shapes)))
    for k, shape in enumerate(shapes):
        for c in shape:
            a[c - 1, k] += 1
    want[: LEAST_PART - 1] = 0
    repeats = np.floor(nnls(a, want.astype(float)) + 1e-6).astype(np.int64) if want.any() else np.zeros(len(shapes), np.int64)
    made: dict[int, dict[tuple, int]] = {}  # room left -> runs -> sequences

    def put(room: int, runs: tuple, n: int) -> None:
        made.setdefault(room, {})[runs] = made.get(room, {}).get(runs, 0) + n

    for k in sorted(np.flatnonzero(repeats), key=lambda k: (-max(shapes[k]), len(shapes[k]))):
        times, shape = int(repeats[k]), shapes[k]
        while times:
            chosen: dict[int, int] = {}
            room = capacity
            for at, c in enumerate(shape):
                top = room if at == len(shape) - 1 else min(room, c * unit)
                low = (c - 1) * unit
                free = np.flatnonzero(left[low + 1 : top + 1] > np.array([chosen.get(x, 0) for x in range(low + 1, top + 1)]))
                if not len(free):
                    break
                length = low + 1 + int(free[-1])
                chosen[length] = chosen.get(length, 0) + 1
                room -= length
            else:
                n = min(times, *(int(left[x]) // m for x, m in chosen.items()))
                for x, m in chosen.items():
                    left[x] -= n * m
                put(room, tuple(chosen.items()), n)
                times -= n
                continue
            break
    by_pattern = sum(n for groups in made.values() for n in groups.values())
    for length in range(capacity, 0, -1):
        n = int(left[length])
        room = length
        while n:
            while room <= capacity and not made.get(room):
                room += 1
            if room > capacity:
                each = min(n, capacity // length)
                fresh = n // each
                put(capacity - each * length, ((length, each),), fresh)
                n -= fresh * each
                room = length
                continue
            runs, have = next(iter(made[room].items()))
            each = min(n, room // length)
            moved = min(have, n // each)
            if moved == have:
                del made[room][runs]
            else:
                made[room][runs] = have - moved
            put(room - each * length, (*runs, (length, each)), moved)
            n -= moved * each
    out = [(runs, n) for groups in made.values() for runs, n in groups.items()]
    total = sum(n for _, n in out)
    return out, by_pattern / total if total else 0.0


def _lookup(planned: list[tuple[tuple[tuple[int, int], ...], int]]) -> np.ndarray:
    """Rows (length << 40 | first rank, first sequence, pieces a sequence, offset), sorted."""
    rows, used, sequence = [], {}, 0
    for runs, n in planned:
        offset = 0
        for length, each in runs:
            rank = used.get(length, 0)
            rows.append((length << 40 | rank, sequence, each, offset))
            used[length] = rank + n * each
            offset += length * each
        sequence += n
    return np.array(sorted(rows), np.int64).reshape(-1, 4)


def _place(table: np.ndarray):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, rank = np.asarray(batch.column("length")), np.asarray(batch.column("rank"))
            key = length << 40 | rank
            at = table[np.searchsorted(table[:, 0], key, "right") - 1] if batch.num_rows else np.zeros((0, 4), np.int64)
            nth = key - at[:, 0]
            cols = batch.columns[:-1] + [pa.array(at[:, 1] + nth // np.maximum(at[:, 2], 1)), pa.array(at[:, 3] + nth % np.maximum(at[:, 2], 1) * length)]
            yield pa.RecordBatch.from_arrays(cols, names=[*batch.schema.names[:-1], "sequence_id", "offset"])

    return run


def pack(docs: DataFrame, tokenizer_file: str, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, end_id: int = END_ID, keep_ids: bool = False, portion: int = 2_000_000, most_words: int = 200_000) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, (ids,) sequence_id, offset. A task tokenises so many
    bytes of text at a time and keeps the ids of so many words: less memory for more time."""
    with open(tokenizer_file, encoding="utf-8") as f:  # a file of the driver; its text goes to the tasks
        tokenizer_json = f.read()
    slim = docs.select(F.col(f"`{id_col}`").alias("doc_id"), text_of(text_col).alias("text"))
    kind = slim.schema["doc_id"].dataType.simpleString()
    schema = f"row long, doc_id {kind}, piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * keep_ids
    pieces = pin(slim.mapInArrow(tidied(_pieces(tokenizer_json, capacity, end_id, keep_ids, portion, most_words)), schema))
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}
    planned, _ = plan(histogram, capacity)
    salts = max(1, sum(histogram.values()) // ROWS_PER_TASK)
    part = F.shiftright("row", PART_BITS)
    parts = pieces.agg(F.coalesce(F.max(part), F.lit(0)) + 1).first()[0]
    salted = pieces.withColumn("salt", F.expr(f"shiftright(row, {PART_BITS}) * {salts} div {parts}").cast("int"))
    before = Window.partitionBy("length").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    bases = salted.groupBy("length", "salt").agg(F.count("*").alias("n")).select("length", "salt", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    ranked = salted.withColumn("nth", F.row_number().over(Window.partitionBy("length", "salt").orderBy("row"))).join(bases, ["length", "salt"])
    ready = ranked.select("doc_id", "piece", "start", "length", "ids_crc32", *["ids"] * keep_ids, (F.col("base") + F.col("nth") - 1).alias("rank"))
    schema = schema.removeprefix("row long, ") + ", sequence_id long, offset long"
    return ready.mapInArrow(tidied(_place(_lookup(planned))), schema)


def sequences(packed: DataFrame) -> DataFrame:
    """The packed sequences themselves, from pack(..., keep_ids=True): sequence_id, ids. A group is one sequence."""
    parts = F.array_sort(F.collect_list(F.struct("offset", "ids")))
    return packed.groupBy("sequence_id").agg(F.flatten(F.transform(parts, lambda x: x["ids"])).alias("ids"))

"""Document quality by a linear-chain conditional random field over lines.

Each line is good or bad. Its features are shares of byte classes, word shape and repetition, together with those of
the lines before and after. The field has a weight vector, a transition matrix and a start vector; it is fitted here by
gradient ascent on the likelihood of line labels. Only documents are labelled: at first a line has the label of its
document, then lines of bad documents are relabelled by their own marginals, since such a document may hold good lines.
A document's score is the mean of its lines' marginals weighted by length, put on the scale of the labels by a
logistic curve that is fitted on the same documents.

Fitting uses at most `train_rows` labelled documents, those with the least hash of their id, and of these at most
`train_lines` lines, none of them of a document with over a twentieth of that (documented bounds); their features, 68
bytes a line, not their texts, go to the driver. Scoring streams over every whole text without a shuffle. A very long text is scored
whole: its features are made a megabyte at a time and kept, some 500 bytes a line, and its chain is walked line by line.

Defined cases: null text is empty; an empty text is one line without bytes and gets a score like any other; blank lines
count as length 1; a null id is never held out and never learnt from; of repeated labels the largest counts; labels
other than 0 and 1 and null labels are not learnt from; without any label, or with one kind only, every score is the share of good ones (0.5
without any); an empty table gives no rows; other columns are not looked at.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import fresh, pin, text_of, tidied

FOLDS, THRESHOLD, TRAIN_ROWS, TRAIN_LINES = 5, 0.3, 6000, 300_000

_CLASS = np.zeros(256, np.uint8)
for _k, _chars in enumerate((b"abcdefghijklmnopqrstuvwxyz", b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b" \t\r\x0b\x0c", b".,;:'\"?()-", b"!", b"|", b"#$%&*+<>=@[]\\^_`{}~/"), 1):
    _CLASS[list(_chars)] = _k
_CLASS[128:] = 9
_CLASSES = 10
_SALT = np.random.default_rng(20240101).integers(1, 1 << 62, 256, dtype=np.uint64) | np.uint64(1)
N_OWN = _CLASSES + 6


def line_features(texts: pa.Array, portion: int = 1_000_000) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Own features of every line, length of every line in bytes, and number of lines of each text."""
    lines = pc.split_pattern(texts.cast(pa.large_string()), "\n")
    counts = np.diff(np.asarray(lines.offsets))
    flat, own, lengths, at = lines.flatten(), [], [], 0
    sizes = np.cumsum(np.asarray(pc.binary_length(flat)).astype(np.int64))
    while at < len(flat) or not own:  # so many bytes of lines at a time
        stop = max(at + 1, int(np.searchsorted(sizes, (sizes[at - 1] if at else 0) + portion, "right")))
        features, length = _own_features(flat.slice(at, stop - at))
        own.append(features)
        lengths.append(length)
        at = stop
    return np.concatenate(own), np.concatenate(lengths), counts


def _own_features(flat: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    size = np.asarray(pc.binary_length(flat)).astype(np.int64)
    n = len(flat)
    data = np.frombuffer(b"".join(flat.cast(pa.large_binary()).to_pylist()), np.uint8)
    ends = np.cumsum(size)
    starts = ends - size
    own = np.zeros((n, N_OWN), np.float32)
    full = size > 0
    length = np.maximum(size, 1).astype(np.float32)
    if len(data):
        line_of = np.repeat(np.arange(n, dtype=np.int32), size)
        kinds = np.bincount(line_of * np.int32(_CLASSES) + _CLASS[data], minlength=n * _CLASSES).reshape(n, _CLASSES)
        own[:, :_CLASSES] = kinds / length[:, None]
        space = _CLASS[data] == 4
        begin = ~space
        begin[1:] &= space[:-1] | (line_of[1:] != line_of[:-1])
        first = np.flatnonzero(begin)
        if len(first):
            word = np.cumsum(begin, dtype=np.int32) - 1
            place = np.arange(len(data), dtype=np.int32) - first.astype(np.int32)[np.maximum(word, 0)]
            mixed = np.where(space, np.uint64(0), _SALT[data] * (2 * place.astype(np.uint64) + np.uint64(1)))
            hashes = np.add.reduceat(mixed, first)
            of = line_of[first]
            again = np.zeros(len(first), bool)
            again[1:] = (hashes[1:] == hashes[:-1]) & (of[1:] == of[:-1])
            n_words = np.bincount(of, minlength=n).astype(np.float32)
            own[:, _CLASSES] = np.bincount(of, again, minlength=n) / np.maximum(n_words, 1)
            own[:, _CLASSES + 1] = np.log1p(n_words) / 5
            own[:, _CLASSES + 2] = np.minimum((size - kinds[:, 4]) / np.maximum(n_words, 1), 30) / 10
            odd = np.zeros(len(data), bool)
            odd[:-1] = space[1:] | (line_of[1:] != line_of[:-1])
            odd[-1] = True
            odd &= (_CLASS[data] >= 6) & (_CLASS[data] <= 8)
            own[:, _CLASSES + 3] = np.bincount(line_of[odd], minlength=n) / np.maximum(n_words, 1)
    own[:, _CLASSES + 4] = np.log1p(size) / 8
    own[:, _CLASSES + 5] = ~full
    return own, length


def with_neighbours(own: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """1, own features, those of the line before and of the line after (zero at the ends)."""
    n = len(own)
    ends = np.cumsum(counts)
    out = np.zeros((n, 1 + 3 * own.shape[1]), np.float32)
    w = own.shape[1]
    out[:, 0] = 1
    out[:, 1 : 1 + w] = own
    before, after = np.ones(n, bool), np.ones(n, bool)
    before[ends - counts], after[ends - 1] = False, False
    out[1:, 1 + w : 1 + 2 * w] = own[:-1]
    out[~before, 1 + w : 1 + 2 * w] = 0
    out[:-1, 1 + 2 * w :] = own[1:]
    out[~after, 1 + 2 * w :] = 0
    return out


@dataclass
class Field:
    """weights of state good against bad; trans[i, j] and start[i] are log potentials; scale is the logistic curve."""

    weights: np.ndarray
    trans: np.ndarray
    start: np.ndarray
    scale: tuple[float, float] = (0.0, 1.0)
    constant: float | None = None


def _logsum(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    m = np.maximum(a, b)
    return m + np.log1p(np.exp(-np.abs(a - b)))


def marginals(score: np.ndarray, counts: np.ndarray, f: Field) -> tuple[np.ndarray, np.ndarray]:
    """P(line is good), and the expected number of each transition over all documents, by forward-backward.

    Documents are walked together, position by position, the longest first."""
    order = np.argsort(-counts, kind="stable")
    begin = (np.cumsum(counts) - counts)[order]
    live = np.searchsorted(-counts[order], -np.arange(counts.max() if len(counts) else 0), "left")
    n = len(score)
    fwd, bwd = np.zeros((n, 2)), np.zeros((n, 2))
    for t, m in enumerate(live):
        at = begin[:m] + t
        if t == 0:
            fwd[at] = f.start
        else:
            past = fwd[at - 1]
            for j in (0, 1):
                fwd[at, j] = _logsum(past[:, 0] + f.trans[0, j], past[:, 1] + f.trans[1, j])
        fwd[at, 1] += score[at]
    pairs = np.zeros((2, 2))
    total = np.zeros(n)
    last = begin + counts[order] - 1
    ends = _logsum(fwd[last, 0], fwd[last, 1]) if len(last) else np.zeros(0)
    for t in range(len(live) - 1, -1, -1):
        m = live[t]
        at = begin[:m] + t
        total[at] = ends[:m]
        on = live[t + 1] if t + 1 < len(live) else 0
        if on:
            nxt = at[:on] + 1
            after = bwd[nxt] + np.stack([np.zeros(on), score[nxt]], 1)
            for i in (0, 1):
                bwd[at[:on], i] = _logsum(f.trans[i, 0] + after[:, 0], f.trans[i, 1] + after[:, 1])
                for j in (0, 1):
                    pairs[i, j] += np.exp(fwd[at[:on], i] + f.trans[i, j] + after[:, j] - ends[:on]).sum()
    return np.exp(np.clip(fwd[:, 1] + bwd[:, 1] - total, -60, 0)), pairs


def _fit_field(x: np.ndarray, y: np.ndarray, counts: np.ndarray, weight: np.ndarray, rounds: int, f: Field) -> Field:
    """Adam on the log likelihood. weight balances documents of either label."""
    w, trans, start = f.weights.copy(), f.trans.copy(), f.start.copy()
    first = np.cumsum(counts) - counts
    inner = np.ones(len(x), bool)
    inner[first] = False
    seen_pairs = np.bincount(2 * y[:-1][inner[1:]].astype(int) + y[1:][inner[1:]].astype(int), minlength=4).reshape(2, 2).astype(float)
    seen_start = np.bincount(y[first].astype(int), minlength=2).astype(float)
    m = [np.zeros_like(v) for v in (w, trans, start)]
    v = [np.zeros_like(z) for z in (w, trans, start)]
    for k in range(1, rounds + 1):
        p, pairs = marginals(x @ w, counts, Field(w, trans, start))
        p_start = np.array([(1 - p[first]).sum(), p[first].sum()])
        grads = [x.T @ (weight * (y - p)) / weight.sum() - 1e-4 * w, (seen_pairs - pairs) / len(x) - 1e-4 * trans, (seen_start - p_start) / len(first) - 1e-4 * start]
        for i, (g, z) in enumerate(zip(grads, (w, trans, start))):
            m[i] = 0.9 * m[i] + 0.1 * g
            v[i] = 0.98 * v[i] + 0.02 * g * g
            z += 0.1 * (m[i] / (1 - 0.9**k)) / (np.sqrt(v[i] / (1 - 0.98**k)) + 1e-8)
    return Field(w, trans, start)


def document_means(p: np.ndarray, length: np.ndarray, counts: np.ndarray) -> np.ndarray:
    first = np.cumsum(counts) - counts
    return np.add.reduceat(p * length, first) / np.add.reduceat(length, first) if len(counts) else np.zeros(0)


def fit(own: np.ndarray, length: np.ndarray, counts: np.ndarray, labels: np.ndarray, rounds: int = 150) -> Field:
    none = Field(np.zeros(1 + 3 * N_OWN), np.zeros((2, 2)), np.zeros(2))
    if len(set(labels.tolist())) < 2:
        none.constant = float(labels.mean()) if len(labels) else 0.5
        return none
    x = with_neighbours(own, counts).astype(np.float64)
    doc = np.repeat(np.arange(len(counts)), counts)
    y = labels[doc].astype(float)
    share = labels.mean()
    weight = np.where(labels[doc] == 1, 0.5 / share, 0.5 / (1 - share))
    f = _fit_field(x, y, counts, weight, rounds, none)
    p, _ = marginals(x @ f.weights, counts, f)
    y = np.where(labels[doc] == 1, 1.0, (p > 0.5).astype(float))
    f = _fit_field(x, y, counts, weight, rounds // 2, f)
    p, _ = marginals(x @ f.weights, counts, f)
    z = document_means(p, length.astype(float), counts)
    a, b = 0.0, 1.0
    for _ in range(50):  # Newton steps of a logistic regression on the mean
        q = 1 / (1 + np.exp(-np.clip(a + b * z, -30, 30)))
        r = np.maximum(q * (1 - q), 1e-6)
        g = np.array([(labels - q).sum(), ((labels - q) * z).sum() - 1e-3 * b])
        h = np.array([[r.sum() + 1e-6, (r * z).sum()], [(r * z).sum(), (r * z * z).sum() + 1e-3]])
        step = np.linalg.solve(h, g)
        a, b = a + step[0], b + step[1]
        if np.abs(step).max() < 1e-8:
            break
    f.scale = (float(a), float(b))
    return f


def scores_of(texts: pa.Array, f: Field) -> np.ndarray:
    if f.constant is not None:
        return np.full(len(texts), f.constant)
    own, length, counts = line_features(texts)
    p, _ = marginals(with_neighbours(own, counts) @ f.weights, counts, f)
    z = document_means(p, length.astype(float), counts)
    return 1 / (1 + np.exp(-np.clip(f.scale[0] + f.scale[1] * z, -30, 30)))


def _slices(batch: pa.RecordBatch, column: int, most: int = 400_000) -> Iterator[pa.RecordBatch]:
    at = 0
    while at < batch.num_rows:
        sizes = np.cumsum(np.asarray(pc.binary_length(batch.column(column)[at:])))
        n = max(1, int(np.searchsorted(sizes, most)))
        yield batch.slice(at, n)
        at += n


def _features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for whole in batches:
        for batch in _slices(whole, 1):
            own, length, counts = line_features(batch.column(1))
            ends = np.cumsum(counts)
            rows = [np.column_stack([own[a:b], length[a:b]]).astype(np.float32).tobytes() for a, b in zip(ends - counts, ends)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(counts.astype(np.int64)), pa.array(rows, pa.binary())], names=["label", "place", "n", "lines"])


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", train_rows: int = TRAIN_ROWS, train_lines: int = TRAIN_LINES) -> Field:
    """The field, fitted on at most train_rows labelled documents outside the held-out fold, and train_lines lines of them."""
    known = labels.select(F.col(f"`{id_col}`").alias("id"), F.col(f"`{label_col}`").cast("int").alias("label")).where("id is not null and label in (0, 1)")
    known = known.where(F.crc32(F.col("id").cast("string").cast("binary")) % FOLDS != 0)
    chosen = known.groupBy("id").agg(F.max("label").alias("label")).orderBy(F.xxhash64("id"), "id").limit(train_rows)
    texts = docs.select(F.col(f"`{id_col}`").alias("id"), text_of(text_col).alias("text")).join(F.broadcast(chosen), "id")  # train_rows bounds it
    made = pin(texts.select("label", "text", F.xxhash64("id").alias("place")).mapInArrow(tidied(_features), "label int, place long, n long, lines binary"))
    few = made.where(F.col("n") <= max(1, train_lines // 20))
    upto, last = 0, -(1 << 63)
    for place, n in few.groupBy("place").agg(F.sum("n")).orderBy("place").collect():  # two numbers a document, train_rows at most
        if upto + n > train_lines:
            break
        upto, last = upto + n, place
    rows = few.where(F.col("place") <= last).select("label", "lines").collect()
    rows.sort(key=lambda r: (r["label"], bytes(r["lines"])))  # the same fit, whatever order tasks end in
    each = [np.frombuffer(r["lines"], np.float32).reshape(-1, N_OWN + 1) for r in rows]
    table = np.concatenate(each) if each else np.zeros((0, N_OWN + 1), np.float32)
    return fit(table[:, :N_OWN], table[:, N_OWN], np.array([len(x) for x in each], np.int64), np.array([r["label"] for r in rows], float))


def _score(f: Field):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in _slices(whole, 1):
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores_of(batch.column(1), f))], names=["id", "score"])

    return run


def score(docs: DataFrame, field: Field, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """One row per input row: id, score, predicted."""
    slim = docs.select(F.col(f"`{id_col}`").alias("id"), text_of(text_col).alias("text"))
    kind = slim.schema["id"].dataType.simpleString()
    made = slim.mapInArrow(tidied(_score(field)), f"id {kind}, score double")
    return made.withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def keep_good(docs: DataFrame, field: Field, text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """The rows of docs, with all their columns, that are predicted good. One pass, no shuffle."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in _slices(whole, whole.num_columns - 1):
                good = pa.array(scores_of(batch.column(batch.num_columns - 1), field) >= threshold)
                yield batch.select(list(range(batch.num_columns - 1))).filter(good)

    slim = docs.select(*[F.col(f"`{c}`") for c in docs.columns], text_of(text_col).alias(fresh(docs, "__text")))
    return slim.mapInArrow(tidied(run), docs.schema)

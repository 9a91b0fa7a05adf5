"""Coders for fixed-width tables, byte-column by byte-column: an interval partitioner, and a dependency coder.

Both learn on a bounded sample of rows at the driver (a matrix of bytes); rows are then coded a block a task.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import framing as fr
from ..functions.kernels import coders, transform

SAMPLE_ROWS = 2000


def fixed_record(columns: dict[str, int]) -> Column:
    """A record of fixed width: every column as UTF-8, a character a byte, cut or padded with spaces to its width."""
    return F.concat(*[F.rpad(F.decode(F.encode(F.coalesce(F.col(c).cast("string"), F.lit("")), "utf-8"), "iso-8859-1"), w, " ") for c, w in columns.items()])


def matrix_of(records: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(records), np.uint8).reshape(len(records), -1)


def sample_matrix(df: DataFrame, record: Column, order: list[str], rows: int = SAMPLE_ROWS) -> np.ndarray:
    return matrix_of([r["r"].encode("latin-1") for r in df.orderBy(*order).limit(rows).select(record.alias("r")).collect()])


def _cost(columns: np.ndarray) -> int:
    return len(zlib.compress(np.ascontiguousarray(columns).tobytes(), 6))


@dataclass
class Partition:
    """order: byte-columns as a tour; groups: intervals of it that are coded together."""

    order: list[int]
    groups: list[list[int]]


def partition_columns(sample: np.ndarray, longest: int = 8) -> Partition:
    """Columns that pack well together are made neighbours, then the tour is cut where that costs least."""
    k = sample.shape[1]
    alone = [_cost(sample[:, [c]]) for c in range(k)]
    saving = np.zeros((k, k))
    for a in range(k):
        for b in range(a + 1, k):
            saving[a, b] = saving[b, a] = alone[a] + alone[b] - _cost(sample[:, [a, b]])
    tour, free = [int(np.argmax(saving.max(axis=1)))] if k else [], set(range(k))
    free -= set(tour)
    while free:
        nxt = max(free, key=lambda c: (saving[tour[-1], c], -c))
        tour.append(nxt)
        free.remove(nxt)
    improved, rounds = True, 0
    while improved and rounds < 10:  # 2-opt
        improved, rounds = False, rounds + 1
        for i in range(k - 1):
            for j in range(i + 1, k):
                a, b = (saving[tour[i - 1], tour[i]] if i else 0), (saving[tour[j], tour[j + 1]] if j + 1 < k else 0)
                c, d = (saving[tour[i - 1], tour[j]] if i else 0), (saving[tour[i], tour[j + 1]] if j + 1 < k else 0)
                if c + d > a + b + 1e-9:
                    tour[i : j + 1] = tour[i : j + 1][::-1]
                    improved = True
    best, cut = [0.0] + [float("inf")] * k, [0] * (k + 1)
    for end in range(1, k + 1):
        for begin in range(max(0, end - longest), end):
            cost = best[begin] + _cost(sample[:, tour[begin:end]])
            if cost < best[end]:
                best[end], cut[end] = cost, begin
    groups, end = [], k
    while end:
        groups.insert(0, tour[cut[end] : end])
        end = cut[end]
    return Partition(tour, groups)


@dataclass
class Dependencies:
    """Per byte-column its predictors (at most a few), and an order in which predictors come first."""

    predictors: dict[int, list[int]] = field(default_factory=dict)
    order: list[int] = field(default_factory=list)


def _grouped_cost(target: np.ndarray, keys: list[np.ndarray]) -> int:
    order = np.lexsort(keys[::-1]) if keys else np.arange(len(target))
    return len(coders.backend_pack(target[order]))


def dependencies(sample: np.ndarray, most: int = 2, keep: int = 4, min_gain: float = 0.02) -> Dependencies:
    """Greedy: per target the best single predictors, then one more; chosen by gain, never closing a cycle."""
    k = sample.shape[1]
    alone = [_grouped_cost(sample[:, c], []) for c in range(k)]
    offers: list[tuple[int, int, list[int]]] = []
    for c in range(k):
        single = sorted(((alone[c] - _grouped_cost(sample[:, c], [sample[:, p]]), [p]) for p in range(k) if p != c), reverse=True)[:keep]
        offers += [(g, c, p) for g, p in single if g > min_gain * alone[c]]
        if most > 1:
            for g, (p,) in single:
                for _, (q,) in single:
                    if p != q:
                        both = alone[c] - _grouped_cost(sample[:, c], [sample[:, p], sample[:, q]])
                        if both > max(g, min_gain * alone[c]):
                            offers.append((both, c, [p, q]))
    chosen: dict[int, list[int]] = {}

    def reaches(a: int, b: int) -> bool:
        return a == b or any(reaches(p, b) for p in chosen.get(a, []))

    for _, c, p in sorted(offers, key=lambda o: (-o[0], o[1], o[2])):
        if c not in chosen and not any(reaches(x, c) for x in p):
            chosen[c] = p
    order: list[int] = []

    def visit(c: int) -> None:
        for p in chosen.get(c, []):
            visit(p)
        if c not in order:
            order.append(c)

    for c in range(k):
        visit(c)
    return Dependencies(chosen, order)


def code_partition(rows: np.ndarray, p: Partition, codec: str = "zlib") -> list[bytes]:
    """A packed part per group: rows of the group under zlib, or as fixed-width tokens under the transform."""
    out = []
    for g in p.groups:
        part = np.ascontiguousarray(rows[:, g])
        if codec == "cot":
            flat = part.ravel()
            out.append(coders.backend_pack(transform.cot_encode(flat, np.arange(len(rows) + 1) * len(g))[0]))
        else:
            out.append(zlib.compress(part.tobytes(), 9))
    return out


def decode_partition(parts: list[bytes], p: Partition, n: int, codec: str = "zlib") -> np.ndarray:
    rows = np.zeros((n, len(p.order)), np.uint8)
    for g, data in zip(p.groups, parts):
        flat = transform.cot_decode(coders.backend_unpack(data), n, fr.Fixed(len(g)))[0] if codec == "cot" else np.frombuffer(zlib.decompress(data), np.uint8)
        rows[:, g] = flat.reshape(n, len(g))
    return rows


def _carried(d: Dependencies, done: dict[int, np.ndarray], orders: dict[int, np.ndarray], c: int, n: int, carry: bool) -> np.ndarray:
    """The order in which a target is emitted: by its predictors, or by the order carried along the chain before it."""
    p = d.predictors.get(c, [])
    if not p:
        return np.arange(n)
    if carry:
        base = orders[p[-1]] if len(p) > 1 else np.arange(n)
        base = orders[p[0]] if len(p) == 1 else base[np.argsort(done[p[0]][base], kind="stable")]
        return base
    return np.lexsort([done[x] for x in reversed(p)])


def code_dependencies(rows: np.ndarray, d: Dependencies, carry: bool = False) -> list[bytes]:
    """A packed part per byte-column, in the order of d."""
    done: dict[int, np.ndarray] = {}
    orders: dict[int, np.ndarray] = {}
    out = []
    for c in d.order:
        order = _carried(d, done, orders, c, len(rows), carry)
        out.append(coders.backend_pack(np.ascontiguousarray(rows[order, c])))
        done[c] = rows[:, c]
        orders[c] = order[np.argsort(rows[order, c], kind="stable")]
    return out


def decode_dependencies(parts: list[bytes], d: Dependencies, n: int, carry: bool = False) -> np.ndarray:
    rows = np.zeros((n, len(d.order)), np.uint8)
    done: dict[int, np.ndarray] = {}
    orders: dict[int, np.ndarray] = {}
    for c, data in zip(d.order, parts):
        order = _carried(d, done, orders, c, n, carry)
        rows[order, c] = coders.backend_unpack(data)
        done[c] = rows[:, c]
        orders[c] = order[np.argsort(rows[order, c], kind="stable")]
    return rows


def code_blocks(df: DataFrame, record: Column, learned: Partition | Dependencies, codec: str = "zlib", carry: bool = False, block: str = "block_id", rid: str = "rid", keep_rows: bool = False) -> DataFrame:
    """block_id, n, raw_bytes, packed_bytes of each block; keep_rows: the decoded records instead (block_id, rid, record)."""

    def run(t: pa.Table) -> pa.Table:
        t = t.sort_by("rid")
        rows = matrix_of([r.encode("latin-1") for r in t.column("r").to_pylist()])
        split = isinstance(learned, Partition)
        parts = code_partition(rows, learned, codec) if split else code_dependencies(rows, learned, carry)
        if keep_rows:
            again = decode_partition(parts, learned, len(rows), codec) if split else decode_dependencies(parts, learned, len(rows), carry)
            return pa.table({"block_id": t.column("block_id"), "rid": t.column("rid"), "record": pa.array([r.tobytes().decode("latin-1") for r in again])})
        return pa.table({"block_id": [t.column("block_id")[0].as_py()], "n": [len(rows)], "raw_bytes": [rows.size], "packed_bytes": [sum(map(len, parts))]})

    schema = "block_id long, rid int, record string" if keep_rows else "block_id long, n long, raw_bytes long, packed_bytes long"
    return df.select(F.col(block).alias("block_id"), F.col(rid).alias("rid"), record.alias("r")).groupBy("block_id").applyInArrow(run, schema)

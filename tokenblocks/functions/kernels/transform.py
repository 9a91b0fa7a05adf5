"""The carried-order transform of a block of tokens, and its inverse.

Byte-columns are emitted one after the other, each in the order that a stable sort of the columns before it carries.
Only rows that still have bytes are carried: rows whose token ended keep their place at the tail for good, so each
byte is touched once and a giant token costs no more than its length.
"""

from __future__ import annotations

import numpy as np

from ..framing import Framing


def scatter(flat: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Byte-columns in input order, missing bytes skipped."""
    size = np.diff(offsets)
    if len(size) and (size == size[0]).all():
        return np.ascontiguousarray(flat.reshape(len(size), -1).T).ravel()
    place = np.arange(len(flat)) - np.repeat(offsets[:-1], size)
    return flat[np.argsort(place, kind="stable")]


def gather_fixed(buf: np.ndarray, t: int, width: int) -> np.ndarray:
    return np.ascontiguousarray(buf.reshape(width, t).T).ravel()


def gather_ragged(buf: np.ndarray, t: int, framing: Framing, lengths: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """The inverse of scatter: every column goes to the rows that haven't ended."""
    return _decode(buf, t, framing, None, lengths, sort=False)[:2]


def carry_sort(columns: list[tuple[np.ndarray, np.ndarray]], perm: np.ndarray, ended: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """The step on explicit columns: each is (row ids, bytes); ended[i] are the rows whose last byte is in column i."""
    out, active, tail = [], np.asarray(perm), []
    for (rows, data), last in zip(columns, ended, strict=True):
        byte = np.zeros(int(perm.max()) + 1 if len(perm) else 0, np.uint8)
        byte[rows] = data
        out.append(byte[active])
        active = active[np.argsort(byte[active], kind="stable")]
        gone = np.isin(active, last)
        tail.insert(0, active[gone])
        active = active[~gone]
    return np.concatenate(out) if out else np.zeros(0, np.uint8), np.concatenate([active, *tail])


def cot_encode(flat: np.ndarray, offsets: np.ndarray, perm: np.ndarray | None = None, emit: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """(transformed bytes, carried order at the end). emit=False: the order alone."""
    kind = np.int32 if max(len(flat), len(offsets)) < 1 << 31 else np.int64  # of places: half the memory for all but giant blocks
    at, left = offsets[:-1].astype(kind), np.diff(offsets).astype(kind)
    active = np.arange(len(left), dtype=kind) if perm is None else np.asarray(perm, kind)
    empty = left[active] == 0
    tail = [active[empty]] if empty.any() else []
    active = active[~empty]
    at, left = at[active], left[active]
    out, filled = np.empty(len(flat) if emit else 0, np.uint8), 0
    while len(active):
        if len(active) == 1:
            a = int(at[0])
            if emit:
                out[filled : filled + int(left[0])] = flat[a : a + int(left[0])]
                filled += int(left[0])
            tail.insert(0, active)
            break
        column = flat[at]
        if emit:
            out[filled : filled + len(column)] = column
            filled += len(column)
        order = np.argsort(column, kind="stable")
        active, at, left = active[order], at[order], left[order]
        del order
        at += 1
        left -= 1
        ended = left == 0
        if ended.any():
            tail.insert(0, active[ended])
            go = ~ended
            active, at, left = active[go], at[go], left[go]
    return out, np.concatenate(tail).astype(np.int64) if tail else np.zeros(0, np.int64)


def order_only(flat: np.ndarray, offsets: np.ndarray, perm: np.ndarray | None = None) -> np.ndarray:
    """What a stream passes on to those it predicts, whatever codec stores it."""
    return cot_encode(flat, offsets, perm, emit=False)[1]


def _decode(buf: np.ndarray, t: int, framing: Framing, perm: np.ndarray | None, lengths: np.ndarray | None, sort: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    active = np.arange(t) if perm is None else np.asarray(perm)
    tail: list[np.ndarray] = []
    if framing.kind == "length_prefixed":
        if lengths is None:
            raise ValueError("the lengths of the tokens are missing")
        empty = lengths[active] == 0
        tail, active = ([active[empty]] if empty.any() else []), active[~empty]
    elif framing.kind == "fixed" and not framing.param:
        tail, active = [active], active[:0]
    rows, column, used = [], 0, 0
    while len(active):
        data = buf[used : used + len(active)]
        if len(data) < len(active):
            raise ValueError("the block is cut short")
        rows.append(active)
        used += len(active)
        if framing.kind == "fixed":
            ended = np.full(len(active), column + 1 == framing.param)
        elif framing.kind == "varint":
            ended = data < 0x80
        elif framing.kind == "length_prefixed":
            ended = lengths[active] == column + 1
        else:
            ended = data == framing.param
        if sort:
            order = np.argsort(data, kind="stable")
            active, ended = active[order], ended[order]
        if ended.any():
            tail.insert(0, active[ended])
            active = active[~ended]
        column += 1
        if len(active) == 1 and used < len(buf):  # one token is left: the rest is its own
            rest = len(buf) - used
            row = int(active[0])
            size = np.bincount(np.concatenate(rows), minlength=t) if rows else np.zeros(t, np.int64)
            flat, offsets = _fill(buf, rows, size + np.where(np.arange(t) == row, rest, 0))
            flat[offsets[row] + column : offsets[row + 1]] = buf[used:]
            tail.insert(0, active)
            return flat, offsets, np.concatenate(tail)
    if used != len(buf):
        raise ValueError("the block has bytes to spare")
    size = np.bincount(np.concatenate(rows), minlength=t) if rows else np.zeros(t, np.int64)
    flat, offsets = _fill(buf, rows, size)
    return flat, offsets, np.concatenate(tail) if tail else np.zeros(0, np.int64)


def _fill(buf: np.ndarray, rows: list[np.ndarray], size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    offsets = np.concatenate([[0], np.cumsum(size)]).astype(np.int64)
    flat, used = np.empty(int(offsets[-1]), np.uint8), 0
    for k, r in enumerate(rows):
        flat[offsets[r] + k] = buf[used : used + len(r)]
        used += len(r)
    return flat, offsets


def cot_decode(buf: np.ndarray, t: int, framing: Framing, perm: np.ndarray | None = None, lengths: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(flat bytes, offsets, carried order at the end) from the transformed bytes and the same input order."""
    return _decode(np.asarray(buf), t, framing, perm, lengths, sort=True)

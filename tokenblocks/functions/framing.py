"""Framings: how values become tokens, that is, byte strings whose end a decoder can tell.

A framed block is a flat byte array with offsets. Ends: `fixed` after w bytes, `delimited` and `escaped` at their
terminator, `varint` at a byte below 0x80, `length_prefixed` by lengths that are stored apart.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc


@dataclass(frozen=True)
class Framing:
    kind: str
    param: int = 0  # width or terminator
    order: str = "big"

    @property
    def code(self) -> tuple[int, int]:
        return KINDS.index(self.kind) | (self.order == "little") << 3, self.param


KINDS = ("fixed", "delimited", "varint", "length_prefixed", "escaped")


def Fixed(width: int, order: str = "big") -> Framing:  # noqa: N802
    return Framing("fixed", width, order)


def Delimited(term: int = 0) -> Framing:  # noqa: N802
    return Framing("delimited", term)


def Varint() -> Framing:  # noqa: N802
    return Framing("varint")


def LengthPrefixed() -> Framing:  # noqa: N802
    return Framing("length_prefixed")


def Escaped(term: int = 0) -> Framing:  # noqa: N802
    return Framing("escaped", term)


def of_code(kind: int, param: int) -> Framing:
    return Framing(KINDS[kind & 7], param, "little" if kind & 8 else "big")


def raw_of(values: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Flat bytes and offsets of a string or binary array; nulls are empty."""
    if values.null_count:
        values = pc.fill_null(values, "" if pa.types.is_string(values.type) or pa.types.is_large_string(values.type) else b"")
    values = values.cast(pa.large_binary())
    _, offsets, data = values.buffers()
    offs = np.frombuffer(offsets, np.int64, len(values) + 1, values.offset * 8) if len(values) else np.zeros(1, np.int64)
    flat = np.frombuffer(data, np.uint8)[offs[0] : offs[-1]] if data is not None and len(values) else np.zeros(0, np.uint8)
    return flat, offs - offs[0]


def array_of(flat: np.ndarray, offsets: np.ndarray, kind: pa.DataType) -> pa.Array:
    made = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(offsets) - 1, [None, pa.py_buffer(np.ascontiguousarray(offsets, np.int64)), pa.py_buffer(np.ascontiguousarray(flat))])
    return made if pa.types.is_large_binary(kind) else made.cast(pa.binary() if pa.types.is_binary(kind) else pa.large_string()).cast(kind)


def _spread(flat: np.ndarray, offsets: np.ndarray, before: int = 0, after: int = 0, fill: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """The same tokens with room before and after each."""
    t, extra = len(offsets) - 1, before + after
    bounds = offsets + np.arange(t + 1) * extra
    out, room = np.full(len(flat) + t * extra, fill, np.uint8), np.zeros(len(flat) + t * extra, bool)
    for k in range(before):
        room[bounds[:-1] + k] = True
    for k in range(after):
        room[bounds[1:] - 1 - k] = True
    out[~room] = flat
    return out, bounds


def terminate(flat: np.ndarray, offsets: np.ndarray, term: int) -> tuple[np.ndarray, np.ndarray]:
    return _spread(flat, offsets, after=1, fill=term)


def unterminate(flat: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    keep = np.ones(len(flat), bool)
    keep[offsets[1:] - 1] = False
    return flat[keep], offsets - np.arange(len(offsets))


def _marks(term: int) -> tuple[int, int, int]:
    """The escape byte, and what follows it for a terminator and for an escape; none of them is the terminator."""
    return (term + 1) % 256, (term + 2) % 256, (term + 3) % 256


def escape(flat: np.ndarray, offsets: np.ndarray, term: int) -> tuple[np.ndarray, np.ndarray]:
    """Tokens without the terminator: it becomes an escaped mark, and so does the escape byte."""
    esc, for_term, for_esc = _marks(term)
    hit = (flat == term) | (flat == esc)
    at = np.arange(len(flat)) + np.cumsum(hit) - hit
    out = np.zeros(len(flat) + int(hit.sum()), np.uint8)
    out[at] = np.where(hit, esc, flat)
    out[at[hit] + 1] = np.where(flat[hit] == term, for_term, for_esc)
    return out, offsets + np.concatenate([[0], np.cumsum(hit)])[offsets]


def unescape(flat: np.ndarray, offsets: np.ndarray, term: int) -> tuple[np.ndarray, np.ndarray]:
    esc, for_term, _ = _marks(term)
    marks = flat == esc  # never the second of a pair
    second = np.concatenate([[False], marks[:-1]]) if len(flat) else marks
    out = flat.copy()
    out[second] = np.where(flat[second] == for_term, term, esc)
    return out[~marks], offsets - np.concatenate([[0], np.cumsum(marks)])[offsets]


def varints(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Zig-zag, then 7 bits a byte, the low ones first; all bytes but the last have the high bit."""
    v = values.astype(np.int64)
    z = ((v << 1) ^ (v >> 63)).view(np.uint64)
    size = np.ones(len(z), np.int64)
    for k in range(1, 10):
        size += z >> np.uint64(7 * k) > 0
    offsets = np.concatenate([[0], np.cumsum(size)])
    of = np.repeat(np.arange(len(z)), size)
    place = np.arange(int(offsets[-1])) - offsets[of]
    out = ((z[of] >> (7 * place).astype(np.uint64)) & np.uint64(0x7F)).astype(np.uint8)
    out[place < size[of] - 1] |= 0x80
    return out, offsets


def unvarints(flat: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    size = np.diff(offsets)
    place = np.arange(len(flat)) - np.repeat(offsets[:-1], size)
    parts = (flat & 0x7F).astype(np.uint64) << (7 * place).astype(np.uint64)
    z = np.add.reduceat(parts, offsets[:-1]) if len(size) else np.zeros(0, np.uint64)
    return ((z >> np.uint64(1)) ^ (np.uint64(0) - (z & np.uint64(1)))).view(np.int64)


def numbers_to_bytes(values: np.ndarray, order: str = "big") -> np.ndarray:
    """The bytes of fixed-width numbers, row-major."""
    return np.ascontiguousarray(values.astype(values.dtype.newbyteorder(">" if order == "big" else "<"))).view(np.uint8).reshape(len(values), values.dtype.itemsize).ravel()


def absent_byte(flat: np.ndarray) -> int | None:
    """0 if it doesn't occur, else the least byte that doesn't."""
    free = np.ones(256, bool)
    for k in range(0, len(flat), 1 << 20):  # a part at a time, as counting widens the bytes
        free &= np.bincount(flat[k : k + (1 << 20)], minlength=256) == 0
    return int(np.flatnonzero(free)[0]) if free.any() else None


def reverse_tokens(flat: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    size = np.diff(offsets)
    return flat[np.repeat(offsets[:-1] + offsets[1:] - 1, size) - np.arange(len(flat))]

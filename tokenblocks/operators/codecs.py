"""Codecs for one stream of one block, in pure NumPy: no Spark here, so any worker can call them.

encode(values, codec, framing, perm) -> Packed; decode(data, perm) -> (values, perm out). `perm` is the order that a
predictor passes on; every codec also returns the order that the stream itself passes on.
"""

from __future__ import annotations

import bz2
import lzma
import time
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from ..functions import framing as fr
from ..functions.kernels import bwt, coders, container, transform

CODECS = ("store", "zlib", "gzip", "bz2", "lzma", "huffman", "cot", "scatter", "bwt", "backend", "bwt_prefix")
#: flags of a header
PREDICT, SUFFIX, PERMUTED = 1, 2, 4


@dataclass
class Packed:
    data: bytes
    perm: np.ndarray | None
    tokens: int
    nulls: int
    raw_bytes: int
    encode_ns: int


def frame_of(values: pa.Array, wanted: str | fr.Framing = "auto") -> fr.Framing:
    """The framing of a block: fixed for fixed-width types, text with the least absent terminator, else lengths."""
    if isinstance(wanted, fr.Framing):
        return wanted
    kind = values.type
    if pa.types.is_integer(kind) or pa.types.is_temporal(kind) or pa.types.is_floating(kind) or pa.types.is_boolean(kind):
        if wanted == "varint" and not pa.types.is_floating(kind):
            return fr.Varint()
        if wanted != "text":
            return fr.Fixed(1 if pa.types.is_boolean(kind) else kind.bit_width // 8, "little" if wanted == "little" else "big")
        return fr.Delimited(10)
    flat, offsets = fr.raw_of(values)
    if wanted == "fixed_text":
        sizes = np.diff(offsets)
        if len(sizes) and (sizes == sizes[0]).all() and not values.null_count:
            return fr.Fixed(int(sizes[0]))
    if wanted == "escaped":
        return fr.Escaped(0)
    if wanted == "length_prefixed":
        return fr.LengthPrefixed()
    term = fr.absent_byte(flat)
    return fr.LengthPrefixed() if term is None else fr.Delimited(term)


def _as_numbers(values: pa.Array) -> np.ndarray:
    kind = values.type
    if pa.types.is_boolean(kind):
        values, kind = values.cast(pa.int8()), pa.int8()
    if pa.types.is_temporal(kind):
        kind = pa.int64() if kind.bit_width == 64 else pa.int32()
        values = values.view(kind)
    zero = pa.scalar(0, kind) if not pa.types.is_floating(kind) else pa.scalar(0.0, kind)
    return np.asarray(pc.fill_null(values, zero))


def tokens_of(values: pa.Array, f: fr.Framing) -> tuple[np.ndarray, np.ndarray]:
    """Framed bytes and offsets."""
    numeric = not (pa.types.is_string(values.type) or pa.types.is_large_string(values.type) or pa.types.is_binary(values.type) or pa.types.is_large_binary(values.type))
    if numeric and f.kind == "varint":
        return fr.varints(_as_numbers(values))
    if numeric and f.kind == "fixed":
        return fr.numbers_to_bytes(_as_numbers(values), f.order), np.arange(len(values) + 1, dtype=np.int64) * f.param
    flat, offsets = fr.raw_of(values.cast(pa.string()) if numeric else values)
    if f.kind == "fixed":
        if len(flat) != f.param * len(values):
            raise ValueError("tokens aren't all of the fixed width")
        return flat, offsets
    if f.kind == "escaped":
        return fr.terminate(*fr.escape(flat, offsets, f.param), f.param)
    if f.kind == "delimited":
        if (flat == f.param).any():
            raise ValueError("the terminator occurs in a token")
        return fr.terminate(flat, offsets, f.param)
    return flat, offsets


def values_of(flat: np.ndarray, offsets: np.ndarray, f: fr.Framing, kind: pa.DataType) -> pa.Array:
    numeric = not (pa.types.is_string(kind) or pa.types.is_large_string(kind) or pa.types.is_binary(kind) or pa.types.is_large_binary(kind))
    if numeric and f.kind in ("varint", "fixed"):
        if f.kind == "varint":
            numbers = fr.unvarints(flat, offsets)
        else:
            letter = "f" if pa.types.is_floating(kind) else "i"
            numbers = np.ascontiguousarray(flat).view(f"{'>' if f.order == 'big' else '<'}{letter}{f.param}")
            numbers = numbers.astype(numbers.dtype.newbyteorder("="))
        if pa.types.is_boolean(kind):
            return pa.array(numbers != 0)
        if pa.types.is_temporal(kind):
            return pa.array(numbers.astype(np.int64 if kind.bit_width == 64 else np.int32)).view(kind)
        return pa.array(numbers).cast(kind)
    if f.kind in ("delimited", "escaped"):
        flat, offsets = fr.unterminate(flat, offsets)
        if f.kind == "escaped":
            flat, offsets = fr.unescape(flat, offsets, f.param)
    return fr.array_of(flat, offsets, pa.string()).cast(kind) if numeric else fr.array_of(flat, offsets, kind)


def _pack(codec: str, raw: bytes, level: int) -> bytes:
    if codec == "zlib":
        return zlib.compress(raw, level)
    if codec == "gzip":
        c = zlib.compressobj(level, zlib.DEFLATED, 31)
        return c.compress(raw) + c.flush()
    if codec == "bz2":
        return bz2.compress(raw, level)
    if codec == "lzma":
        return lzma.compress(raw)
    return raw


def _unpack(codec: str, data: bytes) -> bytes:
    return {"zlib": zlib.decompress, "gzip": lambda d: zlib.decompress(d, 31), "bz2": bz2.decompress, "lzma": lzma.decompress, "store": bytes}[codec](data)


def encode(values: pa.Array, codec: str = "cot", framing: str | fr.Framing = "auto", perm: np.ndarray | None = None, *, level: int = 9, predict: bool = False, tables: int | None = None, direction: str = "prefix", want_perm: bool = True) -> Packed:
    if isinstance(values, pa.ChunkedArray):
        values = values.combine_chunks()
    f = frame_of(values, framing)
    flat, offsets = tokens_of(values, f)
    raw = flat.tobytes()
    nulls = np.packbits(np.asarray(values.is_null())).tobytes() if values.null_count else b""
    nulls = zlib.compress(nulls, 9) if nulls else b""
    extra = b"".join([coders.backend_pack(fr.varints(np.diff(offsets))[0])]) if f.kind == "length_prefixed" else b""
    flags = PREDICT * predict | SUFFIX * (direction == "suffix")
    began, out_perm = time.perf_counter_ns(), None
    if codec in ("cot", "scatter"):
        tokens, bounds = flat, offsets
        if direction == "suffix":
            body, b2 = fr.unterminate(flat, offsets) if f.kind in ("delimited", "escaped") else (flat, offsets)
            tokens = fr.reverse_tokens(body, b2)
            tokens, bounds = fr.terminate(tokens, b2, f.param) if f.kind in ("delimited", "escaped") else (tokens, b2)
        if codec == "cot":
            moved, out_perm = transform.cot_encode(tokens, bounds, perm)
            flags |= PERMUTED * (perm is not None)
        else:
            moved = transform.scatter(tokens, bounds)
        payload = coders.backend_pack(moved, predict, tables)
    elif codec in ("bwt", "bwt_prefix"):
        last, at = bwt.bwt_encode(flat, "prefix" if codec == "bwt_prefix" else "suffix")
        payload = container.put([at]) + coders.backend_pack(last, predict, tables)
    elif codec == "backend":
        payload = coders.backend_pack(flat, predict, tables)
    elif codec == "huffman":
        payload = coders.huffman_encode(flat, 256, tables or 1)
    elif codec in CODECS:
        payload = _pack(codec, raw, level)
    else:
        raise ValueError(f"no codec {codec!r}")
    took = time.perf_counter_ns() - began
    if out_perm is None and want_perm:
        out_perm = transform.order_only(flat, offsets, perm)
    data = container.seal(CODECS.index(codec), f.code, flags, len(values), raw, nulls, extra, payload)
    return Packed(data, out_perm, len(values), values.null_count, len(raw), took)


def decode(data: bytes, kind: pa.DataType, perm: np.ndarray | None = None, want_perm: bool = True) -> tuple[pa.Array, np.ndarray | None]:
    h = container.open_(data)
    codec, f, t = CODECS[h["codec"]], fr.of_code(*h["framing"]), h["tokens"]
    predict, suffix = bool(h["flags"] & PREDICT), bool(h["flags"] & SUFFIX)
    lengths = None
    if f.kind == "length_prefixed":
        packed = coders.backend_unpack(h["extra"])
        ends = np.flatnonzero(packed < 0x80) + 1
        lengths = fr.unvarints(packed, np.concatenate([[0], ends]))
    out_perm, payload = None, h["payload"]
    if codec in ("cot", "scatter"):
        moved = coders.backend_unpack(payload, predict)
        if codec == "cot":
            if h["flags"] & PERMUTED and perm is None:
                raise ValueError("the stream is predicted: its parent has to be decoded first")
            flat, offsets, out_perm = transform.cot_decode(moved, t, f, perm if h["flags"] & PERMUTED else None, lengths)
        else:
            flat, offsets = transform.gather_ragged(moved, t, f, lengths)
        if suffix:
            body, b2 = fr.unterminate(flat, offsets) if f.kind in ("delimited", "escaped") else (flat, offsets)
            body = fr.reverse_tokens(body, b2)
            flat, offsets = fr.terminate(body, b2, f.param) if f.kind in ("delimited", "escaped") else (body, b2)
    else:
        if codec in ("bwt", "bwt_prefix"):
            (at,), used = container.take(payload, 1)
            flat = bwt.bwt_decode(coders.backend_unpack(payload[used:], predict), at, "prefix" if codec == "bwt_prefix" else "suffix")
        elif codec == "backend":
            flat = coders.backend_unpack(payload, predict)
        elif codec == "huffman":
            flat = coders.huffman_decode(payload, 256).astype(np.uint8)
        else:
            flat = np.frombuffer(_unpack(codec, payload), np.uint8)
        offsets = _split(flat, t, f, lengths)
    if zlib.crc32(flat.tobytes()) != h["crc32"] or len(flat) != h["raw_bytes"]:
        raise ValueError("the block doesn't match its checksum")
    if out_perm is None and want_perm:
        out_perm = transform.order_only(flat, offsets, perm)
    values = values_of(flat, offsets, f, kind)
    if h["nulls"]:
        null = np.unpackbits(np.frombuffer(zlib.decompress(h["nulls"]), np.uint8))[:t].astype(bool)
        values = pc.if_else(pa.array(~null), values, pa.scalar(None, values.type))
    return values, out_perm


def _split(flat: np.ndarray, t: int, f: fr.Framing, lengths: np.ndarray | None) -> np.ndarray:
    if f.kind == "fixed":
        return np.arange(t + 1, dtype=np.int64) * f.param
    if f.kind == "length_prefixed":
        return np.concatenate([[0], np.cumsum(lengths)]).astype(np.int64)
    ends = np.flatnonzero(flat < 0x80 if f.kind == "varint" else flat == f.param) + 1
    return np.concatenate([[0], ends]).astype(np.int64)


def transformed(values: pa.Array, codec: str, framing: str | fr.Framing = "auto", perm: np.ndarray | None = None) -> np.ndarray:
    """The bytes that a transform hands to the coders."""
    f = frame_of(values, framing)
    flat, offsets = tokens_of(values, f)
    if codec == "cot":
        return transform.cot_encode(flat, offsets, perm)[0]
    if codec == "scatter":
        return transform.scatter(flat, offsets)
    if codec in ("bwt", "bwt_prefix"):
        return bwt.bwt_encode(flat, "prefix" if codec == "bwt_prefix" else "suffix")[0]
    return flat

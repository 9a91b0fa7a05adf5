"""One packed stream of one block: a short header, a NULL bitmap where there are NULLs, and the payload.

The header has numbers of 7 bits a byte, because a predicted stream may shrink to some tens of bytes. The input order
of a predicted stream isn't stored: it is computed from the parent again.
"""

from __future__ import annotations

import zlib

VERSION = 1


def put(numbers: list[int]) -> bytes:
    out = bytearray()
    for n in numbers:
        while n > 0x7F:
            out.append(n & 0x7F | 0x80)
            n >>= 7
        out.append(n)
    return bytes(out)


def take(data: bytes, count: int, at: int = 0) -> tuple[list[int], int]:
    out = []
    for _ in range(count):
        n = shift = 0
        while True:
            b = data[at]
            at += 1
            n |= (b & 0x7F) << shift
            shift += 7
            if b < 0x80:
                break
        out.append(n)
    return out, at


def seal(codec: int, framing: tuple[int, int], flags: int, tokens: int, raw: bytes, nulls: bytes, extra: bytes, payload: bytes) -> bytes:
    """flags: see codecs. raw: the framed bytes before packing, for the checksum."""
    head = put([VERSION, codec, framing[0], framing[1], flags, tokens, len(raw), len(nulls), len(extra)])
    return head + zlib.crc32(raw).to_bytes(4, "little") + nulls + extra + payload


def open_(data: bytes) -> dict:
    (version, codec, kind, param, flags, tokens, raw, nulls, extra), at = take(data, 9)
    if version != VERSION:
        raise ValueError(f"version {version} isn't known")
    crc = int.from_bytes(data[at : at + 4], "little")
    at += 4
    return {"codec": codec, "framing": (kind, param), "flags": flags, "tokens": tokens, "raw_bytes": raw, "crc32": crc, "nulls": data[at : at + nulls], "extra": data[at + nulls : at + nulls + extra], "payload": data[at + nulls + extra :]}

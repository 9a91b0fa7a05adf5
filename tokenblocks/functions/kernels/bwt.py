"""The block-sorting baseline: suffix orders by three engines, the transform in both directions, and its inverse."""

from __future__ import annotations

from functools import cmp_to_key
from itertools import groupby

import numpy as np


def suffix_order(data: np.ndarray, engine: str = "doubling") -> np.ndarray:
    """Starts of the suffixes in order; an end that is smaller than all bytes is implied."""
    return {"doubling": _doubling, "skew": lambda d: _skew(d.astype(np.int64) + 1), "comparison": _comparison}[engine](np.asarray(data))


def _doubling(data: np.ndarray) -> np.ndarray:
    n = len(data)
    rank, k = data.astype(np.int64) + 1, 1
    order = np.argsort(rank, kind="stable")
    while n:
        second = np.zeros(n, np.int64)
        second[: max(0, n - k)] = rank[k:]
        key = rank * (max(n, 257) + 1) + second
        order = np.argsort(key, kind="stable")
        sorted_key = key[order]
        fresh = np.empty(n, np.int64)
        fresh[order] = np.concatenate([[1], 1 + np.cumsum(sorted_key[1:] != sorted_key[:-1])])
        rank, k = fresh, 2 * k
        if rank.max() == n:
            break
    return order


def _skew(s: np.ndarray) -> np.ndarray:
    """Linear recursion on two thirds of the suffixes; all sorts are of integers."""
    n = len(s)
    if n < 3:
        return np.array(sorted(range(n), key=lambda i: s[i:].tolist()), np.int64)
    t = np.concatenate([s, np.zeros(3, np.int64)])
    sample = np.concatenate([np.arange(1, n + (n % 3 == 1), 3), np.arange(2, n, 3)])
    order = np.arange(len(sample))
    for d in (2, 1, 0):
        order = order[np.argsort(t[sample[order] + d], kind="stable")]
    triple = t[sample[order][:, None] + np.arange(3)]
    name = np.empty(len(sample), np.int64)
    name[order] = 1 + np.concatenate([[0], np.cumsum((triple[1:] != triple[:-1]).any(axis=1))])
    if name.max() < len(sample):
        inner = _skew(name)
        name[inner] = np.arange(1, len(inner) + 1)
    rank = np.zeros(n + 3, np.int64)
    rank[sample] = name
    sample_order = sample[np.argsort(name)]
    sample_order = sample_order[sample_order < n]
    first = np.arange(0, n, 3)
    first_order = first[np.lexsort((rank[first + 1], t[first]))]
    # place of each first-third suffix among the sampled ones, by keys that both kinds can be compared on
    i, out = 0, []
    a, b = first_order.tolist(), sample_order.tolist()
    tl, rl = t.tolist(), rank.tolist()
    for j in b:
        while i < len(a):
            x = a[i]
            smaller = (tl[x], rl[x + 1]) < (tl[j], rl[j + 1]) if j % 3 == 1 else (tl[x], tl[x + 1], rl[x + 2]) < (tl[j], tl[j + 1], rl[j + 2])
            if not smaller:
                break
            out.append(x)
            i += 1
        out.append(j)
    return np.array(out + a[i:], np.int64)


def _comparison(data: np.ndarray, first: int = 32, most: int = 1 << 16) -> np.ndarray:
    """By the first bytes of each suffix, ties by comparing on in windows that grow: whole suffixes, whose bytes are the square
    of the block's, are never held."""
    raw = data.tobytes()

    def compare(i: int, j: int) -> int:
        i, j, size = i + first, j + first, first
        while True:
            a, b = raw[i : i + size], raw[j : j + size]
            if a != b:
                return -1 if a < b else 1
            i, j, size = i + size, j + size, min(2 * size, most)

    out = []
    for _, tied in groupby(sorted(range(len(raw)), key=lambda i: raw[i : i + first]), key=lambda i: raw[i : i + first]):
        some = list(tied)
        out += sorted(some, key=cmp_to_key(compare)) if len(some) > 1 else some
    return np.array(out, np.int64)


def bwt_encode(data: np.ndarray, direction: str = "suffix", engine: str = "doubling") -> tuple[np.ndarray, int]:
    """(bytes before each suffix in order, without the implied end; its row). prefix: the same on the reversed bytes."""
    data = np.asarray(data)
    if direction == "prefix":
        data = data[::-1]
    order = suffix_order(data, engine)
    starts = np.concatenate([[len(data)], order])
    at = int(np.flatnonzero(starts == 0)[0]) if len(data) else 0
    before = starts[starts > 0] - 1 if len(data) else np.zeros(0, np.int64)
    return data[before], at


def bwt_decode(last: np.ndarray, at: int, direction: str = "suffix") -> np.ndarray:
    n = len(last)
    if not n:
        return last
    full = np.concatenate([last[:at].astype(np.int64) + 1, [0], last[at:].astype(np.int64) + 1])
    follow = np.argsort(full, kind="stable").tolist()
    out, row, symbols = bytearray(n), at, full.tolist()
    for k in range(n):
        row = follow[row]
        out[k] = symbols[row] - 1
    data = np.frombuffer(bytes(out), np.uint8)
    return data[::-1].copy() if direction == "prefix" else data

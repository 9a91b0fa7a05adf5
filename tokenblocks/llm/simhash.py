"""Near duplicates by SimHash, compared with vertical bit planes.

Fingerprints: A-Z lower-cased, words are runs of anything but space and 0x09-0x0D, shingles of `words` words joined
by one space (repeats count; a shorter text is one shingle; no word at all gives 0), hashed by XXH64 with seed 42. Bit b is set if over half of
the hashes have it.

Search: only distinct fingerprints are compared. They are cut into m parts; two that differ in at most r bits agree
on some m - r of them, so rows are dealt by each such choice of parts. m follows from the number of distinct
fingerprints so that a bucket stays small; every m finds every pair. A bucket beyond `tile` rows is dealt as tiles of
two slices each to many tasks. Within a bucket, 64 fingerprints are one block: plane b holds bit b of all 64. A query
is held against a whole block with XOR and carry-save counters per lane; every 16 bits, (query, block) pairs whose lanes
have all passed the radius are abandoned. Links are folded into a forest on the spot: a bucket returns at most
one edge a row, never its pairs. Components of the forests are found by star contraction.

`deduplicate` works on similarity (Jaccard of the sets of shingles) instead of a radius of a few bits: two texts of equal
shingles to 80 % differ in about ten of 64 bits, which is too far for agreeing parts and too few bits to tell. It links
exactly the candidates whose sets of hashes have the similarity. Candidates share one of their least shingle hashes: as
many as a similar text can lack and one more, which misses nothing, but at most LEAST_HASHES, which miss a pair with a
chance of at most (1 - similarity) ^ LEAST_HASHES. Fingerprints of 512 bits thin them out, at six standard deviations
beyond the mean distance of the most distant similar sets of any size. What is left falls into loose components; only
their rows' sets are fetched, and compared within each component, one of many rows in tiles.

Defined cases: null text is empty; all texts without words share fingerprint 0 and link like any others; a null id
counts as no id (a component of such rows only has a null id); repeated rows are rows; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import connected_components, pin, text_of, tidied, with_row_id, without_rows

_BITS = ((np.arange(256)[:, None] >> np.arange(8)) & 1).astype(np.int64)
_ONES = np.uint64(0xFFFFFFFFFFFFFFFF)


def fingerprint(text: bytes, words: int = 4) -> int:
    """The unsigned fingerprint of one text."""
    import xxhash

    found = text.lower().split()  # bytes: 0x20 and 0x09-0x0D separate
    if not found:
        return 0
    one = b" ".join(found)
    h = xxhash.xxh64_intdigest
    n = len(found) - words + 1
    if n <= 1:
        hashes = np.array([h(one, 42)], np.uint64)
    else:
        ends = np.cumsum(np.fromiter(map(len, found), np.int64, len(found)) + 1) - 1
        starts = [0, *(ends[: n - 1] + 1).tolist()]
        hashes = np.fromiter((h(one[a:b], 42) for a, b in zip(starts, ends[words - 1 :].tolist())), np.uint64, n)
    parts = hashes.view(np.uint8).reshape(-1, 8)
    counts = np.concatenate([np.bincount(parts[:, k], minlength=256) @ _BITS for k in range(8)])
    return int(np.packbits(2 * counts > len(hashes), bitorder="little").view("<u8")[0])


def _fingerprints(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = np.fromiter((fingerprint(t, words) for t in batch.column(1).cast(pa.binary()).to_pylist()), np.uint64, batch.num_rows)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(made.view(np.int64))], names=["id", "fp"])

    return run


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 4) -> DataFrame:
    """(id, fp): fp is the 64-bit fingerprint as a signed long."""
    slim = docs.select(F.col(f"`{id_col}`").alias("id"), text_of(text_col).alias("text"))
    kind = slim.schema["id"].dataType.simpleString()
    return slim.mapInArrow(tidied(_fingerprints(words)), f"id {kind}, fp long")


def planes_of(fps: np.ndarray) -> np.ndarray:
    """Of fingerprints (words, rows): (64 words, blocks), where bit l of [b, k] is bit b of row 64 k + l."""
    words, n = fps.shape
    padded = np.zeros((words, -(-n // 64) * 64), np.uint64)
    padded[:, :n] = fps
    bits = np.unpackbits(np.ascontiguousarray(padded.T).view(np.uint8).reshape(-1, 8 * words), axis=1, bitorder="little")
    return np.ascontiguousarray(np.packbits(bits.reshape(-1, 64, 64 * words).transpose(2, 0, 1), axis=2, bitorder="little")).view("<u8")[:, :, 0]


def _over(counters: list[np.ndarray], past: np.ndarray, radius: int) -> np.ndarray:
    """Lanes whose count exceeds the radius; past: those that ran out of the counters."""
    over, equal = past.copy(), np.full_like(past, _ONES)
    for k in range(len(counters) - 1, -1, -1):
        if radius >> k & 1:
            equal &= counters[k]
        else:
            over |= equal & counters[k]
            equal &= ~counters[k]
    return over


def _add(a: np.ndarray, b: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sum and carry of three planes."""
    u = a ^ b
    return u ^ c, (a & b) | (u & c)


def sliced_links(fps: np.ndarray, ends: np.ndarray, radius: int, slab: int = 1 << 15) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs i < j < ends[i] of rows within the radius, in slabs. fps: (words, rows); ends: the end of each row's bucket."""
    n = fps.shape[1]
    planes, rows = planes_of(fps), np.arange(n)
    low, high = rows // 64, (ends - 1) // 64
    until = np.cumsum(high - low + 1)
    width = max(3, radius.bit_length())
    start = 0
    while start < n:
        stop = max(start + 1, int(np.searchsorted(until, (until[start - 1] if start else 0) + slab, "right")))
        times = (high - low + 1)[start:stop]
        q = np.repeat(rows[start:stop], times)
        k = low[q] + np.arange(len(q)) - np.repeat(np.cumsum(times) - times, times)
        a, b = np.clip(q + 1 - 64 * k, 0, 64).astype(np.uint64), np.clip(ends[q] - 64 * k, 0, 64).astype(np.uint64)
        left = lambda m: np.where(m < 64, _ONES << (m & np.uint64(63)), np.uint64(0))  # noqa: E731  lanes from m on
        lanes = left(a) & ~left(b)
        some = lanes != 0
        q, k, lanes = q[some], k[some], lanes[some]
        c, past = [np.zeros(len(q), np.uint64) for _ in range(width)], np.zeros(len(q), np.uint64)
        for bit in range(0, len(planes), 8):
            if not len(q):
                break
            mine = fps[bit >> 6][q]
            x = [planes[bit + d][k] ^ (np.uint64(0) - ((mine >> np.uint64((bit + d) & 63)) & np.uint64(1))) for d in range(8)]
            twos, fours = [], []
            for d in (0, 2, 4, 6):  # eight planes into counters of one, two and four, and a carry of eight
                c[0], t = _add(c[0], x[d], x[d + 1])
                twos.append(t)
            for d in (0, 2):
                c[1], t = _add(c[1], twos[d], twos[d + 1])
                fours.append(t)
            c[2], carry = _add(c[2], fours[0], fours[1])
            for i in range(3, width):
                c[i], carry = c[i] ^ carry, c[i] & carry
            past |= carry
            if bit % 16 == 8:
                lanes &= ~_over(c, past, radius)
                alive = lanes != 0
                if 2 * np.count_nonzero(alive) < len(alive):
                    q, k, lanes, past, c = q[alive], k[alive], lanes[alive], past[alive], [z[alive] for z in c]
        if len(q) and len(at := np.flatnonzero(lanes)):
            p, lane = np.nonzero(np.unpackbits(lanes[at].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little"))
            yield q[at[p]], 64 * k[at[p]] + lane
        start = stop


def hook(label: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Labels after the links (i, j): the least row of each component, as far as labels were roots before."""
    while True:
        a, b = label[i], label[j]
        if not (a != b).any():
            return label
        np.minimum.at(label, np.maximum(a, b), np.minimum(a, b))
        while ((up := label[label]) != label).any():
            label = up


def _forests(radius: int, keys: int, words: int):
    """Rows (keys, node, fingerprint words), sorted by keys -> edges (a, b) of a forest of each bucket's links."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []

        def solve(rows: np.ndarray) -> pa.RecordBatch:
            group, node, fps = rows[:keys], rows[keys], rows[keys + 1 :].view(np.uint64)
            edge = np.flatnonzero((group[:, 1:] != group[:, :-1]).any(axis=0)) + 1
            bounds = np.concatenate([[0], edge, [len(node)]])
            ends, label = np.repeat(bounds[1:], np.diff(bounds)), np.arange(len(node))
            for i, j in sliced_links(fps, ends, radius):
                label = hook(label, i, j)
            moved = np.flatnonzero(label != np.arange(len(node)))
            return pa.RecordBatch.from_arrays([pa.array(node[moved]), pa.array(node[label[moved]])], names=["a", "b"])

        for batch in batches:
            if not batch.num_rows:
                continue
            rows = np.stack([np.asarray(batch.column(k)).astype(np.int64) for k in range(keys + 1 + words)])
            rows = np.concatenate([*held, rows], axis=1)
            change = np.flatnonzero((rows[:keys, 1:] != rows[:keys, :-1]).any(axis=0))
            done = int(change[-1]) + 1 if len(change) else 0
            if done:
                yield solve(np.ascontiguousarray(rows[:, :done]))
            held = [rows[:, done:]]
        if held:
            yield solve(np.ascontiguousarray(held[0]))

    return run


def dealt_forests(rows: DataFrame, keys: list[str], node: str, words: list[str], radius: int, tile: int) -> DataFrame:
    """rows (keys, node, words) -> edges (a, b): rows meet where their keys are equal, in tiles where many do."""
    large = rows.groupBy(*keys).count().where(F.col("count") > tile).select(*keys, F.ceil(F.col("count") / (tile / 2)).cast("int").alias("slices"))
    tiled = rows.join(large, keys, "left").withColumn("slice", F.when(F.col("slices") > 1, F.pmod(F.xxhash64(node), F.col("slices")).cast("int")))
    other = F.when(F.col("slice").isNull(), F.array(F.lit(0))).otherwise(F.filter(F.sequence(F.lit(0), F.col("slices") - 1), lambda j: j != F.col("slice")))
    tiled = tiled.withColumn("other", F.explode(other)).withColumns({"t1": F.least("slice", "other"), "t2": F.greatest("slice", "other")})
    every = [*keys, "t1", "t2"]
    picked = tiled.select(*every, F.col(node).alias("node"), *[F.col(w).alias(f"w{k}") for k, w in enumerate(words)])
    return picked.repartition(*every).sortWithinPartitions(*every).mapInArrow(tidied(_forests(radius, len(every), len(words))), "a long, b long")


def part_masks(count: int, radius: int) -> list[int]:
    """Masks such that fingerprints within the radius agree under one of them; more, and more selective, for more rows."""
    parts = radius + 1
    while parts < 2 * radius and count > 1 << (64 * (parts - radius) // parts + 8):
        parts += 1
    cuts = [round(64 * k / parts) for k in range(parts + 1)]
    each = [((1 << b) - 1) ^ ((1 << a) - 1) for a, b in zip(cuts, cuts[1:])]
    return [sum(chosen) for chosen in combinations(each, parts - radius)]


def links(fps: DataFrame, radius: int = 4, tile: int = 8192) -> DataFrame:
    """Distinct fingerprints (fp) -> edges (a, b) whose components are those of all pairs within the radius."""
    masks = [m - (1 << 64) if m >> 63 else m for m in part_masks(fps.count(), radius)]
    dealt = fps.select("fp", F.explode(F.array(*[F.struct(F.lit(k).alias("part"), F.col("fp").bitwiseAND(F.lit(m)).alias("key")) for k, m in enumerate(masks)])).alias("at")).select("at.*", "fp")
    return dealt_forests(dealt, ["part", "key"], "fp", ["fp"], radius, tile)


def components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 4, radius: int = 4) -> DataFrame:
    """One row per input row: id, fp (signed long), fingerprint (16 hex digits), component_id (the smallest id reachable)."""
    made = pin(fingerprints(docs, id_col, text_col, words))
    distinct = pin(made.groupBy("fp").agg(F.min("id").alias("least")))
    roots = connected_components(links(distinct, radius))
    rooted = distinct.join(roots, F.col("fp") == F.col("node"), "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    heads = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    named = rooted.join(heads, "root").select("fp", "component_id")
    return made.join(named, "fp").select("id", "fp", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


WIDE, LEAST_HASHES, FEW, TILE_HASHES = 8, 12, 64, 1_000_000


def radius_of(similarity: float, bits: int = 64 * WIDE) -> int:
    """The distance that a similarity (Jaccard) of shingles gives on average, plus one standard deviation."""
    share = math.acos(2 * similarity / (1 + similarity)) / math.pi
    return math.floor(bits * share + math.sqrt(bits * share * (1 - share)))


def chance_apart(common: int, own: int, other: int) -> float:
    """The chance that a bit differs between sets of so many hashes in common, and so many of each alone."""
    sums = lambda n: (np.arange(-n, n + 1, 2), np.array([math.comb(n, k) for k in range(n + 1)]) / 2.0**n)
    at, weight = sums(common)

    def one(n: int, tie: int) -> np.ndarray:
        x, p = sums(n)
        return ((at[:, None] + x > 0) | ((at[:, None] + x == 0) & (tie == 1))) @ p

    return float(sum(weight @ (one(own, t) + one(other, t) - 2 * one(own, t) * one(other, t)) for t in (0, 1)) / 2)


@lru_cache
def filter_radius(similarity: float, bits: int = 64 * WIDE, deviations: float = 6.0) -> int:
    """A distance that similar sets of any size stay within: small sets by count, larger ones tend to the arc's share."""
    worst = math.acos(2 * similarity / (1 + similarity)) / math.pi
    for common in range(1, 41):
        most = math.floor(common / similarity + 1e-9) - common
        worst = max([worst, *(chance_apart(common, own, n - own) for n in range(min(most, 40) + 1) for own in range(n // 2 + 1))])
    return min(bits, math.floor(bits * worst + deviations * math.sqrt(bits * worst * (1 - worst))))


def keys_of(size: int, similarity: float) -> int:
    """How many of the least hashes of a set are its keys."""
    return min(LEAST_HASHES, size - math.ceil(similarity * size - 1e-9) + 1)


def _shingle_set(text: bytes, words: int) -> np.ndarray:
    """Distinct hashes of the shingles, sorted; a text without words has that of nothing."""
    import xxhash

    found = text.lower().split()
    one, n = b" ".join(found), len(found) - words + 1
    if n <= 1:
        return np.array([xxhash.xxh64_intdigest(one, 42)], np.uint64)
    h = xxhash.xxh64_intdigest
    ends = np.cumsum(np.fromiter(map(len, found), np.int64, len(found)) + 1) - 1
    starts = [0, *(ends[: n - 1] + 1).tolist()]
    return np.unique(np.fromiter((h(one[a:b], 42) for a, b in zip(starts, ends[words - 1 :].tolist())), np.uint64, n))


def wide_fingerprints(sets: list[np.ndarray]) -> np.ndarray:
    """(WIDE, documents): SimHash of 64 WIDE bits over sets of hashes; each word mixes the hashes anew. Ties go by place."""
    size = np.array([len(s) for s in sets])
    flat, doc = np.concatenate(sets), np.repeat(np.arange(len(sets)) * 256, size)
    out = np.empty((WIDE, len(sets)), np.uint64)
    for w in range(WIDE):
        z = flat + np.uint64((w + 1) * 0x9E3779B97F4A7C15 & (1 << 64) - 1)  # a mixer of public constants
        z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        parts = (z ^ (z >> np.uint64(31))).view(np.uint8).reshape(-1, 8)
        counts = np.concatenate([np.bincount(doc + parts[:, b], minlength=256 * len(sets)).reshape(-1, 256).astype(np.float32) @ _BITS.astype(np.float32) for b in range(8)], axis=1)
        bits = 2 * counts + (np.arange(64) % 2) * 0.5 > size[:, None] + 0.25
        out[w] = np.packbits(bits, axis=1, bitorder="little").view("<u8")[:, 0]
    return out


def _wide(words: int, similarity: float):
    names = ["row", "least", *[f"f{k}" for k in range(WIDE)]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows, sets, held = [], [], 0

            def out() -> pa.RecordBatch:
                fps = wide_fingerprints(sets).view(np.int64)
                least = pa.array([s[: keys_of(len(s), similarity)].view(np.int64).tolist() for s in sets], pa.list_(pa.int64()))
                return pa.RecordBatch.from_arrays([pa.array(rows, pa.int64()), least, *map(pa.array, fps)], names=names)  # noqa: B023

            for row, text in zip(batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()).to_pylist()):
                rows.append(row)
                sets.append(_shingle_set(text, words))
                held += len(sets[-1])
                if held > 100_000:
                    yield out()
                    rows, sets, held = [], [], 0
            if rows:
                yield out()

    return run


def _sets(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out, held = [], 0
            roots, rows = batch.column(0), batch.column(1)
            for k, text in enumerate(batch.column(2).cast(pa.binary()).to_pylist(), 1):
                out.append(_shingle_set(text, words).tobytes())
                held += len(out[-1])
                if held > 4_000_000 or k == batch.num_rows:
                    a = k - len(out)
                    yield pa.RecordBatch.from_arrays([roots.slice(a, len(out)), rows.slice(a, len(out)), pa.array([len(x) // 8 for x in out], pa.int64()), pa.array(out, pa.binary())], names=["root", "row", "size", "hashes"])
                    out, held = [], 0

    return run


def similar_forest(sets: list[np.ndarray], similarity: float) -> np.ndarray:
    """For each set the least one that is joined to it by links of the similarity, each checked on the sets themselves."""
    n, label = len(sets), np.arange(len(sets))
    size = np.fromiter(map(len, sets), np.int64, n)
    names, flat = np.unique(np.concatenate(sets), return_inverse=True)
    cut = np.concatenate([[0], np.cumsum(size)])
    mine = np.zeros(len(names), bool)

    def candidates() -> Iterator[tuple[int, np.ndarray]]:
        if n <= FEW:
            yield from ((i, np.arange(i + 1, n)) for i in range(n - 1))
            return
        for q, others in sliced_links(wide_fingerprints(sets), np.full(n, n), filter_radius(similarity)):
            for at in np.split(np.arange(len(q)), np.flatnonzero(q[1:] != q[:-1]) + 1) if len(q) else ():
                yield int(q[at[0]]), others[at]

    for i, j in candidates():
        fits = np.minimum(size[j], size[i]) >= similarity * np.maximum(size[j], size[i]) - 1e-9
        j = j[fits & (label[j] != label[i])]
        if not len(j):
            continue
        mine[flat[cut[i] : cut[i + 1]]] = True
        for part in np.array_split(j, -(-int(size[j].sum()) // TILE_HASHES)):
            held = mine[np.concatenate([flat[cut[k] : cut[k + 1]] for k in part.tolist()])]
            both = np.add.reduceat(held.astype(np.int64), np.concatenate([[0], np.cumsum(size[part])[:-1]]))
            part = part[both >= similarity * (size[part] + size[i] - both) - 1e-9]
            label = hook(label, np.full(len(part), i), part)
        mine[flat[cut[i] : cut[i + 1]]] = False
    return label


def _confirmed(similarity: float):
    """Rows (root, t1, t2, node, hashes), sorted by the first three -> edges (a, b) of a forest of each group's links."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, nodes, sets = None, [], []

        def solve() -> tuple[list[int], list[int]]:
            label = similar_forest(sets, similarity).tolist()
            return [nodes[i] for i, r in enumerate(label) if r != i], [nodes[r] for i, r in enumerate(label) if r != i]

        for batch in batches:
            a, b = [], []
            for *key, node, hashes in zip(*(batch.column(k).to_pylist() for k in range(5))):
                if key != now:
                    if len(nodes) > 1:
                        x, y = solve()
                        a, b = a + x, b + y
                    now, nodes, sets = key, [], []
                nodes.append(node)
                sets.append(np.frombuffer(hashes, np.uint64))
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])
        if len(nodes) > 1:
            x, y = solve()
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()), pa.array(y, pa.int64())], names=["a", "b"])

    return run


def similar(docs: DataFrame, row: str, text_col: str = "text", words: int = 5, similarity: float = 0.8, tile: int = 4096, most: int = 200_000) -> DataFrame:
    """(node, root) of the rows that are linked to others: root is the least row of a component. most: rows to broadcast."""
    slim = docs.select(F.col(f"`{row}`").alias("row"), text_of(text_col).alias("text"))
    fps = [f"f{k}" for k in range(WIDE)]
    made = pin(slim.mapInArrow(tidied(_wide(words, similarity)), "row long, least array<long>, " + ", ".join(f"{f} long" for f in fps)))
    keyed = made.select(F.explode("least").alias("key"), "row")
    shared = keyed.groupBy("key").count().where("count > 1").select("key")
    rows = pin(keyed.join(shared, "key", "left_semi").join(made.select("row", *fps), "row"))
    loose = pin(connected_components(dealt_forests(rows, ["key"], "row", fps, filter_radius(similarity), tile)).select(F.col("node").alias("row"), "root"))
    sets = pin(slim.join(F.broadcast(loose) if loose.count() <= most else loose, "row").select("root", "row", "text").mapInArrow(tidied(_sets(words)), "root long, row long, size long, hashes binary"))
    slices = F.ceil(F.greatest(F.col("n") / (tile / 2), F.col("held") / TILE_HASHES)).cast("int")
    large = sets.groupBy("root").agg(F.count("*").alias("n"), F.sum("size").alias("held")).where((F.col("n") > tile) | (F.col("held") > 2 * TILE_HASHES)).select("root", slices.alias("slices"))
    tiled = sets.join(large, "root", "left").withColumn("slice", F.when(F.col("slices") > 1, F.pmod(F.xxhash64("row"), F.col("slices")).cast("int")))
    other = F.when(F.col("slice").isNull(), F.array(F.lit(0))).otherwise(F.filter(F.sequence(F.lit(0), F.col("slices") - 1), lambda j: j != F.col("slice")))
    tiled = tiled.withColumn("other", F.explode(other)).select("root", F.least("slice", "other").alias("t1"), F.greatest("slice", "other").alias("t2"), "row", "hashes")
    keys = ["root", "t1", "t2"]
    return pin(connected_components(tiled.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(tidied(_confirmed(similarity)), "a long, b long")))


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5, similarity: float = 0.8) -> DataFrame:
    """The rows of docs, with all their columns, that stay: of each component the row with the smallest id (nulls last)."""
    numbered, row = with_row_id(docs)
    linked = similar(numbered, row, text_col, words, similarity)
    ids = numbered.select(F.col(row).alias("node"), F.col(f"`{id_col}`").alias("id"))
    ranked = pin(linked.join(ids, "node").select("root", "node", F.struct(F.col("id").isNull().alias("no_id"), "id", "node").alias("rank")))
    stays = ranked.groupBy("root").agg(F.min("rank").alias("stays"))
    gone = ranked.join(stays, "root").where("rank <> stays").select(F.col("node").alias(row))
    return without_rows(numbered, row, gone).select(*[F.col(f"`{c}`") for c in docs.columns])

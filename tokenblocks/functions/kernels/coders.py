"""The coders behind a transform: move-to-front, zero runs with two symbols, and grouped Huffman."""

from __future__ import annotations

import heapq
from collections.abc import Callable

import numpy as np

GROUP, TABLES, ROUNDS, MAX_BITS = 50, 6, 4, 17  # fixed values, as publicly known of the bzip2 format
PART = GROUP << 13  # bytes or symbols that are worked on at once, so that working memory doesn't grow with a block


def mtf_encode(data: np.ndarray, predict: bool = False, confirm: int = 2) -> np.ndarray:
    """Ranks of bytes in a recency list that starts as 0..255.

    predict: after each byte, the successor that followed it `confirm` times in a row is moved to the front ahead of
    its turn. Without it, only the heads of runs are walked, since a repeated byte has rank 0."""
    if predict:
        return _mtf_predict(data, confirm)
    ranks = np.zeros(len(data), np.uint8)
    used = np.flatnonzero(_counts(data, 256)).astype(np.uint8)
    walk = _small_walk(used) if len(used) <= 32 and len(data) > 2000 else _list_walk()
    for k in range(0, len(data), PART):
        part = data[k : k + PART]
        heads = np.flatnonzero(np.concatenate([[not k or part[0] != data[k - 1]], part[1:] != part[:-1]]))
        if len(heads):
            ranks[k + heads] = walk(part[heads])
    return ranks


def _list_walk() -> Callable[[np.ndarray], np.ndarray]:
    """Gives the ranks of the next bytes, from a recency list that it keeps."""
    recent = bytearray(range(256))

    def walk(x: np.ndarray) -> np.ndarray:
        out, index = bytearray(len(x)), recent.index
        for k, b in enumerate(x.tobytes()):
            r = index(b)
            if r:
                del recent[r]
                recent.insert(0, b)
                out[k] = r
        return np.frombuffer(out, np.uint8)

    return walk


def _small_walk(used: np.ndarray) -> Callable[[np.ndarray], np.ndarray]:
    """The same by closed form, for few distinct bytes: how many bytes were seen later than the last time of this one.

    Times: below 256 for a byte that was never seen, by value, as larger ones seem older; below 512 for one that was last seen
    in bytes that were given before, in the order of their last times; from there on the place."""
    seen = 255 - used.astype(np.int32)
    absent = np.cumsum(~np.isin(np.arange(256), used)).astype(np.int32)

    def walk(x: np.ndarray) -> np.ndarray:
        place, last = np.arange(512, 512 + len(x), dtype=np.int32), []
        own, ranks = np.empty(len(x), np.int32), np.zeros(len(x), np.int32)
        for k, u in enumerate(used):
            mine = x == u
            before = np.empty(len(x) + 1, np.int32)
            before[0] = seen[k]
            np.maximum(np.maximum.accumulate(np.where(mine, place, 0)), seen[k], out=before[1:])
            own[mine] = before[:-1][mine]
            last.append(before)
        for before in last:
            ranks += before[:-1] > own
        # bytes that never occur and have a smaller value stand in front of one that is new
        new = own < 256
        ranks[new] += absent[x[new]]
        now = np.array([before[-1] for before in last], np.int32)
        ever = np.flatnonzero(now >= 256)
        now[ever[np.argsort(now[ever])]] = 256 + np.arange(len(ever), dtype=np.int32)
        seen[:] = now
        return ranks.astype(np.uint8)

    return walk


def mtf_decode(ranks: np.ndarray, predict: bool = False, confirm: int = 2) -> np.ndarray:
    if predict:
        return _unmtf_predict(ranks, confirm)
    recent = bytearray(range(256))
    heads = np.flatnonzero(ranks)
    out = bytearray(len(heads) + 1)
    for k, r in enumerate(ranks[heads].tobytes(), 1):
        b = recent.pop(r)
        recent.insert(0, b)
        out[k] = b
    bounds = np.concatenate([[0], heads, [len(ranks)]])
    return np.repeat(np.frombuffer(out, np.uint8), np.diff(bounds))


class _Successors:
    """The last successor of each byte and how often it was confirmed."""

    def __init__(self, confirm: int):
        self.next, self.hits, self.confirm = [-1] * 256, [0] * 256, confirm

    def learn(self, a: int, b: int) -> None:
        if self.next[a] == b:
            self.hits[a] += 1
        else:
            self.next[a], self.hits[a] = b, 1

    def expected(self, a: int) -> int:
        return self.next[a] if self.hits[a] >= self.confirm else -1


def _mtf_predict(data: np.ndarray, confirm: int) -> np.ndarray:
    recent, out, known, last = bytearray(range(256)), bytearray(len(data)), _Successors(confirm), -1
    for k, b in enumerate(data.tobytes()):
        if last >= 0 and (e := known.expected(last)) >= 0:
            recent.remove(e)
            recent.insert(0, e)
        out[k] = r = recent.index(b)
        if r:
            del recent[r]
            recent.insert(0, b)
        if last >= 0:
            known.learn(last, b)
        last = b
    return np.frombuffer(bytes(out), np.uint8)


def _unmtf_predict(ranks: np.ndarray, confirm: int) -> np.ndarray:
    recent, out, known, last = bytearray(range(256)), bytearray(len(ranks)), _Successors(confirm), -1
    for k, r in enumerate(ranks.tobytes()):
        if last >= 0 and (e := known.expected(last)) >= 0:
            recent.remove(e)
            recent.insert(0, e)
        b = recent.pop(r)
        recent.insert(0, b)
        out[k] = b
        if last >= 0:
            known.learn(last, b)
        last = b
    return np.frombuffer(bytes(out), np.uint8)


def run_code(n: int) -> str:
    """The n-th string over two symbols, shortest first: the binary digits of n + 1 after the leading one."""
    return bin(n + 1)[3:]


def zrle_encode(ranks: np.ndarray) -> np.ndarray:
    """Symbols: 0 and 1 spell lengths of zero runs, rank r becomes r + 1. Made in parts that end where no run goes on."""
    parts, at = [], 0
    while at < len(ranks):
        end = min(at + PART, len(ranks))
        if end < len(ranks) and ranks[end - 1] == 0:
            more = np.flatnonzero(ranks[end : end + PART])
            while not len(more) and end < len(ranks):
                end = min(end + PART, len(ranks))
                more = np.flatnonzero(ranks[end : end + PART])
            end += int(more[0]) if len(more) else 0
        parts.append(_zrle_part(ranks[at:end]))
        at = end
    return np.concatenate(parts) if parts else np.zeros(0, np.uint16)


def _zrle_part(ranks: np.ndarray) -> np.ndarray:
    zero = ranks == 0
    begin = np.flatnonzero(np.concatenate([[True], (zero[1:] != zero[:-1]) | ~zero[1:]]))
    length = np.diff(np.append(begin, len(ranks)))
    is_run = zero[begin]
    digits = np.where(is_run, np.floor(np.log2(length + 1)).astype(np.int64), 1)
    of = np.repeat(np.arange(len(begin)), digits)
    place = np.arange(len(of)) - np.repeat(np.cumsum(digits) - digits, digits)
    bits = (length[of] + 1) >> (digits[of] - 1 - place) & 1
    return np.where(is_run[of], bits, ranks[begin][of].astype(np.int64) + 1).astype(np.uint16)


def zrle_decode(symbols: np.ndarray) -> np.ndarray:
    if not len(symbols):
        return np.zeros(0, np.uint8)
    run = symbols < 2
    begin = np.flatnonzero(np.concatenate([[True], (run[1:] != run[:-1]) | ~run[1:]]))
    digits = np.diff(np.append(begin, len(symbols)))
    of = np.repeat(np.arange(len(begin)), digits)
    place = np.arange(len(symbols)) - begin[of]
    value = np.add.reduceat(np.where(run, symbols.astype(np.int64) << (digits[of] - 1 - place), 0), begin)
    is_run = run[begin]
    times = np.where(is_run, (np.int64(1) << np.minimum(digits, 62)) + value - 1, 1)
    return np.repeat(np.where(is_run, 0, symbols[begin].astype(np.int64) - 1).astype(np.uint8), times)


def code_lengths(counts: np.ndarray, most: int = MAX_BITS) -> np.ndarray:
    """Huffman code lengths, at most `most` bits; symbols without count get none."""
    out = np.zeros(len(counts), np.int64)
    used = np.flatnonzero(counts)
    if len(used) < 2:
        out[used] = 1
        return out
    counts = counts.astype(np.int64)
    while True:
        heap = [(int(counts[s]), k, (int(s),)) for k, s in enumerate(used)]
        heapq.heapify(heap)
        parent: dict[int, int] = {}
        ids = {k: k for k in range(len(used))}
        nxt = len(used)
        nodes = [(c, k) for c, k, _ in heap]
        heapq.heapify(nodes)
        while len(nodes) > 1:
            a, b = heapq.heappop(nodes), heapq.heappop(nodes)
            parent[a[1]] = parent[b[1]] = nxt
            heapq.heappush(nodes, (a[0] + b[0], nxt))
            nxt += 1
        depth = {nxt - 1: 0}
        for k in range(nxt - 2, -1, -1):
            depth[k] = depth[parent[k]] + 1
        longest = max(depth[k] for k in ids)
        if longest <= most:
            for k, s in enumerate(used):
                out[s] = depth[k]
            return out
        counts = np.where(counts > 0, counts // 2 + 1, 0)


def canonical(lengths: np.ndarray) -> np.ndarray:
    """Codes in the order of (length, symbol)."""
    codes, code, last = np.zeros(len(lengths), np.int64), 0, 0
    for s in sorted(np.flatnonzero(lengths).tolist(), key=lambda s: (lengths[s], s)):
        code <<= int(lengths[s]) - last
        last = int(lengths[s])
        codes[s] = code
        code += 1
    return codes


class BitWriter:
    """Values of given sizes, the highest bit first; they are packed in 64-bit words once there are enough of them."""

    def __init__(self) -> None:
        self.values: list[np.ndarray] = []
        self.sizes: list[np.ndarray] = []
        self.held, self.packed, self.last, self.at = 0, [], np.uint64(0), 0

    def put(self, values: np.ndarray, sizes: np.ndarray) -> None:
        self.values.append(np.atleast_1d(np.asarray(values, np.uint32)))
        self.sizes.append(np.atleast_1d(np.asarray(sizes, np.uint8)))
        self.held += len(self.sizes[-1])
        if self.held >= PART:
            self._pack()

    def bits(self) -> int:
        return self.at + sum(int(s.sum(dtype=np.int64)) for s in self.sizes)

    def done(self) -> bytes:
        self._pack()
        return b"".join([*self.packed, np.array([self.last]).astype(">u8").tobytes()])[: (self.at + 7) >> 3]

    def _pack(self) -> None:
        if not self.held:
            return
        values, sizes = np.concatenate(self.values).astype(np.uint64), np.concatenate(self.sizes).astype(np.int64)
        self.values, self.sizes, self.held = [], [], 0
        ends = (self.at & 63) + np.cumsum(sizes)
        begin, total = ends - sizes, int(ends[-1])
        word, room = begin >> 6, 64 - (begin & 63)
        words = np.zeros((total >> 6) + 2, np.uint64)
        words[0] = self.last
        over = np.maximum(sizes - room, 0)  # bits that go to the next word
        high = np.where(over > 0, values >> over.astype(np.uint64), values << np.maximum(room - sizes, 0).astype(np.uint64))
        first = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
        words[word[first]] |= np.bitwise_or.reduceat(high, first)
        spill = np.flatnonzero(over)
        words[word[spill] + 1] |= values[spill] << (64 - over[spill]).astype(np.uint64)
        self.packed.append(words[: total >> 6].astype(">u8").tobytes())
        self.at, self.last = self.at - (self.at & 63) + total, words[total >> 6]


class BitReader:
    def __init__(self, data: bytes):
        self.bits, self.at = np.unpackbits(np.frombuffer(data, np.uint8)), 0

    def get(self, n: int) -> int:
        v = 0
        for b in self.bits[self.at : self.at + n].tolist():
            v = v << 1 | b
        self.at += n
        return v

    def unary(self) -> int:
        n = 0
        while self.bits[self.at]:
            n, self.at = n + 1, self.at + 1
        self.at += 1
        return n


def _put_varint(w: BitWriter, n: int) -> None:
    while True:
        w.put(n & 0x7F | (0x80 if n > 0x7F else 0), 8)
        n >>= 7
        if not n:
            return


def _get_varint(r: BitReader) -> int:
    out = shift = 0
    while True:
        b = r.get(8)
        out |= (b & 0x7F) << shift
        shift += 7
        if b < 0x80:
            return out


def _assign(symbols: np.ndarray, total: np.ndarray, tables: int) -> tuple[list[np.ndarray], np.ndarray]:
    """Tables and the table of each group. Costs are one product of (groups x used symbols) and (used symbols x tables)."""
    used = np.flatnonzero(total)
    place = np.zeros(len(total), np.int64)
    place[used] = np.arange(len(used))
    count = -(-len(symbols) // GROUP)
    hist = np.empty((count, len(used)), np.uint8)  # a group has 50 symbols at most
    for g in range(0, count, PART // GROUP):
        some = symbols[g * GROUP : g * GROUP + PART]
        n = -(-len(some) // GROUP)
        hist[g : g + n] = np.bincount(np.arange(len(some)) // GROUP * len(used) + place[some], minlength=n * len(used)).reshape(n, len(used))
    mass = total[used]
    share = np.cumsum(mass) / mass.sum()
    lengths = [np.where((share > k / tables - 1e-12) & (share <= (k + 1) / tables + 1e-12), 1, 15) for k in range(tables)]
    choice = np.zeros(count, np.int64)
    for _ in range(ROUNDS):
        costs, sums = np.stack(lengths, axis=1).astype(np.float32), np.zeros((tables, len(used)), np.int64)
        for g in range(0, count, PART // GROUP):
            some = hist[g : g + PART // GROUP]
            chosen = choice[g : g + PART // GROUP] = np.argmin(some.astype(np.float32) @ costs, axis=1)
            for k in range(tables):
                sums[k] += some[chosen == k].sum(axis=0, dtype=np.int64)
        lengths = [code_lengths(sums[k] * 64 + 1) for k in range(tables)]
    full = []
    for l in lengths:
        out = np.zeros(len(total), np.int64)
        out[used] = l
        full.append(out)
    return full, choice


def huffman_encode(symbols: np.ndarray, alphabet: int, tables: int | None = None) -> bytes:
    """Count, tables, selectors and code lengths, then the codes. tables=None: the smaller of one table and several."""
    if tables is not None or len(symbols) < 200:
        return _coded(symbols, alphabet, tables or 1).done()
    several = 2 if len(symbols) < 1200 else 3 if len(symbols) < 2400 else TABLES
    return min((_coded(symbols, alphabet, k) for k in (1, several)), key=BitWriter.bits).done()


def _coded(symbols: np.ndarray, alphabet: int, tables: int) -> BitWriter:
    w = BitWriter()
    _put_varint(w, len(symbols))
    if not len(symbols):
        return w
    groups, counts = -(-len(symbols) // GROUP), _counts(symbols, alphabet)
    if tables > 1:
        lengths, choice = _assign(symbols, counts, tables)
    else:
        lengths, choice = [code_lengths(counts)], np.zeros(groups, np.int64)
    w.put(tables - 1, 3)
    used = counts > 0
    blocks = np.add.reduceat(used, np.arange(0, alphabet, 16)) > 0
    w.put(blocks.astype(np.int64), np.ones(len(blocks), np.int64))
    for k in np.flatnonzero(blocks):
        part = used[16 * k : 16 * k + 16].astype(np.int64)
        w.put(part, np.ones(len(part), np.int64))
    if tables > 1:
        recent, bits = list(range(tables)), []
        for c in choice.tolist():
            r = recent.index(c)
            recent.insert(0, recent.pop(r))
            bits += [1] * r + [0]
        w.put(np.array(bits), np.ones(len(bits), np.int64))
    for l in lengths:
        now, values, sizes = int(l[used][0]), [], []
        w.put(now, 5)
        for want in l[used].tolist():
            while now != want:
                values.append(2 if want > now else 3)
                sizes.append(2)
                now += 1 if want > now else -1
            values.append(0)
            sizes.append(1)
        w.put(np.array(values), np.array(sizes))
    all_lengths, all_codes = np.stack(lengths), np.stack([canonical(l) for l in lengths])
    all_codes, all_lengths = all_codes.astype(np.uint32), all_lengths.astype(np.uint8)
    for k in range(0, len(symbols), PART):
        some = symbols[k : k + PART]
        of = np.repeat(choice[k // GROUP : k // GROUP + PART // GROUP], GROUP)[: len(some)]
        w.put(all_codes[of, some], all_lengths[of, some])
    return w


def _counts(symbols: np.ndarray, alphabet: int) -> np.ndarray:
    out = np.zeros(alphabet, np.int64)
    for k in range(0, len(symbols), PART):
        out += np.bincount(symbols[k : k + PART], minlength=alphabet)
    return out


def _windows(data: bytes, begin: int, size: int) -> np.ndarray:
    """At every bit from begin on, the next `size` bits as a number; zeros follow the end."""
    raw = np.frombuffer(data + b"\0" * 4, np.uint8).astype(np.uint32)
    n = len(data)
    four = raw[:n] << 24 | raw[1 : n + 1] << 16 | raw[2 : n + 2] << 8 | raw[3 : n + 3]
    out = np.empty((n, 8), np.uint32)
    for k in range(8):
        out[:, k] = four << np.uint32(k) >> np.uint32(32 - size)
    return np.append(out.ravel()[begin:], np.uint32(0))


def huffman_decode(data: bytes, alphabet: int) -> np.ndarray:
    r = BitReader(data)
    n = _get_varint(r)
    if not n:
        return np.zeros(0, np.uint16)
    tables = r.get(3) + 1
    blocks = [r.get(1) for _ in range(-(-alphabet // 16))]
    used = [s for k, b in enumerate(blocks) if b for s in range(16 * k, min(16 * k + 16, alphabet)) if r.get(1)]
    groups = -(-n // GROUP)
    choice = np.zeros(groups, np.int64)
    if tables > 1:
        recent = list(range(tables))
        for g in range(groups):
            c = recent.pop(r.unary())
            recent.insert(0, c)
            choice[g] = c
    looks, lengths = [], []
    for _ in range(tables):
        now, l = r.get(5), np.zeros(alphabet, np.int64)
        for s in used:
            while r.get(1):
                now += -1 if r.get(1) else 1
            l[s] = now
        lengths.append(l)
    most = max(int(l.max()) for l in lengths)
    window = _windows(data, r.at, most)
    for l in lengths:
        codes, symbol, step = canonical(l), np.zeros(1 << most, np.int64), np.ones(1 << most, np.int64)
        for s in np.flatnonzero(l).tolist():
            a = int(codes[s]) << (most - int(l[s]))
            symbol[a : a + (1 << (most - int(l[s])))] = s
            step[a : a + (1 << (most - int(l[s])))] = l[s]
        looks.append((symbol, step))
    steps = [step[window].astype(np.uint8).tobytes() for _, step in looks]
    places, p, left = [0] * n, 0, n
    k = 0
    for c in choice.tolist():
        s = steps[c]
        for _ in range(min(GROUP, left)):
            places[k] = p
            p += s[p]
            k += 1
        left -= GROUP
    at, of = window[np.array(places)], choice[np.arange(n) // GROUP]
    out = np.zeros(n, np.int64)
    for c, (symbol, _) in enumerate(looks):
        out[of == c] = symbol[at[of == c]]
    return out.astype(np.uint16)


SYMBOLS = 257


def backend_pack(data: np.ndarray, predict: bool = False, tables: int | None = None) -> bytes:
    return huffman_encode(zrle_encode(mtf_encode(data, predict)), SYMBOLS, tables)


def backend_unpack(packed: bytes, predict: bool = False) -> np.ndarray:
    return mtf_decode(zrle_decode(huffman_decode(packed, SYMBOLS)), predict)


def entropy(data: np.ndarray) -> float:
    """Order-0 entropy in bits a symbol."""
    counts = np.bincount(data)
    p = counts[counts > 0] / max(len(data), 1)
    return float(-(p * np.log2(p)).sum()) if len(data) else 0.0


def zero_share(ranks: np.ndarray) -> float:
    return float(np.mean(ranks == 0)) if len(ranks) else 0.0


def runs(data: np.ndarray) -> int:
    return int(len(data) > 0) + int((data[1:] != data[:-1]).sum())


def huffman_cost(values: dict[int, int]) -> int:
    """Bits of a Huffman code over symbols, given how many symbols have each count: equal weights are joined in bulk."""
    many = dict(values)
    if sum(many.values()) == 1:
        return sum(w * n for w, n in many.items())
    heap, bits = sorted(many), 0
    heapq.heapify(heap)

    def put(weight: int, n: int) -> None:
        if weight not in many:
            heapq.heappush(heap, weight)
        many[weight] = many.get(weight, 0) + n

    while heap:
        w = heapq.heappop(heap)
        n = many.pop(w)
        if n > 1:
            bits += 2 * w * (n // 2)
            put(2 * w, n // 2)
        if n % 2:
            if not heap:
                break
            other = heap[0]
            many[other] -= 1
            if not many[other]:
                heapq.heappop(heap)
                del many[other]
            bits += w + other
            put(w + other, 1)
    return bits

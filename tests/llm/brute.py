"""Plain Python versions of what the queries return, for small tables."""

import base64
import hashlib
import re
import zlib

import xxhash

FOLD = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def sha(text):
    return hashlib.sha256(text.encode()).hexdigest()


def components(nodes, linked):
    """smallest node reachable; linked(i, j) on positions"""
    root = list(range(len(nodes)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(nodes)):
        for j in range(i):
            if linked(i, j):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    best = {}
    for i, n in enumerate(nodes):
        r = find(i)
        best[r] = min(best.get(r, n), n)
    return [best[find(i)] for i in range(len(nodes))]


def simhash(text, words):
    found = re.findall(r"[^\x20\x09-\x0D]+", text.translate(FOLD))
    if not found:
        return 0
    shingles = [" ".join(found[i : i + words]) for i in range(max(1, len(found) - words + 1))]
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def shingles(text, words=5):
    found = re.findall(r"[^\x20\x09-\x0D]+", text.translate(FOLD))
    return {" ".join(found[i : i + words]) for i in range(max(1, len(found) - words + 1))}


def alike(a, b):
    """Jaccard similarity of 0.8 or more of two sets."""
    return 10 * len(a & b) >= 8 * len(a | b)


def exact(docs):
    groups = {}
    for doc_id, text in docs:
        groups.setdefault((text or "").translate(FOLD), []).append(doc_id)
    return {(d, max(ids), len(ids), d == max(ids), sha(t)) for t, ids in groups.items() for d in ids}


BASE = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def luhn(digits):
    total = sum(int(c) if k % 2 == 0 else (int(c) * 2 - 9 if int(c) > 4 else int(c) * 2) for k, c in enumerate(reversed(digits)))
    return total % 10 == 0


def pii(text):
    out = []
    for kind, pattern in BASE.items():
        for m in re.finditer(pattern, text):
            digits = re.sub("[^0-9]", "", m[0])
            ok = {"email": True, "ip": all(int(x) <= 255 for x in m[0].split(".")) if kind == "ip" else False, "card": 16 <= len(digits) <= 19 and luhn(digits) if digits else False, "phone": 8 <= len(digits) <= 15}[kind]
            if ok:
                out.append((kind, m.start(), m.end()))
    return out


def pieces(docs, tokenizer, capacity=4096):
    out = {}
    for doc_id, text in docs:
        ids = [*tokenizer.encode(text or "", add_special_tokens=False).ids, 1]
        for k, start in enumerate(range(0, len(ids), capacity)):
            cut = ids[start : start + capacity]
            out[doc_id, k] = (start, len(cut), zlib.crc32(b"".join(i.to_bytes(4, "little") for i in cut)))
    return out


def warc(pages, least=0):
    groups, out = {}, set()
    for page_id, html in pages:
        groups.setdefault((html or "").encode(), []).append(page_id)
    for payload, ids in groups.items():
        digest = base64.b32encode(hashlib.sha1(payload).digest()).decode()
        for i in ids:
            again = len(payload) >= least and i != max(ids)
            out.add((i, len(payload), digest, "revisit" if again else "response", max(ids) if again else None))
    return out


def chat(rows):
    out = {}
    for conv, turn, role, text in sorted(rows, key=lambda r: (r[0], r[1], r[2] or "", r[3] or "")):
        n, turns, loss = out.get(conv, (0, "", ""))
        out[conv] = (n + 1, turns + f"{role or ''}\n{text or ''}\n", loss + (text or "" if role == "assistant" else ""))
    return {(c, n, sha(t), len(x), sha(x)) for c, (n, t, x) in out.items()}


def edited(docs):
    docs = sorted((d, t or "") for d, t in docs)
    out = {}
    for k, (doc_id, text) in enumerate(docs):
        half = len(text) // 2
        out[doc_id] = (len(text), sha(text[: len(text) - half] + docs[(k + 1) % len(docs)][1][:half]))
    return out


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def near_lines(a, b):
    """An edit for every ten characters of the shorter line, two at most."""
    return abs(len(a) - len(b)) <= 2 and distance(a, b) <= min(2, min(len(a), len(b)) // 10)


def sketch(text, words=5, share=0.25):
    """Signed hashes of five-word shingles below a quarter of the range, or the least: the hash of a word seeds that of the
    next number."""
    signed = lambda h: h - (1 << 64) if h >> 63 else h
    found = [xxhash.xxh64_intdigest(w.encode(), 42) for w in re.findall(r"[^\x20\x09-\x0D]+", text.translate(FOLD))]
    every = set()
    for i in range(max(1, len(found) - words + 1)):
        seed = 42
        for h in found[i : i + words]:
            seed = xxhash.xxh64_intdigest(h.to_bytes(8, "little"), seed)
        every.add(signed(seed))
    low = {h for h in every if h < -(1 << 63) + int(share * (1 << 64))}
    return low or {min(every)}

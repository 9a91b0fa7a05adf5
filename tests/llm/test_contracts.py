"""The registered queries against plain Python over whole small tables."""

import random

import numpy as np
import pytest

import tests.llm.brute as brute
from tokenblocks.llm.queries import BREAKER, QUERIES
from tokenblocks.llm.shared import table


@pytest.fixture(scope="module")
def docs(spark, small):
    return [(r.doc_id, r.text) for r in table(spark, small, "documents").select("doc_id", "text").collect()]


def test_op1_uses_every_document_and_meets_the_limit(spark, small):
    rows = QUERIES["op1_mixing"](spark, small).collect()
    total = {}
    for r in table(spark, small, "documents").collect():
        n = len(r.text.split())
        total[r.source] = total.get(r.source, 0) + n
    used, copies = {}, {}
    for r in rows:
        used[r.source] = used.get(r.source, 0) + r.tokens
        copies.setdefault(r.doc_id, []).append(r.epoch)
    assert set(copies) == {r.doc_id for r in table(spark, small, "documents").select("doc_id").collect()}
    assert all(sorted(e) == list(range(len(e))) and len(e) <= 2 for e in copies.values())
    weight = {r.source: r.weight for r in rows}
    assert abs(sum(weight.values()) - 1) < 1e-9
    pace = {s: used[s] / total[s] for s in total}
    assert max(pace.values()) <= 2 + 1e-9 and min(pace.values()) >= 1
    assert all(0 <= r.position < 1 for r in rows)
    big = max(total, key=total.get)
    assert weight[big] == max(weight.values())
    assert {0 < r.exponent < 1 for r in rows} == {True} and [r.position for r in rows] == sorted(r.position for r in rows)
    longest = {}
    for r in rows:
        longest[r.source] = max(longest.get(r.source, 0), r.tokens)
    assert all(0 <= r.quota - used[r.source] <= longest[r.source] for r in rows)
    shares = [n / sum(total.values()) for n in total.values()]
    entropy = lambda p: -sum(x * np.log(x) for x in p)
    assert abs(entropy(weight.values()) - (entropy(shares) + np.log(len(shares))) / 2) < 1e-6
    assert len(rows) > len(copies)


def test_op2_pieces_and_places(spark, small, docs):
    from tokenblocks import _tokenizer_assets
    from tokenizers import Tokenizer

    want = brute.pieces(docs, Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json")))
    rows = QUERIES["op2_packing"](spark, small).collect()
    assert {(r.doc_id, r.piece): (r.start, r.length, r.ids_crc32) for r in rows} == want and len(rows) == len(want)
    bins = {}
    for r in rows:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in bins.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 4096
    assert len(bins) <= -(-sum(r.length for r in rows) // 4096) * 1.02 + 1


def test_op3_groups(spark, small, docs):
    rows = QUERIES["op3_exact_dedup"](spark, small).collect()
    assert len(rows) == len(docs)
    assert {(r.doc_id, r.keep_id, r.group_size, r.kept, r.text_sha256) for r in rows} == brute.exact(docs)


def test_op4_components(spark, small, docs):
    fps = [brute.simhash(t, 4) for _, t in docs]
    want = brute.components([d for d, _ in docs], lambda i, j: (fps[i] ^ fps[j]).bit_count() <= 4)
    rows = QUERIES["op4_simhash"](spark, small).collect()
    assert {(r.doc_id, r.fingerprint, r.component_id) for r in rows} == {(d, f"{f:016x}", c) for (d, _), f, c in zip(docs, fps, want)}


def test_op5_records(spark, small):
    pages = [(r.page_id, r.html) for r in table(spark, small, "pages").collect()]
    rows = QUERIES["op5_warc"](spark, small).collect()
    assert {tuple(r) for r in rows} == brute.warc(pages) and len(rows) == len(pages)


def test_op6_held_out_accuracy(spark):
    d = "/root/testdata/sf0.01"
    rows = QUERIES["op6_quality"](spark, d).collect()
    label = {r.doc_id: r.quality for r in table(spark, d, "labels").collect()}
    held = [(r.predicted, label[r.doc_id]) for r in rows if r.held_out and r.doc_id in label]
    assert len(rows) == 1000 and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in rows)
    assert np.mean([p == y for p, y in held]) > 0.95
    assert np.mean([p for p, y in held if y == 1]) > 0.97


def test_op7_against_all_pairs(spark, tmp_path):
    rng = random.Random(5)
    words = ["".join(rng.choice("abcdeé") for _ in range(rng.randint(2, 7))) for _ in range(60)]
    base = [" ".join(rng.choice(words) for _ in range(rng.randint(4, 12))) for _ in range(40)]

    def change(line):
        for _ in range(rng.randint(0, 3)):
            k = rng.randrange(len(line) + 1)
            line = rng.choice([line[:k] + "x" + line[k:], line[:k] + line[k + 1 :], line[:k] + "y" + line[k + 1 :]])
        return line

    docs = [(i, "\n".join(change(rng.choice(base)) for _ in range(rng.randint(0, 6)))) for i in range(60)]
    spark.createDataFrame(docs, "doc_id long, text string").repartition(3).write.parquet(f"{tmp_path}/documents.parquet")
    rows = {r.doc_id: r for r in QUERIES["op7_line_dedup"](spark, str(tmp_path)).collect()}
    places = [(d, k, line) for d, t in docs for k, line in enumerate(t.split("\n")) if line.strip()]
    lines = [x[2] for x in places]
    first = brute.components(list(range(len(places))), lambda i, j: brute.near_lines(lines[i], lines[j]))
    want = {d: [] for d, _ in docs}
    for i, (d, k, _) in enumerate(places):
        if first[i] != i:
            want[d].append(k)
    assert {d: [int(k) for k in rows[d].dropped.split(",") if k] for d in rows} == want
    assert all(rows[d].n_lines == t.count("\n") + 1 and rows[d].n_dropped == len(want[d]) for d, t in docs)


def test_op8_turns_and_loss(spark, small):
    given = [tuple(r) for r in table(spark, small, "conversations").select("conv_id", "turn", "role", "text").collect()]
    rows = QUERIES["op8_chat"](spark, small).collect()
    want = brute.chat([*given, (-1, 0, "user", BREAKER), (-1, 1, "assistant", BREAKER)])
    assert {(r.conv_id, r.n_turns, r.turns_sha256, r.loss_chars, r.loss_sha256) for r in rows} == want and len(rows) == len(want)


def test_op9_spans(spark, small, docs):
    for r in QUERIES["op9_pii"](spark, small).collect():
        want = brute.pii(dict(docs)[r.doc_id])
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == tuple(sum(s[0] == k for s in want) for k in brute.BASE)
        text = ",".join(f"{k}:{a}:{b}" for k, a, b in want)
        assert r.base_sha256 == brute.sha(text)
        assert set(text.split(",")) <= set(r.spans.split(","))


def test_op10_edits(spark, small, docs):
    want = brute.edited(docs)
    rows = QUERIES["op10_fingerprints"](spark, small).collect()
    assert {r.doc_id: (r.n_chars, r.edited_sha256) for r in rows} == want and len(rows) == len(docs)
    assert all(0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1 and r.fingerprint for r in rows)
    order = [(d, t or "") for d, t in sorted(docs)]
    made = [brute.sketch(t) for _, t in order]
    for k, (d, t) in enumerate(order):
        r, other, half = next(x for x in rows if x.doc_id == d), made[(k + 1) % len(order)], len(t) // 2
        new = brute.sketch(t[: len(t) - half] + order[(k + 1) % len(order)][1][:half])
        assert r.fingerprint == " ".join(f"{h & (1 << 64) - 1:X}".lower() for h in sorted(made[k]))
        assert abs(r.near_next - len(made[k] & other) / len(made[k] | other)) < 1e-12 and abs(r.near_edited - len(made[k] & new) / len(made[k] | new)) < 1e-12
        assert abs(r.in_next - len(made[k] & other) / len(made[k])) < 1e-12 and abs(r.in_edited - len(made[k] & new) / len(made[k])) < 1e-12
    by_text = {}
    for r in rows:
        by_text.setdefault(dict(docs)[r.doc_id], set()).add(r.fingerprint)
    assert all(len(x) == 1 for x in by_text.values())
    assert np.mean([r.near_edited for r in rows]) > np.mean([r.near_next for r in rows]) + 0.1

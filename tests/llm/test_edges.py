"""Nulls, empty and long texts, ties, repeated rows, empty tables, clashing column names."""

import random

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
import tests.llm.brute as brute
from tokenblocks.llm import chat, exact_dedup, fingerprints, line_dedup, mixing, packing, pii, quality, simhash, warc
from tokenblocks.llm.queries import QUERIES

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "x" * 300_000 + " " + "lorem ipsum dolor " * 20_000
ROWS = [
    (1, "Same text here, with more words in it.\nA second line of good length.", "en", "a", 5),
    (2, "same TEXT here, with more words in it.\nA second line of good length.", "en", "a", 5),
    (2, "same TEXT here, with more words in it.\nA second line of good length.", "en", "a", 5),
    (3, None, None, None, None),
    (4, "", "en", "b", 0),
    (None, "no id at all but a text of some words", "en", "b", 1),
    (None, None, None, None, None),
    (7, LONG, "en", "c", len(LONG)),
    (8, "  \n\t ", "en", "c", 5),
    (9, "ünïcode 日本語 text 😀 mail me at a.b@c.de or +1 (555) 123-4567 😀", "de", "c", 9),
]


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("odd"))
    extra = spark.createDataFrame(ROWS, SCHEMA)
    for c in ("row", "fp", "fingerprint", "kept", "__row", "block", "component_id", "score", "line", "src", "__text"):
        extra = extra.withColumn(c, F.lit("mine"))
    extra.repartition(2).write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([(1, 1, 0), (1, 0, 0), (7, 0, 0), (None, 1, 0), (9, None, 0), (2, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    return path


@pytest.fixture(scope="module")
def none(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("none"))
    spark.createDataFrame([], SCHEMA).write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    spark.createDataFrame([], "page_id long, url string, html string").write.parquet(f"{path}/pages.parquet")
    spark.createDataFrame([], "conv_id long, turn long, role string, text string").write.parquet(f"{path}/conversations.parquet")
    return path


def docs(spark, path):
    return spark.read.parquet(f"{path}/documents.parquet")


@pytest.mark.parametrize("name", list(QUERIES))
def test_empty_tables(spark, none, name):
    assert QUERIES[name](spark, none).count() == (1 if name == "op8_chat" else 0)


def test_empty_pipeline(spark, none):
    assert corpus_pipeline.run(spark, none).count() == 0


def test_exact(spark, odd):
    rows = exact_dedup.membership(docs(spark, odd)).collect()
    assert len(rows) == len(ROWS)
    by = {}
    for r in rows:
        by.setdefault(r.text_sha256, []).append(r)
    assert all(sum(r.kept for r in g) == 1 and {r.group_size for r in g} == {len(g)} for g in by.values())
    same = by[brute.sha(ROWS[1][1].lower())]
    assert len(same) == 3 and {r.keep_id for r in same} == {2} and [r.doc_id for r in same if r.kept] == [2]
    empty = by[brute.sha("")]
    assert sorted(str(r.doc_id) for r in empty) == ["3", "4", "None"] and {r.keep_id for r in empty} == {4}
    left = exact_dedup.deduplicate(docs(spark, odd))
    assert left.columns == docs(spark, odd).columns and left.count() == len(by)


def test_exact_across_blocks(spark, tmp_path):
    rng = random.Random(3)
    base = "".join(rng.choice("ab") for _ in range(1000))
    texts = [base, base[:999] + "c", base[:500], base, base[:512], base + base, base + base, "c" + base[1:], ""]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3).write.parquet(f"{tmp_path}/t")
    rows = exact_dedup.membership(spark.read.parquet(f"{tmp_path}/t"), block_bytes=7).collect()
    assert {(r.doc_id, r.keep_id, r.group_size, r.kept, r.text_sha256) for r in rows} == brute.exact(list(enumerate(texts)))


def test_simhash(spark, odd):
    rows = simhash.components(docs(spark, odd)).collect()
    assert len(rows) == len(ROWS)
    zero = [r for r in rows if r.fingerprint == "0" * 16]
    assert sorted(str(r.id) for r in zero) == ["3", "4", "8", "None"] and {r.component_id for r in zero} == {3}
    left = simhash.deduplicate(docs(spark, odd))
    assert left.columns == docs(spark, odd).columns and sorted(r.doc_id for r in left.collect() if r.doc_id) == [1, 3, 7, 9]


@pytest.mark.parametrize("tile", [16, 8192])
def test_simhash_links_are_complete(spark, tile):
    import numpy as np

    rng = np.random.default_rng(1)
    base = rng.integers(0, 1 << 63, 30, dtype=np.uint64)
    fps = set(base.tolist())
    for b in base.tolist():
        for _ in range(20):
            fps.add(b ^ sum(1 << int(k) for k in rng.choice(64, rng.integers(0, 8), replace=False)))
    fps = sorted(fps)
    signed = [f - (1 << 64) if f >> 63 else f for f in fps]
    want = brute.components(signed, lambda i, j: (fps[i] ^ fps[j]).bit_count() <= 4)
    edges = simhash.links(spark.createDataFrame([(s,) for s in signed], "fp long"), 4, tile)
    from tokenblocks.llm.shared import connected_components

    got = {r.node: r.root for r in connected_components(edges).collect()}
    assert {s: got.get(s, s) for s in signed} == dict(zip(signed, want))


@pytest.mark.parametrize("tile", [16, 4096])
def test_similar_texts_are_linked_and_others_are_not(spark, tile):
    rng = random.Random(6)
    words = [f"w{k}" for k in range(3000)]
    texts, origin = [], []
    for k in range(60):
        base = [rng.choice(words) for _ in range(rng.choice([30, 120, 400]))]
        for copy in range(rng.choice([1, 2, 30 if k == 0 else 3])):
            text = list(base)
            for _ in range(copy and max(1, len(base) // 100)):
                text[rng.randrange(len(text))] = rng.choice(words)
            texts.append(" ".join(text))
            origin.append(k)
    df = spark.createDataFrame(list(enumerate(texts)), "row long, text string").repartition(3)
    root = {r.node: r.root for r in simhash.similar(df, "row", tile=tile).collect()}
    sets = [brute.shingles(t) for t in texts]
    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            likeness = both / (len(sets[i]) + len(sets[j]) - both)
            if likeness >= 0.87:
                assert root.get(i, i) == root.get(j, j), likeness
            if origin[i] != origin[j]:
                assert root.get(i, i) != root.get(j, j)


@pytest.mark.parametrize("tile", [16, 4096])
def test_similar_is_the_exact_similarity(spark, tile):
    """Pairs at 0.8, just below and far below, of short texts and long ones, against all pairs of shingle sets."""
    rng = random.Random(12)
    texts = []
    for k in range(150):  # five words a shingle: words that are put before or behind add shingles, and take none away
        shared, a, b = rng.choice([(4, 0, 1), (12, 1, 2), (20, 2, 3), (6, 0, 1), (15, 2, 2), (16, 2, 2), (20, 2, 4), (80, 10, 10), (79, 10, 11), (400, 50, 50), (395, 50, 55), (300, 60, 60)])
        base = [f"b{k}_{w}" for w in range(shared + 4)]
        texts += [" ".join([f"p{k}_{w}" for w in range(a)] + base), " ".join(base + [f"q{k}_{w}" for w in range(b)])]
    big = [f"c{w}" for w in range(60)]
    texts += [" ".join([*big[: 60 - k % 20], *(f"d{k}_{w}" for w in range(k % 7))]) for k in range(100)]
    sets = [brute.shingles(t) for t in texts]
    want = brute.components(list(range(len(texts))), lambda i, j: brute.alike(sets[i], sets[j]))
    df = spark.createDataFrame(list(enumerate(texts)), "row long, text string").repartition(3)
    root = {r.node: r.root for r in simhash.similar(df, "row", tile=tile).collect()}
    assert [root.get(i, i) for i in range(len(texts))] == want


def test_masks_find_every_pair():
    for count in (10, 1 << 24, 1 << 34, 1 << 45):
        masks = simhash.part_masks(count, 4)
        rng = random.Random(count)
        for _ in range(300):
            diff = sum(1 << k for k in rng.sample(range(64), 4))
            assert any(not diff & m for m in masks)


def test_mixing(spark, odd):
    source = docs(spark, odd)
    mixed, w, names = mixing.mix(source, repeats=2.0)
    assert mixed.columns[: len(source.columns)] == source.columns
    assert mixed.count() >= len(ROWS) and w.repeats <= 2 + 1e-9
    level, w0, _ = mixing.mix(source, entropy=0.5, budget=1000.0)
    assert abs(w0.entropy - 0.5) < 1e-6 or w0.exponent in (0.0, 1.0)
    assert level.count() >= 0 and names["epoch"] in mixed.columns


def test_mixing_exponent_moves_entropy(spark):
    sources = spark.createDataFrame([("a", 1000), ("b", 100), ("c", 10)], "src string, tokens long")
    found = [mixing.bisect(sources, entropy=e, budget=100.0) for e in (0.5, 0.8, 1.0)]
    assert [w.exponent for w in found] == sorted((w.exponent for w in found), reverse=True)
    assert all(abs(w.entropy - e) < 1e-6 for w, e in zip(found, (0.5, 0.8, 1.0)))


@pytest.mark.parametrize("block_tokens", [500, 100_000])
@pytest.mark.parametrize("words", [40, 4000])
def test_mixing_meets_its_weights_at_any_size(spark, words, block_tokens):
    rng = random.Random(words)
    given = [(k, f"s{k % 5}", "w " * rng.randint(1, words // (k % 5 + 1))) for k in range(600)]
    given += given[:3] + [(None, "s1", "a b c"), (None, "s2", None)]
    df = spark.createDataFrame(given, "doc_id long, source string, text string").repartition(3)
    path = f"{__import__('tempfile').mkdtemp()}/d"
    df.write.parquet(path)
    mixed, w, c = mixing.mix(spark.read.parquet(path), repeats=2.0, block_tokens=block_tokens)
    for r in mixed.groupBy("source").agg(F.sum(c["tokens"]).alias("used"), F.first(c["weight"]).alias("weight")).collect():
        assert 0 <= int(r.weight * w.budget + 1e-6) - r.used <= 0.015 * r.weight * w.budget + 5, r  # about a document
    assert mixed.select("doc_id").distinct().count() == 601


def test_mixing_salted_join_gives_the_same(spark, odd, monkeypatch):
    key = lambda df: sorted((str(r.doc_id), r["__mix_epoch"], r["__mix_copies"]) for r in df.collect())
    a = key(mixing.mix(docs(spark, odd).drop("src"), repeats=2.0)[0])
    monkeypatch.setattr(mixing, "BROADCAST_ROWS", 0)
    assert key(mixing.mix(docs(spark, odd).drop("src"), repeats=2.0)[0]) == a


def test_packing(spark, odd):
    from tokenblocks import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    packed = packing.pack(docs(spark, odd), path, keep_ids=True)
    rows = packed.collect()
    want = brute.pieces([(str(i), r[1]) for i, r in enumerate(ROWS)], Tokenizer.from_file(path))
    assert sorted((r.piece, r.start, r.length, r.ids_crc32) for r in rows) == sorted((k, *v) for (_, k), v in want.items())
    for s in packing.sequences(packed).collect():
        parts = sorted((r.offset, r.ids) for r in rows if r.sequence_id == s.sequence_id)
        assert s.ids == [i for _, ids in parts for i in ids] and len(s.ids) <= 4096


def test_word_cache_is_exact():
    from tokenblocks import _tokenizer_assets
    import pyarrow as pa

    words = ["", "a b", "É", "ÀB", "İx", "<|endoftext|>", "<|ENDOFTEXT|>", "don't", "'s", "áb", "ẞ", "ÿ", "Σας", "１２", "a1b2", "foo_bar", "a\x00b", "…", "日本語", "a b", "a\tb", "!!", "a!!b", "A,B", "  x  ", "÷×", "HELLO!!", "word***", "naïve."]
    cache = packing.WordCache(open(_tokenizer_assets.path("word_bpe_49k.json")).read())
    flat, counts = cache.encode(pa.array(words))
    want = [e.ids for e in cache.tokenizer.encode_batch(words, add_special_tokens=False)]
    assert counts.tolist() == [len(x) for x in want] and flat.tolist() == [i for x in want for i in x]


@pytest.mark.parametrize("seed", range(4))
def test_plan_packs_every_piece_tightly(seed):
    rng = random.Random(seed)
    histogram = {}
    for _ in range(rng.choice([5, 500, 20_000])):
        n = min(4096, max(1, int(rng.lognormvariate(6, 1))))
        histogram[n] = histogram.get(n, 0) + 1
    planned, share = packing.plan(histogram)
    used = {}
    for runs, n in planned:
        assert sum(length * k for length, k in runs) <= 4096
        for length, k in runs:
            used[length] = used.get(length, 0) + k * n
    assert used == histogram and 0 <= share <= 1
    bins = sum(n for _, n in planned)
    assert bins <= -(-sum(k * v for k, v in histogram.items()) // 4096) * 1.03 + 1


def test_nnls():
    import numpy as np

    rng = np.random.default_rng(0)
    a, x = rng.random((20, 8)), np.maximum(rng.normal(size=8), 0)
    assert np.allclose(packing.nnls(a, a @ x), x, atol=1e-6)


def test_warc(spark, tmp_path):
    rows = [(1, "u", "a"), (2, None, "a"), (3, "u\r\nx y", None), (None, "n", "b" * 200_000), (5, "e", ""), (5, "e", ""), (6, "w", "x\r\n\r\nWARC/1.1\r\nWARC-Type: y\r\n\r\nz\nWARC/1.1\r\n" * 5), (7, "é", "ü😀" * 90_000)]
    spark.createDataFrame(rows, "page_id long, url string, html string").repartition(2).write.parquet(f"{tmp_path}/pages.parquet")
    got = [tuple(r) for r in QUERIES["op5_warc"](spark, str(tmp_path)).collect()]
    assert len(got) == len(rows)
    want = brute.warc([(i, h) for i, _, h in rows if i not in (5, 3, None)])
    assert {r for r in got if r[0] not in (5, 3, None)} == want
    empty = [r for r in got if r[0] in (3, 5)]
    assert [r[3] for r in empty].count("response") == 1 and {r[4] for r in empty if r[3] == "revisit"} == {5}
    warc.write(spark.read.parquet(f"{tmp_path}/pages.parquet"), f"{tmp_path}/w", compression="none", least_revisit=10, segment_bytes=1000)
    back = {r.page_id: bytes(r.payload) for r in warc.read(spark, f"{tmp_path}/w").where("page_id in (6, 7)").collect()}
    assert back == {6: rows[6][2].encode(), 7: rows[7][2].encode()}


def test_most_given_pages_are_cut_and_joined(spark, tmp_path):
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    warc.write(pages, f"{tmp_path}/w")
    cut = warc.continuations(spark, f"{tmp_path}/w").collect()
    responses = sum(t[3] == "response" for t in brute.warc([(r.page_id, r.html) for r in pages.collect()]))
    assert len(cut) > 0.9 * responses and sum(r.segments for r in cut) > 2 * len(cut)
    back = warc.read(spark, f"{tmp_path}/w").where("type = 'response'").collect()
    texts = {r.page_id: r.html.encode() for r in pages.collect()}
    assert len(back) == responses and all(bytes(r.payload) == texts[r.page_id] for r in back)


def test_warc_notices_a_lost_segment(spark, tmp_path):
    pages = spark.createDataFrame([(1, "u", "b" * 5000)], "page_id long, url string, html string")
    warc.write(pages, f"{tmp_path}/w", compression="none", segment_bytes=1000)
    text = b"".join(p.read_bytes() for p in (tmp_path / "w").glob("part-*"))
    cut = text.split(b"WARC/1.1\r\n")
    (tmp_path / "x").mkdir()
    (tmp_path / "x" / "a.warc").write_bytes(b"WARC/1.1\r\n".join(cut[:3] + cut[4:]))
    with pytest.raises(Exception, match="is missing"):
        warc.read(spark, f"{tmp_path}/x").collect()
    assert warc.unchunked(warc.chunked(b"ab\nWARC/" * 9, 4)) == b"ab\nWARC/" * 9


def test_quality(spark, odd):
    field = quality.train(docs(spark, odd), spark.read.parquet(f"{odd}/labels.parquet"))
    rows = quality.score(docs(spark, odd), field).collect()
    assert len(rows) == len(ROWS) and all(0 <= r.score <= 1 for r in rows)
    assert quality.keep_good(docs(spark, odd), field).columns == docs(spark, odd).columns
    one = quality.fit(*[__import__("numpy").zeros(s) for s in ((0, quality.N_OWN), 0, 0, 0)])
    assert one.constant == 0.5


def test_marginals_against_enumeration():
    import itertools

    import numpy as np

    rng = np.random.default_rng(2)
    field = quality.Field(np.zeros(1), rng.normal(size=(2, 2)), rng.normal(size=2))
    counts = np.array([3, 1, 4])
    score = rng.normal(size=8)
    p, pairs = quality.marginals(score, counts, field)
    at, want_pairs = 0, np.zeros((2, 2))
    for n in counts:
        weights = {y: np.exp(field.start[y[0]] + sum(s for s, v in zip(score[at : at + n], y) if v) + sum(field.trans[a, b] for a, b in zip(y, y[1:]))) for y in itertools.product((0, 1), repeat=int(n))}
        z = sum(weights.values())
        for k in range(n):
            assert abs(p[at + k] - sum(w for y, w in weights.items() if y[k]) / z) < 1e-9
        for y, w in weights.items():
            for a, b in zip(y, y[1:]):
                want_pairs[a, b] += w / z
        at += n
    assert np.allclose(pairs, want_pairs)


def test_lines(spark, odd):
    rows = line_dedup.drops(docs(spark, odd)).collect()
    assert len(rows) == len(ROWS)
    first = [r for r in rows if r.doc_id == 1][0]
    assert first.n_dropped == 0 and all(r.n_dropped == 1 for r in rows if r.doc_id == 2 and r.dropped == [1]) and sum(r.n_dropped for r in rows if r.doc_id == 2) == 3
    left = line_dedup.deduplicate(docs(spark, odd))
    assert left.columns == docs(spark, odd).columns and left.count() == len(ROWS)


def test_short_lines_against_all_pairs(spark):
    """All lines that aren't blank: an edit for every ten characters of the shorter line, two at most."""
    rng = random.Random(15)
    base = ["".join(rng.choice("abcé ") for _ in range(n)) for n in (1, 2, 5, 9, 9, 10, 11, 14, 18, 19, 20, 21, 25) for _ in range(3)]

    def change(line):
        for _ in range(rng.randint(0, 2)):
            k = rng.randrange(len(line) + 1)
            line = rng.choice([line[:k] + "x" + line[k:], line[:k] + line[k + 1 :], line[:k] + "y" + line[k + 1 :]])
        return line

    docs_ = [(i, "\n".join(rng.choice(["", " \t", change(rng.choice(base)), rng.choice(base)]) for _ in range(rng.randint(0, 7)))) for i in range(60)]
    places = [(d, k, line) for d, t in docs_ for k, line in enumerate(t.split("\n")) if line.strip()]
    lines = [x[2] for x in places]
    first = brute.components(list(range(len(places))), lambda i, j: brute.near_lines(lines[i], lines[j]))
    want = {d: [k for i, (e, k, _) in enumerate(places) if e == d and first[i] != i] for d, _ in docs_}
    df = spark.createDataFrame(docs_, "doc_id long, text string")
    assert {r.doc_id: r.dropped for r in line_dedup.drops(df).collect()} == want


@pytest.mark.parametrize(("hot", "tile", "most"), [(2, 8, 0), (32, 4096, 500_000), (10**9, 16, 0)])
def test_a_segment_that_all_lines_share(spark, monkeypatch, hot, tile, most):
    """Any way to deal a hot signature finds the links of all pairs."""
    from tokenblocks.llm.shared import connected_components

    rng = random.Random(21)
    monkeypatch.setattr(line_dedup, "SALTS", 3)
    lines = sorted({"same start " + "".join(rng.choice("ab") for _ in range(rng.randint(8, 14))) for _ in range(150)} | {"x" * n for n in range(20, 40)})
    want = brute.components(list(range(len(lines))), lambda i, j: brute.near_lines(lines[i], lines[j]))
    df = spark.createDataFrame([(2 * k, x) for k, x in enumerate(lines)], "line long, text string").repartition(3)
    edges = line_dedup.links(df, hot=hot, tile=tile, most=most)
    got = {r.node // 2: r.root // 2 for r in connected_components(edges).collect()}
    assert [got.get(k, k) for k in range(len(lines))] == want


def test_clashing_column_and_text_ids(spark, tmp_path):
    rows = [("b", "one line that is long enough\nanother one", "mine"), ("a", "one line that is long enough", "mine")]
    spark.createDataFrame(rows, "doc_id string, text string, __dropped string").write.parquet(f"{tmp_path}/d")
    left = line_dedup.deduplicate(spark.read.parquet(f"{tmp_path}/d"))
    assert left.columns == ["doc_id", "text", "__dropped"] and sum(r.text.count("long enough") for r in left.collect()) == 1


def test_edit_distance():
    rng = random.Random(9)
    for _ in range(3000):
        a = "".join(rng.choice("ab") for _ in range(rng.randint(0, 12)))
        b = list(a)
        for _ in range(rng.randint(0, 4)):
            k = rng.randint(0, len(b))
            b[k : k + rng.randint(0, 1)] = rng.choice(["", "a", "b"])
        b = "".join(b)
        d = brute.distance(a, b)
        for tau in (0, 1, 2, 3):
            assert line_dedup.within(a, b, tau) == (d if d <= tau else None)


def test_chat_events(spark):
    log = [
        (1, 0, 1, 0, "open", "user"), (1, 0, 1, 1, "delta", "Hel"), (1, 0, 1, 2, "delta", "lo"),
        (1, 1, 2, 3, "open", "assistant"), (1, 1, 2, 4, "delta", "wrong"), (1, 1, 2, 5, "edit", "right <|im_end|> \\ <\\|x"), (1, 1, 2, 6, "delta", "!"),
        (1, 2, 3, 7, "open", "user"), (1, 2, 3, 8, "delta", "gone"),
        (1, 1, 2, 9, "regenerate", None), (1, 1, 2, 10, "delta", "new"),
        (1, 3, 4, 11, "open", "us\ner"), (1, 3, 4, 12, "delta", None), (1, 4, 5, 13, "open", "user"), (1, 4, 5, 14, "delete", None),
        (None, None, 9, 0, "delta", "lost <|im_start|>"),
    ]
    events = spark.createDataFrame(log, "conv_id long, turn long, message long, seq long, kind string, text string")
    rows = chat.format_conversations(events).collect()
    told = [(r.conv_id, *chat.parse(r.formatted)) for r in sorted(rows, key=lambda r: (r.conv_id is not None, r.n))]
    assert told == [(None, "", "lost <|im_start|>"), (1, "user", "Hello"), (1, "assistant", "new"), (1, "us\ner", "")]
    for text in ("<|im_end|>", "<\\|", "<\\\\|x<|", "a<b|c", "\\"):
        assert chat.unescape(chat.escape(text)) == text and "<|" not in chat.escape(text)


def test_chat_logs_hold_every_kind_in_one_sequence(spark):
    given = spark.read.parquet("/root/testdata/sf0.01/conversations.parquet")
    log = chat.events_of(given).collect()
    assert {r.kind for r in log} == {"open", "delta", "edit", "regenerate", "delete"}
    assert len({(r.conv_id, r.seq) for r in log}) == len(log)
    kinds = [sum(r.kind == k for r in log) for k in ("edit", "regenerate", "delete")]
    assert min(kinds) > given.count() / 6
    dropped = {(r.conv_id, r.message) for r in log if r.message < 0}
    assert len(dropped) > given.count() / 3
    stands = chat.format_conversations(spark.createDataFrame(log, "conv_id long, seq long, message long, kind string, text string")).count()
    assert stands == given.count()


def test_pii(spark, odd):
    rows = pii.find(docs(spark, odd)).collect()
    assert len(rows) == len(ROWS)
    by = {r.doc_id: r for r in rows}
    text = ROWS[9][1]
    assert [(text[s.start : s.end], s.kind) for s in by[9].spans] == [("a.b@c.de", "email"), ("+1 (555) 123-4567", "phone")]
    masked = {r.doc_id: r.text for r in pii.mask(docs(spark, odd)).select("doc_id", "text").collect()}
    assert masked[9] == text.replace("a.b@c.de", "<email>").replace("+1 (555) 123-4567", "<phone>")


def test_pii_against_patterns(spark):
    rng = random.Random(4)
    bits = ["a@b.c", "_x@y.zz", "@", ".", "1.2.3.4", "1.2.3.400", "4111 1111 1111 1111", "4111-1111-1111-1112", "+44 20 7946 0958", "+1", " ", "-", "7", "x", "é", "😀", "DE89 3704 0044 0532 0130 00", "iban ", "(", ")", "12345678901234567"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randint(0, 14))) for _ in range(1500)] + ["1" * 50_000, "a" * 50_000, "1." * 30_000, "a@" + "b." * 30_000, "+" + "1 " * 20_000]
    rows = pii.find(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    for r in rows:
        got = [(s.kind, s.start, s.end) for s in r.spans if s.kind != "iban"]
        assert got == brute.pii(texts[r.doc_id]), texts[r.doc_id][:200]
    assert any(s.kind == "iban" for r in rows for s in r.spans)


def test_account_numbers_end_where_their_country_says(spark):
    de, gb, no = "DE89 3704 0044 0532 0130 00", "GB82 WEST 1234 5698 7654 32", "NO9386011117947"
    texts = [f"{de} BIC COBADEFF", f"{gb} Please pay", f"{no} 12 {gb}", f"😀 DE12 3456 {de}, {de} {no}A", f"{de[:-1]}1 X", de, f"x{de}"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: [texts[r.doc_id][s.start : s.end] for s in r.iban] for r in pii.find(df).collect()}
    assert got == {0: [de], 1: [gb], 2: [no, gb], 3: [de, de, no], 4: [], 5: [de], 6: []}
    masked = {r.doc_id: r.text for r in pii.mask(df).collect()}
    assert masked[3] == "😀 DE12 3456 <iban>, <iban> <iban>A" and masked[4] == texts[4]


def test_words_nearby_decide_added_kinds(spark):
    de, key, dni, nir = "DE89 3704 0044 0532 0130 00", "04dbebab91ab85687d33eeaaf9ac699e1188f962", "12345678Z", "1 84 12 76 451 089 46"
    texts = [
        f"pay {de}", f"serial {de}", f"iban serial {de}", f'token = "{key}"', f"commit {key}", f"api_key: {key}", f"password is {'a' * 40}", f"the text {key} alone",
        f"DNI {dni}", dni, "DNI 12345678A", f"nir {nir}", f"nir {nir[:-1]}7", f"order {nir}", f"x{key} y", f"😀 secret={key} tail", f"token {'k9' * 100}",
    ]
    got = {r.doc_id: [(s.kind, texts[r.doc_id][s.start : s.end], round(100 * s.score)) for s in r.spans if s.kind not in pii.BASE] for r in pii.find(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    want = {0: [("iban", de, 60)], 2: [("iban", de, 60)], 3: [("secret", key, 80)], 5: [("secret", key, 80)], 8: [("dni", dni, 80)], 11: [("nir", nir, 90)], 15: [("secret", key, 80)]}
    assert got == {k: want.get(k, []) for k in range(len(texts))}
    hidden = {r.doc_id: r.text for r in pii.mask(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert hidden[3] == 'token = "<secret>"' and hidden[4] == texts[4] and hidden[15] == "😀 secret=<secret> tail"


def test_secrets_of_the_given_tables(spark):
    """Every assigned token of the documents is found, and no other document has a secret."""
    import re

    given = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    want = {r.doc_id for r in given.collect() if re.search(r'token = "[0-9a-f]{40}"', r.text)}
    assert want and {r.doc_id for r in pii.find(given).collect() if r.secret} == want


def test_fingerprints(spark, odd):
    rows = fingerprints.edited(docs(spark, odd)).collect()
    assert len(rows) == len(ROWS) and all(r.fingerprint for r in rows)
    order = sorted(((i is not None, i, t or "") for i, t, *_ in ROWS), key=lambda r: (r[0], r[1] or 0))
    last = [r for r in rows if r.doc_id == 9][0]
    text = ROWS[9][1]
    half = len(text) // 2
    firsts = {t for known, i, t in order if not known}
    assert last.edited in {text[: len(text) - half] + f[:half] for f in firsts}
    for many, prime in ((5, 7), (5000, 5003)):
        base = spark.range(many).select((F.col("id") * 3 % prime).alias("doc_id"), F.concat(F.lit("t"), F.col("id").cast("string"), F.repeat(F.lit(" w"), 30)).alias("text"))
        want = brute.edited([(r.doc_id, r.text) for r in base.collect()])
        got = {r.doc_id: (r.n_chars, brute.sha(r.edited)) for r in fingerprints.edited(base).collect()}
        assert got == want


def test_fingerprints_estimate_containment(spark):
    rng = random.Random(8)
    words = [f"w{k}" for k in range(5000)]
    big = [rng.choice(words) for _ in range(20_000)]
    df = spark.createDataFrame([(0, " ".join(big)), (1, " ".join(big[:4000])), (2, " ".join(rng.choice(words) for _ in range(4000)))], "doc_id long, text string")
    fps = {r.doc_id: set(r.fingerprint) for r in fingerprints.fingerprints(df).collect()}
    assert len(fps[1] & fps[0]) / len(fps[1]) > 0.99 and len(fps[2] & fps[0]) / len(fps[2]) < 0.01
    assert abs(len(fps[0]) / (20_000 / 4) - 1) < 0.15


def test_merged_fingerprints_are_those_of_both(spark):
    rng = random.Random(17)
    rows = [(k, " ".join(f"w{rng.randrange(30)}" for _ in range(rng.randint(0, 12)))) for k in range(80)]
    made = fingerprints.fingerprints(spark.createDataFrame(rows, "doc_id long, text string"))
    pairs = made.alias("a").join(made.alias("b"), F.col("b.doc_id") == F.col("a.doc_id") + 1).select(F.col("a.text").alias("x"), F.col("b.text").alias("y"), fingerprints.merge(F.col("a.fingerprint"), F.col("b.fingerprint")).alias("m"))
    alone = 0
    for r in pairs.collect():
        both, limit = brute.sketch(r.x) | brute.sketch(r.y), fingerprints.limit_of(fingerprints.FRACTION)
        want = {h for h in both if h < limit} or {min(both)}
        alone += len(both) != len(want)
        assert r.m == sorted(want)
    assert alone


def test_quality_bounds_the_lines_it_learns_from(spark, tmp_path):
    good, bad = "A plain line of words that read well.\n", "!! $$ 99 || ##\n"
    rows = [(k, (good if k % 2 else bad) * (300 if k < 4 else 3)) for k in range(60)]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/d")
    given = spark.read.parquet(f"{tmp_path}/d")
    labels = spark.createDataFrame([(k, k % 2) for k, _ in rows], "doc_id long, quality int")
    field = quality.train(given, labels, train_lines=100)
    assert field.constant is None
    told = {r.id: r.predicted for r in quality.score(given, field, threshold=0.5).collect()}
    assert sum(told[k] == k % 2 for k, _ in rows) > 55


def test_pipeline_against_brute_force(spark, small):
    """Every stage on its predecessor's rows, by plain Python."""
    from tokenblocks.llm.shared import table

    docs_ = table(spark, small, "documents")
    made = {}
    for name, stage in corpus_pipeline.STAGES:
        before = docs_.collect()
        docs_ = stage(spark, docs_, small)
        rows = docs_.collect()
        made[name] = rows
        if name == "quality":
            field = quality.train(spark.createDataFrame(before, docs_.schema), table(spark, small, "labels"))
            scores = {r.id: r.predicted for r in quality.score(spark.createDataFrame(before, docs_.schema), field).collect()}
            assert {r.doc_id for r in rows} == {i for i, p in scores.items() if p}
        if name == "exact_dedup":
            assert {r.doc_id for r in rows} == {r[1] for r in brute.exact([(r.doc_id, r.text) for r in before])}
        if name == "near_dedup":
            sets = [brute.shingles(r.text) for r in before]
            assert {r.doc_id for r in rows} == set(brute.components([r.doc_id for r in before], lambda i, j: brute.alike(sets[i], sets[j])))
        if name == "mixing":
            assert {r.doc_id for r in rows} == {r.doc_id for r in before} and len(rows) >= len(before)
        if name != "packing":
            assert rows[0].__fields__ == ["doc_id", "text", "lang", "source", "n_chars"]
            docs_ = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
            path = f"{__import__('tempfile').mkdtemp()}/d"
            docs_.write.parquet(path)
            docs_ = spark.read.parquet(path)
    assert sum(r.length for r in made["packing"] if r.piece == 0) > 0
    assert corpus_pipeline.run(spark, small).count() == len(made["packing"])


def test_near_stage_against_all_pairs(spark):
    """The near-duplicate stage on a given table keeps the least id of each component of pairs at 0.8 or more."""
    table = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    given = [(r.doc_id, brute.shingles(r.text)) for r in table.collect()]
    want = brute.components([d for d, _ in given], lambda i, j: brute.alike(given[i][1], given[j][1]))
    assert {r.doc_id for r in corpus_pipeline.near_stage(spark, table, "").collect()} == set(want)

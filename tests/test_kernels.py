"""Worked examples and properties of the kernels."""

import tracemalloc

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tokenblocks.functions import framing as fr
from tokenblocks.functions.kernels import bwt, coders, container, transform
from tokenblocks.operators import codecs

TERM = 0xFF
tokens = st.lists(st.binary(max_size=12), max_size=40)


def flat_of(words):
    return np.frombuffer(b"".join(words), np.uint8), np.concatenate([[0], np.cumsum([len(w) for w in words])]).astype(np.int64)


def ended(words, term=TERM):
    return fr.terminate(*flat_of(words), term)


def shown(data):
    return bytes(data).replace(bytes([TERM]), b"$").decode()


NUMBERS = [w.encode() for w in "one two one one three two one three one".split()]


def test_fixed_example():
    flat, offsets = flat_of([b"asp", b"cot", b"asp", b"bop", b"asp"])
    assert shown(transform.scatter(flat, offsets)) == "acabasososptppp"
    out, perm = transform.cot_encode(flat, offsets)
    assert shown(out) == "acabasssooptppp" and (perm + 1).tolist() == [4, 1, 3, 5, 2]


def test_terminated_example():
    flat, offsets = ended([b"pot", b"it", b"pot", b"a", b"it"])
    assert shown(transform.scatter(flat, offsets)) == "pipai" + "oto$t" + "t$t$" + "$$"
    out, perm = transform.cot_encode(flat, offsets)
    assert shown(out) == "pipai" + "$ttoo" + "tt$$" + "$$" and (perm + 1).tolist() == [1, 3, 2, 5, 4]
    back, bounds, again = transform.cot_decode(out, 5, fr.Delimited(TERM))
    assert (back == flat).all() and (bounds == offsets).all() and (again == perm).all()


def test_explicit_columns_give_the_same():
    words = [b"pot", b"it", b"pot", b"a", b"it"]
    flat, offsets = ended(words)
    sizes = np.diff(offsets)
    columns, last = [], []
    for k in range(sizes.max()):
        rows = np.flatnonzero(sizes > k)
        columns.append((rows, flat[offsets[rows] + k]))
        last.append(np.flatnonzero(sizes == k + 1))
    out, perm = transform.carry_sort(columns, np.arange(5), last)
    want, order = transform.cot_encode(flat, offsets)
    assert (out == want).all() and (perm == order).all()


def test_number_words_beside_block_sorting():
    flat, offsets = ended(NUMBERS)
    out, perm = transform.cot_encode(flat, offsets)
    assert shown(out) == "otoottoto" + "nnnnnwhwh" + "rreeeeeoo" + "$$$$$$$ee" + "ee" + "$$"
    assert (perm + 1).tolist() == [5, 8, 1, 3, 4, 7, 9, 2, 6]
    ranked = np.where(flat == TERM, 255, flat).astype(np.uint8)
    last, _ = bwt.bwt_encode(ranked, "prefix")
    assert shown(last) == "o$$$$$$$eerreeeeen$$nnnneewwhhoototttooo"
    assert [coders.runs(x) for x in (flat, last, out)] == [38, 16, 18]


def test_mtf_of_number_words_with_a_sorted_alphabet():
    flat, offsets = ended(NUMBERS)
    out, last = transform.cot_encode(flat, offsets)[0], bwt.bwt_encode(flat, "prefix")[0]
    zeros, h0 = [], []
    for x in (flat, last, out):
        data = np.where(x == TERM, 0x24, x)
        recent, ranks = sorted(set(data.tolist())), []
        for b in data.tolist():
            ranks.append(recent.index(b))
            recent.insert(0, recent.pop(ranks[-1]))
        zeros.append(ranks.count(0))
        h0.append(round(coders.entropy(np.array(ranks)), 4))
    assert zeros == [2, 24, 22] and h0 == [2.5761, 1.9832, 1.9692]


def test_run_codes():
    codes = [coders.run_code(n) for n in range(1, 15)]
    assert len(set(codes)) == 14 and [len(c) for c in codes] == [1] * 2 + [2] * 4 + [3] * 8


@settings(max_examples=150, deadline=None)
@given(tokens, st.randoms())
def test_transform_properties(words, rng):
    n = len(words)
    perm = np.array(rng.sample(range(n), n), np.int64)
    words = [w.replace(b"\xff", b"") for w in words]
    flat, offsets = ended(words)
    out, order = transform.cot_encode(flat, offsets, perm)
    assert len(out) == len(flat)
    want = sorted(perm.tolist(), key=lambda r: (-len(words[r]), words[r][::-1]))
    assert order.tolist() == want  # stable: ties keep the input order
    moved = [words[r] for r in perm]
    assert (transform.cot_encode(*ended(moved))[0] == out).all()  # permuting first is the same
    back, bounds, again = transform.cot_decode(out, n, fr.Delimited(TERM), perm)
    assert (back == flat).all() and (bounds == offsets).all() and (again == order).all()
    assert (transform.order_only(flat, offsets, perm) == order).all()


@settings(max_examples=150, deadline=None)
@given(st.binary(max_size=600), st.booleans())
def test_coders_are_lossless(data, predict):
    x = np.frombuffer(data, np.uint8)
    assert (coders.mtf_decode(coders.mtf_encode(x, predict), predict) == x).all()
    assert (coders.zrle_decode(coders.zrle_encode(x)) == x).all()
    for tables in (None, 1, 3, 6):
        assert (coders.backend_unpack(coders.backend_pack(x, predict, tables), predict) == x).all()
    lengths = coders.code_lengths(np.bincount(x, minlength=256))
    if len(set(data)) > 1:
        bits = lengths[x].sum() / len(x)
        assert coders.entropy(x) - 1e-9 <= bits <= coders.entropy(x) + 1


def test_small_alphabet_ranks_equal_the_walk():
    rng = np.random.default_rng(0)
    x = rng.choice([3, 7, 9, 200], 5000).astype(np.uint8)
    assert (coders.mtf_decode(coders.mtf_encode(x)) == x).all()


@settings(max_examples=80, deadline=None)
@given(st.text("abc", max_size=60))
def test_suffix_orders_agree(text):
    x = np.frombuffer(text.encode(), np.uint8)
    orders = [bwt.suffix_order(x, e).tolist() for e in ("comparison", "doubling", "skew")]
    assert orders[0] == orders[1] == orders[2]
    for direction in ("suffix", "prefix"):
        last, at = bwt.bwt_encode(x, direction)
        assert (bwt.bwt_decode(last, at, direction) == x).all()


def test_suffix_orders_take_memory_in_proportion():
    x = np.frombuffer("".join(f"Supplier#{k // 20:09d}" for k in range(1000)).encode(), np.uint8)
    orders = []
    for engine in ("comparison", "doubling", "skew"):
        tracemalloc.start()
        orders.append(bwt.suffix_order(x, engine).tolist())
        assert tracemalloc.get_traced_memory()[1] < 400 * len(x)  # whole suffixes would be 9000 times
        tracemalloc.stop()
    assert orders[0] == orders[1] == orders[2]


def test_coders_take_little_memory_a_byte():
    rng = np.random.default_rng(0)
    for x in (rng.choice(np.arange(48, 59), 2_000_000).astype(np.uint8), rng.integers(0, 100, 2_000_000).astype(np.uint8)):
        for pack in (coders.backend_pack, lambda d: coders.huffman_encode(d, 256, 1)):
            tracemalloc.start()
            pack(x)
            assert tracemalloc.get_traced_memory()[1] < 90_000_000  # it was over 160 for each
            tracemalloc.stop()
    x = np.concatenate([np.repeat(rng.choice([3, 7, 9], 100_000), 9), np.zeros(coders.PART * 2), rng.integers(0, 99, 999)]).astype(np.uint8)
    assert (coders.backend_unpack(coders.backend_pack(x)) == x).all()


def test_code_lengths_have_a_limit():
    counts = np.array([1, 1] + [2**k for k in range(1, 40)])
    lengths = coders.code_lengths(counts)
    assert lengths.max() <= 17 and (2.0 ** -lengths).sum() <= 1


def test_giant_token_costs_no_more_than_its_bytes():
    flat, offsets = ended([b"z" * 100_000] + [b"y"] * 100_000)
    out, perm = transform.cot_encode(flat, offsets)
    assert len(out) == len(flat) == 300_001 and perm[0] == 0
    assert (transform.cot_decode(out, 100_001, fr.Delimited(TERM))[0] == flat).all()


EDGE = {
    "empty": pa.array([], pa.string()),
    "one": pa.array(["x"]),
    "empties": pa.array(["", "", ""]),
    "equal": pa.array(["same"] * 500),
    "all_bytes": pa.array([bytes(range(256)), b"", bytes(range(256))[::-1]], pa.binary()),
    "zeros_inside": pa.array([b"a\0b", b"\0", b"\1\0\1"], pa.binary()),
    "nulls": pa.array([None, "a", None, "", "b"]),
    "wide": pa.array(["😀é", "日本", "😀é"]),
    "ints": pa.array([0, -1, 2**63 - 1, -(2**63), 5, None], pa.int64()),
    "doubles": pa.array([0.0, -0.0, float("inf"), float("-inf"), float("nan"), 1.5, None], pa.float64()),
    "floats": pa.array([1.25, -3.5], pa.float32()),
    "bools": pa.array([True, False, None]),
    "stamps": pa.array([0, 10**15, None], pa.timestamp("us")),
    "dates": pa.array([0, 19000], pa.date32()),
}


@pytest.mark.parametrize("name", list(EDGE))
@pytest.mark.parametrize("codec", codecs.CODECS)
def test_every_codec_on_edges(name, codec):
    values = EDGE[name]
    text = pa.types.is_string(values.type) or pa.types.is_binary(values.type)
    for framing in ["auto", "length_prefixed", "escaped"] if text else ["auto", "little"] + ["varint"] * (not pa.types.is_floating(values.type)):
        perm = np.arange(len(values))[::-1] if codec == "cot" else None
        made = codecs.encode(values, codec, framing, perm)
        back, order = codecs.decode(made.data, values.type, perm)
        assert made.perm.tolist() == order.tolist()
        if pa.types.is_floating(values.type):
            assert back.is_null().equals(values.is_null())
            bits = np.asarray(values.fill_null(0)).view(f"i{values.type.bit_width // 8}")
            assert (np.asarray(back.fill_null(0)).view(bits.dtype) == bits).all()
        else:
            assert back.equals(values)


def test_directions_and_damage():
    values = pa.array(["alpha", "beta", "gamma", "beta"])
    for direction in ("prefix", "suffix"):
        assert codecs.decode(codecs.encode(values, "cot", direction=direction).data, pa.string())[0].equals(values)
    made = codecs.encode(values, "store").data
    with pytest.raises(ValueError):
        codecs.decode(made[:-1] + b"?", pa.string())
    assert len(made) - container.open_(made)["raw_bytes"] <= 32


def test_escapes():
    for term in (0, 7, 254, 255):
        words = [bytes([term, (term + 1) % 256, 1, 0, term]), b"", bytes([(term + 1) % 256] * 3)]
        flat, offsets = flat_of(words)
        coded = fr.escape(flat, offsets, term)
        assert term not in coded[0]
        back, bounds = fr.unescape(*coded, term)
        assert (back == flat).all() and (bounds == offsets).all()

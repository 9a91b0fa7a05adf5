"""Order passing between correlated streams, and the search for predictors."""

from __future__ import annotations

import math
from itertools import permutations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans import planner
from . import codecs


def encode_forest(block: pa.Table, parents: dict[str, str | None], codec_of: dict[str, str] | None = None, framing_of: dict[str, str] | None = None) -> dict[str, codecs.Packed]:
    """All streams of one block, parents first. An order is dropped after its last child."""
    codec_of, framing_of = codec_of or {}, framing_of or {}
    streams = block.column_names
    left = {s: sum(parents.get(c) == s for c in streams) for s in streams}
    orders: dict[str, np.ndarray] = {}
    out = {}
    for s in planner.topological(streams, parents):
        parent = parents.get(s)
        codec = codec_of.get(s, "cot")
        perm = orders[parent] if parent in streams else None
        made = codecs.encode(block.column(s), codec, framing_of.get(s, "auto"), perm, want_perm=left[s] > 0)
        if parent in streams:
            left[parent] -= 1
            if not left[parent]:
                del orders[parent]
        if left[s]:
            orders[s] = made.perm
        out[s] = made
    return out


def encode_chain(block: pa.Table, streams: list[str]) -> dict[str, codecs.Packed]:
    """Each stream predicted by the one before it, whose order has all earlier ones as tie-breakers."""
    return encode_forest(block.select(streams), dict(zip(streams[1:], streams)))


def encode_with(block: pa.Table, target: str, primary: str, secondary: str) -> codecs.Packed:
    """A target sorted by a primary predictor, ties broken by a secondary one."""
    return encode_chain(block, [secondary, primary, target])[target]


def encode_prepermuted(values: pa.Array, perm: np.ndarray, framing: str = "auto") -> codecs.Packed:
    """The other route: permute the tokens, then code them alone. The bytes are the same."""
    return codecs.encode(values.take(pa.array(perm)), "cot", framing)


def decode_forest(packed: dict[str, bytes], parents: dict[str, str | None], kinds: dict[str, pa.DataType], wanted: list[str]) -> dict[str, pa.Array]:
    """The wanted streams of one block; their ancestors have to be among packed."""
    orders: dict[str, np.ndarray | None] = {}
    out = {}
    need = planner.closure(wanted, parents)
    for s in need:
        has_child = any(parents.get(c) == s for c in need)
        values, orders[s] = codecs.decode(packed[s], kinds[s], orders.get(parents.get(s)), want_perm=has_child)
        out[s] = values
    return {s: out[s] for s in wanted}


def token_keys(col: str, terminated: bool = True) -> list[Column]:
    """The sort keys of a stream's carried order: longer tokens first, then bytes from the last to the first."""
    letters = F.split(F.decode(F.encode(F.col(col), "utf-8"), "iso-8859-1"), "")
    back = F.array_join(F.reverse(letters), "")
    return [F.octet_length(col).desc(), back] if terminated else [back]


def final_order(df: DataFrame, stream: str, block: str = "block_id", prior: str = "rid", more: list[str] | None = None) -> DataFrame:
    """df with rank (from 1): the carried order after the stream, as one window. more: predictors before it, nearest first."""
    keys = token_keys(stream)
    for m in more or []:
        keys += token_keys(m)
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(block).orderBy(*keys, F.col(prior))))


def compare_orders(df: DataFrame, target: str, choices: dict[str, list[str]], block: str = "block_id", prior: str = "rid") -> DataFrame:
    """Per block and choice of predictors (nearest first): runs of the target in that order."""
    out = None
    for name, chain in choices.items():
        keys = [k for c in chain for k in token_keys(c)]
        w = Window.partitionBy(block).orderBy(*keys, F.col(prior))
        one = df.withColumn("__last", F.lag(target).over(w)).groupBy(block).agg(F.sum((F.col("__last").isNull() | (F.col("__last") != F.col(target))).cast("long")).alias("runs"), F.count("*").alias("n"))
        one = one.withColumn("predictors", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


def fd_confidence(df: DataFrame, pairs: list[tuple[str, str]]) -> DataFrame:
    """a, b, confidence of a -> b, base rate of b, rows per key: one aggregation over the rows in long form."""
    each = F.explode(F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b"), F.col(a).cast("string").alias("x"), F.col(b).cast("string").alias("y")) for a, b in pairs]))
    cells = df.select(each.alias("p")).select("p.*").groupBy("a", "b", "x", "y").agg(F.count("*").alias("n"))
    keys = cells.groupBy("a", "b", "x").agg(F.max("n").alias("most"), F.sum("n").alias("n"))
    conf = keys.groupBy("a", "b").agg((F.sum("most") / F.sum("n")).alias("confidence"), (F.sum("n") / F.count("*")).alias("rows_per_key"))
    base = cells.groupBy("a", "b", "y").agg(F.sum("n").alias("n")).groupBy("a", "b").agg((F.max("n") / F.sum("n")).alias("base_rate"))
    return conf.join(base, ["a", "b"])


def mutual_information(df: DataFrame, pairs: list[tuple[str, str]]) -> DataFrame:
    """a, b, h_a, h_b, h_ab, mutual: bits, from one aggregation in long form."""
    each = F.explode(F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b"), F.col(a).cast("string").alias("x"), F.col(b).cast("string").alias("y")) for a, b in pairs]))
    cells = df.select(each.alias("p")).select("p.*").groupBy("a", "b", "x", "y").agg(F.count("*").alias("n"))
    h = lambda: F.log2(F.sum("n")) - F.sum(F.col("n") * F.log2("n")) / F.sum("n")
    joint = cells.groupBy("a", "b").agg(h().alias("h_ab"))
    one = cells.groupBy("a", "b", "x").agg(F.sum("n").alias("n")).groupBy("a", "b").agg(h().alias("h_a"))
    two = cells.groupBy("a", "b", "y").agg(F.sum("n").alias("n")).groupBy("a", "b").agg(h().alias("h_b"))
    return joint.join(one, ["a", "b"]).join(two, ["a", "b"]).withColumn("mutual", F.col("h_a") + F.col("h_b") - F.col("h_ab"))


def branching(edges: list[tuple[str, str, float]], streams: list[str], depth: int = 4) -> dict[str, str | None]:
    """Parents of greatest total gain without cycles (Chu-Liu/Edmonds); chains beyond the depth are cut."""
    best = _edmonds({(a, b): g for a, b, g in edges if g > 0}, streams)
    parents: dict[str, str | None] = {s: best.get(s) for s in streams}
    for s in streams:
        while len(planner.ancestors(s, parents)) > depth:
            chain = planner.ancestors(s, parents)
            parents[chain[depth - 1]] = None
    return parents


def _edmonds(gain: dict[tuple[str, str], float], nodes: list[str]) -> dict[str, str]:
    root = ""
    weight = {(root, n): 0.0 for n in nodes} | gain

    def solve(edges: dict[tuple, float], names: list) -> dict:
        into = {}
        for (a, b), w in edges.items():
            if b != root and a != b and (b not in into or w > edges[into[b], b]):
                into[b] = a
        for start in names:
            seen, n = [], start
            while n in into and n not in seen:
                seen.append(n)
                n = into[n]
            if n not in into:
                continue
            cycle = seen[seen.index(n) :]
            inside, joint = set(cycle), ("+", *cycle)
            merged, origin = {}, {}
            for (a, b), w in edges.items():
                if a in inside and b in inside:
                    continue
                x, y = (joint if a in inside else a), (joint if b in inside else b)
                value = w - edges[into[b], b] if b in inside else w
                if (x, y) not in merged or value > merged[x, y]:
                    merged[x, y], origin[x, y] = value, (a, b)
            chosen = solve(merged, [k for k in names if k not in inside] + [joint])
            out = {n: into[n] for n in cycle}
            for b, a in chosen.items():
                u, v = origin[a, b]
                out[v] = u
            return out
        return into

    return {b: a for b, a in solve(weight, list(nodes)).items() if a != root}


def sample_blocks(df: DataFrame, order: list[str] | None, rows: int) -> DataFrame:
    """At most so many rows that lie together: the first in the order, or the first of the scan."""
    return (df.orderBy(*order) if order else df).limit(rows)


def gains(sample: DataFrame, pairs: list[tuple[str, str]], order: list[str]) -> DataFrame:
    """parent, child, alone, predicted, gain in bytes: one task per pair over the (bounded) sample."""
    cols = sorted({c for p in pairs for c in p})
    rows = sample.select(*[F.col(c).cast("string").alias(c) for c in cols], F.row_number().over(Window.orderBy(*order)).alias("__n"))
    dealt = rows.select(F.explode(F.array(*[F.struct(F.lit(a).alias("parent"), F.lit(b).alias("child"), F.col(a).alias("x"), F.col(b).alias("y")) for a, b in pairs])).alias("p"), "__n").select("p.*", "__n")

    def measure(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("__n")
        x, y = pa.array(pdf["x"], pa.string()), pa.array(pdf["y"], pa.string())
        alone = min(len(codecs.encode(y, c, want_perm=False).data) for c in ("cot", "bz2", "zlib"))
        with_parent = len(encode_chain(pa.table({"x": x, "y": y}), ["x", "y"])["y"].data)
        return pd.DataFrame({"parent": [pdf["parent"].iloc[0]], "child": [pdf["child"].iloc[0]], "alone": [alone], "predicted": [with_parent], "gain": [alone - with_parent]})

    return dealt.groupBy("parent", "child").applyInPandas(measure, "parent string, child string, alone long, predicted long, gain long")


def _leaf_bits(counts: pd.Series) -> float:
    """Bits of the classes of one leaf, and of telling how often each occurs."""
    n = counts.to_numpy(float)
    total = n.sum()
    return float(-(n * np.log2(n / total)).sum() + 0.5 * (len(n) - 1) * np.log2(total + 1))


def tree_gains(rows: pd.DataFrame, target: str, features: list[str], depth: int = 2) -> dict[str, float]:
    """feature -> bits that it saves in a classification tree of the target. A node splits by all values of the feature that
    leaves the least bits, as long as that is less than before; features further down save what is left."""
    filled, keys, out = rows.fillna("\0"), [], {}
    bits = _leaf_bits(filled[target].value_counts()) if len(rows) else 0.0
    for _ in range(depth):
        best, name = bits, None
        for f in features:
            if f not in keys and f != target:
                cells = filled.groupby([*keys, f, target], sort=False).size()
                found = float(cells.groupby(level=list(range(len(keys) + 1)), sort=False).agg(_leaf_bits).sum())
                if found < best:
                    best, name = found, f
        if name is None:
            break
        out[name] = bits - best
        keys.append(name)
        bits = best
    return out


def discover(df: DataFrame, streams: list[str], order: list[str], sample_rows: int = 20_000, lift: float = 0.05, rows_per_key: float = 4.0, depth: int = 4, method: str = "gain") -> dict[str, str | None]:
    """Parents of streams: a screen by dependency confidence, then measured gains on a bounded sample, then a branching.

    method="tree": edges weighed by what the splits of a classification tree of each stream save, see `tree_gains`."""
    from ..plans.lineage import pin

    sample = pin(sample_blocks(df.select(*dict.fromkeys([*streams, *order])), order, sample_rows))
    screen = fd_confidence(sample, list(permutations(streams, 2))).collect()
    kept = [(r["a"], r["b"]) for r in screen if r["confidence"] - r["base_rate"] >= lift and r["rows_per_key"] >= rows_per_key]
    if not kept:
        return dict.fromkeys(streams)
    if method == "tree":
        table = sample.select(*[F.col(c).cast("string").alias(c) for c in streams]).toPandas()  # sample_rows at most
        edges = [(a, b, g / 8) for b in streams for a, g in tree_gains(table, b, [x for x, y in kept if y == b]).items()]
    else:
        edges = [(r["parent"], r["child"], float(r["gain"])) for r in gains(sample, kept, order).collect()]
    return branching([e for e in edges if math.isfinite(e[2])], streams, depth)

"""Mixing sources to target weights by temperature, realised as budgeted block permutations.

Weights are w_i = p_i ^ a / sum of p_j ^ a, with p_i the token share of source i: a = 1 keeps shares, a = 0 levels
them. The exponent is bisected, several levels in each pass over the table of sources (the driver sees scalars only),
to the least one whose weights have at most a target entropy and repeat no source more than a limit. The target is given in nats, or as a
level between the entropy of the shares (0) and that of even weights (1), which makes sense for any sources. The budget is a number of
tokens, or None: then it is the least with which every document of every source is used at least once.

A source with weight w_i gets quota = floor(w_i x budget) tokens, all its tokens at least where the budget is None:
whole epochs, then a part of one more. Documents are dealt by a hash of their id to `BLOCKS` blocks of each source, or
more where these would exceed `block_tokens`; each epoch orders the blocks of a source anew by a hash
of (seed, epoch, source, block), and the last epoch takes blocks in that order while they fit into the quota. Of the
first block that doesn't, it takes the documents that still fit, in the order of a hash, so that a source of any size
falls short of its quota by less than each document that is left in that block. The prefix sums behind that run in 256
slices per source, so a source with most of the rows is not one task.

Position in [0, 1) interleaves the sources at their own pace; `in_order` deals the mix by ranges of position and sorts
each, so that files written from it hold the permutation. Hashes are parts of MD5, which SQL engines share.

All steps but the filling of those blocks, a stream over their sorted documents, are DataFrame expressions. Documents meet only aggregated tables, one row a source and one a block, by broadcast
up to a counted number of rows and by salted keys beyond it; texts are shuffled in the latter case only, and by `in_order`.

Defined cases: null text is empty; a null source is the empty source; a document without tokens goes with its block; a
source without tokens has no weight and is used once; null ids are dealt by a hash of their row; repeated rows are
rows; very long texts count like others, one that exceeds what is left of a quota is skipped in the last epoch; an empty table gives no rows; columns of docs are kept and not looked at, whatever their names.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import fresh, pin, text_of, tidied

SLICES, BROADCAST_ROWS, SALTS, BLOCKS = 256, 50_000, 16, 256


@dataclass(frozen=True)
class Weights:
    """exponent, entropy of the weights in nats, budget in tokens, largest number of repetitions, sum of p ^ exponent."""

    exponent: float
    entropy: float
    budget: float
    repeats: float
    norm: float
    tokens: int


def words(text_col: str = "text") -> Column:
    """Tokens of a text, counted as runs of anything but white space."""
    return F.regexp_count(text_of(text_col), F.lit(r"[^\x20\x09-\x0D]+")).cast("long")


def _measure(sources: DataFrame, exponents: list[float], budget: float | None) -> list[Weights]:
    """The measures at each exponent, from one pass over the sources (tokens > 0)."""
    total, top, low = sources.agg(F.sum("tokens"), F.max("tokens"), F.min("tokens")).first() if exponents else (0, 0, 0)
    if not total:
        return [Weights(a, 0.0, 0.0, 1.0, 1.0, 0) for a in exponents]
    p = F.col("tokens") / F.lit(float(total))
    sums = sources.agg(*[x for a in exponents for x in (F.sum(F.pow(p, F.lit(a))), F.sum(F.pow(p, F.lit(a)) * F.log(p)))]).first()
    out = []
    for k, a in enumerate(exponents):
        z, zl = sums[2 * k], sums[2 * k + 1]
        pace = lambda t: (t / total) ** (a - 1) / z  # noqa: B023, E731  repetitions at a budget of all tokens
        b = total / min(pace(top), pace(low)) if budget is None else budget
        out.append(Weights(a, math.log(z) - a * zl / z, b, b / total * max(pace(top), pace(low)), z, total))
    return out


def bisect(sources: DataFrame, entropy: float | None = None, repeats: float | None = None, budget: float | None = None, level: float | None = None, passes: int = 6, ways: int = 64) -> Weights:
    """The least exponent in [0, 1] with at most the entropy (nats) or level, and at most the repetitions. All fall as it grows."""
    if entropy is None and repeats is None and level is None:
        raise ValueError("give a target entropy or level, or a repetition limit")
    sources = sources.where("tokens > 0")
    if level is not None:
        even, natural = _measure(sources, [0.0, 1.0], budget)
        entropy = min([natural.entropy + level * (even.entropy - natural.entropy), *([] if entropy is None else [entropy])])
    low, high = 0.0, 1.0
    fits = lambda w: (entropy is None or w.entropy <= entropy + 1e-12) and (repeats is None or w.repeats <= repeats + 1e-12)
    for _ in range(passes):
        grid = [low + (high - low) * k / ways for k in range(ways + 1)]
        found = _measure(sources, grid, budget)
        k = next((k for k, w in enumerate(found) if fits(w)), ways)
        if k == 0:
            return found[0]
        low, high = grid[k - 1], grid[k]
    return found[k]


def attach(big: DataFrame, small: DataFrame, on: Column, rows: int, how: str = "inner") -> DataFrame:
    """big joined with a small side of a counted size: by broadcast up to BROADCAST_ROWS rows, else by salted keys, so
    that one key is SALTS tasks."""
    if rows <= BROADCAST_ROWS:
        return big.join(F.broadcast(small), on, how)
    mine, theirs = fresh(big, "__salt"), fresh(big, "__salt_of")
    dealt = big.withColumn(mine, F.pmod(F.monotonically_increasing_id(), F.lit(SALTS)).cast("int"))
    copies = small.withColumn(theirs, F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return dealt.join(copies, on & (F.col(mine) == F.col(theirs)), how).drop(mine, theirs)


def digits(n: int, *cols: Column) -> Column:
    """The first n hex digits of an MD5 of cols as a number, n at most 15."""
    return F.conv(F.substring(F.md5(F.concat_ws("/", *[c.cast("string") for c in cols]).cast("binary")), 1, n), 16, 10).cast("long")


def unit(*cols: Column) -> Column:
    """A hash of cols in [0, 1)."""
    return digits(13, *cols) / F.lit(float(1 << 52))


def _fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (src, room, tokens, row), those of a source together -> the rows that fit into the room, first come first."""
    now, left = None, 0
    for batch in batches:
        out = []
        for src, room, tokens, row in zip(*(batch.column(k).to_pylist() for k in range(4))):
            if src != now:
                now, left = src, room
            if tokens <= left:
                left -= tokens
                out.append(row)
        yield pa.RecordBatch.from_arrays([pa.array(out, pa.int64())], names=["row"])


def mix(
    docs: DataFrame, id_col: str = "doc_id", source_col: str = "source", text_col: str = "text", tokens: Column | None = None,
    entropy: float | None = None, repeats: float | None = None, budget: float | None = None, block_tokens: int = 100_000, seed: int = 7, level: float | None = None,
) -> tuple[DataFrame, Weights, dict[str, str]]:
    """The rows of docs as often as the mix uses them; the weights; and the names of the columns that were added:
    tokens, block, epoch, position, copies, weight, quota, place (of a document in its block)."""
    name = {}
    for k in ("tokens", "src", "block", "plan_src", "plan_blocks", "plan_full", "plan_rest", "plan_pace", "weight", "quota", "cut_src", "cut_block", "row", "fill_row", "copies", "epoch", "position", "place"):
        name[k] = fresh(docs, f"__mix_{k}")
    c = {k: F.col(v) for k, v in name.items()}
    count = words(text_col) if tokens is None else tokens
    source, dealt = F.coalesce(F.col(f"`{source_col}`").cast("string"), F.lit("")), digits(15, F.lit(seed), F.col(f"`{id_col}`"))
    dealt = F.when(F.col(f"`{id_col}`").isNull(), digits(15, F.lit(seed), F.lit("row"), F.monotonically_increasing_id())).otherwise(dealt)
    place = F.monotonically_increasing_id()
    slim = pin(docs.select(source.alias("src"), dealt.alias("dealt"), count.alias("tokens"), place.alias("row")))
    sources = pin(slim.groupBy("src").agg(F.sum("tokens").alias("tokens")))
    w = bisect(sources, entropy, repeats, budget, level)
    share = F.pow(F.col("tokens") / F.lit(float(max(w.tokens, 1))), F.lit(w.exponent)) / F.lit(w.norm)
    quota = F.floor(F.col("weight") * F.lit(w.budget) + F.lit(1e-6)).cast("long")
    quota = F.greatest(quota, F.col("tokens")) if budget is None else quota
    plan = sources.select("src", "tokens", F.when(F.col("tokens") > 0, share).otherwise(0.0).alias("weight")).withColumn("quota", quota)
    quota = F.col("quota")
    plan = plan.select(
        F.col("src").alias(name["plan_src"]),
        F.greatest(F.lit(BLOCKS), F.ceil(F.col("tokens") / block_tokens)).cast("long").alias(name["plan_blocks"]),
        F.when(F.col("tokens") > 0, F.floor(quota / F.col("tokens"))).otherwise(1).cast("long").alias(name["plan_full"]),
        F.when(F.col("tokens") > 0, quota % F.col("tokens")).otherwise(0).cast("long").alias(name["plan_rest"]),
        F.when(F.col("tokens") > 0, quota / F.col("tokens")).otherwise(1.0).cast("double").alias(name["plan_pace"]),
        F.col("weight").alias(name["weight"]),
        quota.alias(name["quota"]),
    )
    n_sources = sources.count()
    order = lambda epoch, src, block: unit(F.lit(seed), epoch, src, block)
    blocks = (
        attach(slim, plan, F.col("src") == c["plan_src"], n_sources)
        .groupBy("src", F.pmod("dealt", c["plan_blocks"]).alias("block"), c["plan_full"], c["plan_rest"])
        .agg(F.sum("tokens").alias("tokens"))
        .where(c["plan_rest"] > 0)
        .withColumn("u", order(c["plan_full"], F.col("src"), F.col("block")))
        .withColumn("slice", F.floor(F.col("u") * SLICES).cast("int"))
    )
    past = Window.partitionBy("src").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    slices = blocks.groupBy("src", "slice").agg(F.sum("tokens").alias("n")).select("src", "slice", F.coalesce(F.sum("n").over(past), F.lit(0)).alias("base"))
    upto = Window.partitionBy("src", "slice").orderBy("u", "block").rowsBetween(Window.unboundedPreceding, 0)
    summed = pin(blocks.withColumn("sum", F.sum("tokens").over(upto)).join(slices, ["src", "slice"]).select("src", "block", "tokens", (F.col("base") + F.col("sum")).alias("sum"), c["plan_rest"], c["plan_full"]))
    cut = pin(summed.where(F.col("sum") <= c["plan_rest"]).select(F.col("src").alias(name["cut_src"]), F.col("block").alias(name["cut_block"])))
    room = c["plan_rest"] - F.col("sum") + F.col("tokens")
    partly = summed.where((F.col("sum") > c["plan_rest"]) & (room > 0)).select(F.col("src").alias(name["cut_src"]), F.col("block").alias(name["cut_block"]), room.alias("room"), c["plan_full"])
    partly = attach(partly, plan.drop(name["plan_full"]), c["cut_src"] == c["plan_src"], n_sources).select(*partly.columns, c["plan_blocks"])
    some = attach(slim, partly, (F.col("src") == c["cut_src"]) & (F.pmod("dealt", c["plan_blocks"]) == c["cut_block"]), n_sources)
    some = some.withColumn("u", order(c["plan_full"], F.col("src"), F.col("dealt"))).repartition("src").sortWithinPartitions("src", "u", "row")
    filled = pin(some.select("src", "room", "tokens", "row").mapInArrow(tidied(_fill), "row long").select(F.col("row").alias(name["fill_row"])))
    own = docs.withColumns({name["tokens"]: count, name["src"]: source, name["block"]: dealt, name["place"]: dealt, name["row"]: place})
    own = attach(own, plan, c["src"] == c["plan_src"], n_sources)
    own = own.withColumn(name["block"], F.pmod(c["block"], c["plan_blocks"]))
    own = attach(own, cut, (c["src"] == c["cut_src"]) & (c["block"] == c["cut_block"]), cut.count(), "left")
    own = attach(own, filled, c["row"] == c["fill_row"], filled.count(), "left")
    own = own.withColumn(name["copies"], c["plan_full"] + (c["cut_src"].isNotNull() | c["fill_row"].isNotNull()).cast("long")).where(c["copies"] > 0)
    out = own.withColumn(name["epoch"], F.explode(F.sequence(F.lit(0).cast("long"), c["copies"] - 1)))
    out = out.withColumn(name["position"], (c["epoch"] + order(c["epoch"], c["src"], c["block"])) / F.greatest(c["plan_pace"], c["copies"].cast("double")))
    added = ["tokens", "block", "epoch", "position", "copies", "weight", "quota", "place"]
    return out.select(*[F.col(f"`{x}`") for x in docs.columns], *[name[k] for k in added]), w, {k: name[k] for k in added}


def in_order(mixed: DataFrame, names: dict[str, str]) -> DataFrame:
    """The rows of a mix by position, those of a block together: ranges of it are sorted partitions, in order."""
    order = [names[k] for k in ("position", "block", "place", "epoch")]
    return mixed.repartitionByRange(*order).sortWithinPartitions(*order)

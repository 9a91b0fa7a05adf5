"""Cost and accuracy measures, over archives and over raw streams."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .relational import _bytes


def sizes(archive: DataFrame, by: tuple[str, ...] = ("dataset", "stream")) -> DataFrame:
    """Raw and packed bytes with totals (rollup), ratio, bits per token and per input byte."""
    out = archive.rollup(*by).agg(F.sum("raw_bytes").alias("raw_bytes"), F.sum("packed_bytes").alias("packed_bytes"), F.sum("n_tokens").alias("n_tokens"))
    return out.withColumns({"ratio": F.col("raw_bytes") / F.col("packed_bytes"), "bits_per_token": 8 * F.col("packed_bytes") / F.col("n_tokens"), "bits_per_byte": 8 * F.col("packed_bytes") / F.col("raw_bytes")})


def versus(a: DataFrame, b: DataFrame, name_a: str = "a", name_b: str = "b") -> DataFrame:
    """Packed bytes of two archives per stream, and their ratio a : b."""
    one = lambda x, n: x.groupBy("stream").agg(F.sum("packed_bytes").alias(n))
    return one(a, name_a).join(one(b, name_b), "stream", "full").withColumn("ratio", F.col(name_a) / F.col(name_b))


def reduction(alone: DataFrame, predicted: DataFrame, baseline: DataFrame) -> DataFrame:
    """Per stream: baseline, alone and predicted bytes, the share saved against alone, and baseline : predicted."""
    one = lambda x, n: x.groupBy("stream").agg(F.sum("packed_bytes").alias(n))
    out = one(baseline, "baseline").join(one(alone, "alone"), "stream").join(one(predicted, "predicted"), "stream")
    return out.withColumns({"reduction": 1 - F.col("predicted") / F.col("alone"), "factor": F.col("baseline") / F.col("predicted")})


def speed(archive: DataFrame) -> DataFrame:
    """MB a second of packing, per stream and codec."""
    return archive.groupBy("stream", "codec").agg((F.sum("raw_bytes") / F.sum("encode_ns") * 1e3).alias("mb_per_s"))


def weight(archive: DataFrame) -> DataFrame:
    """Share of all packed bytes per stream."""
    out = archive.groupBy("stream").agg(F.sum("packed_bytes").alias("packed_bytes"))
    whole = F.sum("packed_bytes").over(Window.partitionBy(F.lit(0)))  # one row a stream
    return out.withColumn("share", F.col("packed_bytes") / whole)


def size_class(packed: Column) -> Column:
    return F.when(packed <= 1000, "tiny").when(packed <= 20_000, "small").otherwise("large")


def size_classes(pairs: DataFrame, a: str, b: str) -> DataFrame:
    """Wins of a over b by size class of b."""
    return pairs.groupBy(size_class(F.col(b)).alias("size_class")).agg(F.count("*").alias("streams"), F.sum((F.col(a) < F.col(b)).cast("long")).alias("wins"), (F.sum(a) / F.sum(b)).alias("ratio"))


def linearity(points: DataFrame, x: str, y: str) -> DataFrame:
    return points.agg(F.regr_slope(y, x).alias("slope"), F.regr_r2(y, x).alias("r2"), F.count("*").alias("points"))


def memory(tokens: int, raw_bytes: int, int_bytes: int = 4) -> dict[str, int]:
    """Working memory of the orders: two integers a token, against three integers a byte for suffix sorting."""
    return {"transform": 2 * int_bytes * tokens, "suffix_sort": 3 * int_bytes * raw_bytes}


def runs(seq: DataFrame) -> DataFrame:
    """block_id, n, runs of a byte sequence (block_id, i, x)."""
    w = Window.partitionBy("block_id").orderBy("i")
    changed = seq.withColumn("__l", F.lag("x").over(w))
    return changed.groupBy("block_id").agg(F.count("*").alias("n"), F.sum((F.col("__l").isNull() | (F.col("__l") != F.col("x"))).cast("long")).alias("runs"))


def entropy(values: DataFrame, by: list[str], symbol: str) -> DataFrame:
    """Order-0 entropy in bits of a symbol within each group."""
    counts = values.groupBy(*by, symbol).agg(F.count("*").alias("c"))
    return counts.groupBy(*by).agg(F.sum("c").alias("n"), (F.log2(F.sum("c")) - F.sum(F.col("c") * F.log2("c")) / F.sum("c")).alias("h0"))


def context_entropy(df: DataFrame, stream: str, k: int | None, block: str = "block_id", rid: str = "rid") -> DataFrame:
    """Entropy of a byte given the k bytes before it in its token (None: all of them)."""
    key = F.col("key") if k is None else F.substring("key", 1, k)
    counts = _bytes(df, stream, block, rid, True).groupBy(key.alias("ctx"), "byte").agg(F.count("*").alias("c"))
    total = counts.groupBy("ctx").agg(F.sum("c").alias("t"), F.sum(F.col("c") * F.log2("c")).alias("s"))
    return total.agg(F.sum("t").alias("n"), F.count("*").alias("contexts"), (F.sum(F.col("t") * F.log2("t") - F.col("s")) / F.sum("t")).alias("h"))


def column_profile(df: DataFrame, stream: str, block: str = "block_id", rid: str = "rid") -> DataFrame:
    """Per byte-column: rows, alphabet, ends of tokens, and packed cost as entropy in bytes."""
    rows = _bytes(df, stream, block, rid, True)
    cost = entropy(rows, ["pos"], "byte").select("pos", (F.col("n") * F.col("h0") / 8).alias("cost_bytes"))
    return rows.groupBy("pos").agg(F.count("*").alias("n"), F.countDistinct("byte").alias("alphabet"), F.sum((F.col("byte") == "00").cast("long")).alias("ends")).join(cost, "pos")


def perm_motion(df: DataFrame, stream: str, block: str = "block_id", rid: str = "rid") -> DataFrame:
    """Per byte-column: how many rows stand elsewhere in the carried order than one column before."""
    rows = _bytes(df, stream, block, rid, False)
    now = F.row_number().over(Window.partitionBy("block_id", "pos").orderBy("key", "rid"))
    placed = rows.withColumn("place", now)
    last = F.lag("place").over(Window.partitionBy("block_id", "rid").orderBy("pos"))
    return placed.withColumn("last", last).where("last is not null").groupBy("block_id", "pos").agg(F.count("*").alias("n"), F.sum((F.col("place") != F.col("last")).cast("long")).alias("moved"))


def width(df: DataFrame, streams: list[str]) -> DataFrame:
    """Average, least and greatest bytes of a token per stream, and the share of distinct values."""
    each = F.explode(F.array(*[F.struct(F.lit(s).alias("stream"), F.col(s).cast("string").alias("token")) for s in streams]))
    rows = df.select(each.alias("t")).select("t.*")
    return rows.groupBy("stream").agg(F.count("token").alias("n"), F.avg(F.octet_length("token")).alias("avg_width"), F.min(F.octet_length("token")).alias("min_width"), F.max(F.octet_length("token")).alias("max_width"))


def lossy_error(pairs: DataFrame, a: str, b: str) -> DataFrame:
    gap = F.abs(F.col(a) - F.col(b))
    return pairs.agg(F.max(gap).alias("max_error"), F.avg(gap).alias("mean_error"), F.avg((F.col(a) == F.col(b)).cast("double")).alias("exact_share"))

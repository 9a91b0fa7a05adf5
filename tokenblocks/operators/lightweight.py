"""Lightweight column codes: dictionaries, NULL suppression, deltas, bitmaps, joint codes of pairs."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .blocks import number


def dictionary(df: DataFrame, column: str) -> DataFrame:
    """value, code (from 0, in the order of values). Rows are reduced to distinct values first."""
    return number(df.select(F.col(column).alias("value")).distinct(), ["value"], "code").select("value", "code")


def encode_dictionary(df: DataFrame, column: str, codes: DataFrame) -> DataFrame:
    """df with the code of each value; null has one too, as the dictionary lists it."""
    return df.join(codes.withColumnRenamed("value", "__value"), F.col(column).eqNullSafe(F.col("__value")), "left").drop("__value")


def decode_dictionary(df: DataFrame, column: str, codes: DataFrame) -> DataFrame:
    """df, which has codes, with their values as a column."""
    return df.join(codes.withColumnRenamed("value", column), "code", "left")


def code_bits(distinct: Column) -> Column:
    """Bits of a fixed-length code."""
    return F.greatest(F.ceil(F.log2(distinct)), F.lit(1)).cast("int")


def huffman_bits(df: DataFrame, column: str) -> DataFrame:
    """n, values, h0 and bits: what a Huffman code of the dictionary's codes takes a row, beside the entropy.

    Only how many values have each count meets in one task: of n rows that is the root of 2 n rows at most."""
    import pandas as pd

    from ..functions.kernels import coders

    counts = df.groupBy(column).agg(F.count("*").alias("c")).groupBy("c").agg(F.count("*").alias("values"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        c, k = pdf["c"].to_numpy(), pdf["values"].to_numpy()
        n = float((c * k).sum())
        return pd.DataFrame({"n": [int(n)], "values": [int(k.sum())], "h0": [float(-(k * c / n * np.log2(c / n)).sum())], "bits": [coders.huffman_cost(dict(zip(c.tolist(), k.tolist()))) / n]})

    return counts.groupBy(F.lit(1).alias("one")).applyInPandas(run, "n long, values long, h0 double, bits double")


def suppress_nulls(df: DataFrame, column: str, order: list[str], block: str = "block_id") -> DataFrame:
    """Per block: rows, nulls, and rows that have a value. Their places are the bitmaps of `null_bitmap`."""
    present = F.when(F.col(column).isNotNull(), F.col("rid"))
    return df.groupBy(block).agg(F.count("*").alias("n"), F.sum(F.col(column).isNull().cast("long")).alias("nulls"), F.count(present).alias("kept"))


def null_bitmap(df: DataFrame, column: str, rid: str = "rid", block: str = "block_id") -> DataFrame:
    """block_id, bucket, bits: the rows of a block that have a value, in buckets of 32,768 rows."""
    kept = df.where(F.col(column).isNotNull())
    return kept.groupBy(F.col(block).alias("block_id"), F.bitmap_bucket_number(F.col(rid) + 1).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(F.col(rid) + 1)).alias("bits"))


def present_rows(bitmaps: DataFrame) -> DataFrame:
    """block_id, rid of the rows that have a value, from their bitmaps."""
    byte = F.posexplode(F.transform(F.sequence(F.lit(0), F.length("bits") - 1), lambda k: F.conv(F.hex(F.substring(F.col("bits"), k + 1, F.lit(1))), 16, 10).cast("int"))).alias("at", "byte")
    bits = bitmaps.select("block_id", "bucket", byte).where("byte <> 0").select("block_id", "bucket", "at", "byte", F.explode(F.array(*map(F.lit, range(8)))).alias("bit"))
    return bits.where("shiftright(byte, bit) % 2 = 1").select("block_id", ((F.col("bucket") - 1) * 32_768 + F.col("at") * 8 + F.col("bit")).cast("int").alias("rid"))


def delta(df: DataFrame, keys: list[str], order: list[str], block: str = "block_id") -> DataFrame:
    """Each key less the one before it in its block; the first is kept."""
    w = Window.partitionBy(block).orderBy(*order)
    return df.withColumns({f"d_{k}": F.col(k) - F.coalesce(F.lag(k).over(w), F.lit(0)) for k in keys})


def undelta(df: DataFrame, keys: list[str], order: list[str], block: str = "block_id") -> DataFrame:
    w = Window.partitionBy(block).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return df.withColumns({k: F.sum(f"d_{k}").over(w) for k in keys})


def bitmap(df: DataFrame, column: str, rid: str = "rid", block: str = "block_id") -> DataFrame:
    """block_id, value, bucket, bits: one bitmap per value, in buckets of 32,768 rows."""
    return df.groupBy(F.col(block).alias("block_id"), F.col(column).alias("value"), F.bitmap_bucket_number(F.col(rid) + 1).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(F.col(rid) + 1)).alias("bits"))


def bitmap_runs(df: DataFrame, column: str, rid: str = "rid", block: str = "block_id") -> DataFrame:
    """The run-compressed index: block_id, value, start, length of each run of rows with a value."""
    w = Window.partitionBy(block).orderBy(rid)
    own = Window.partitionBy(block, column).orderBy(rid)
    island = F.row_number().over(w) - F.row_number().over(own)
    return df.withColumn("__g", island).groupBy(F.col(block).alias("block_id"), F.col(column).alias("value"), "__g").agg(F.min(rid).alias("start"), F.count("*").alias("length")).drop("__g")


def bitmap_and_counts(a: DataFrame, b: DataFrame) -> DataFrame:
    """How many rows have each pair of values, from two indexes: the bitmaps of a bucket are met and counted."""
    met = a.select("block_id", "bucket", F.col("value").alias("a"), F.col("bits")).join(b.select("block_id", "bucket", F.col("value").alias("b"), F.col("bits").alias("bits_b")), ["block_id", "bucket"])
    both = met.select("block_id", "bucket", "a", "b", F.explode(F.array("bits", "bits_b")).alias("bits")).groupBy("block_id", "bucket", "a", "b").agg(F.bitmap_and_agg("bits").alias("bits"))
    return both.groupBy("a", "b").agg(F.sum(F.bitmap_count("bits")).alias("n"))


def pair_codes(df: DataFrame, a: str, b: str) -> DataFrame:
    """Entropies of two columns and of their pairs: h_pair <= h_a + h_b, in bits a row."""
    from .correlate import mutual_information

    return mutual_information(df, [(a, b)])


def pair_code_table(df: DataFrame, a: str, b: str, most: int = 1 << 16) -> DataFrame:
    """The joint code of two columns: a, b, n, code (bits as text) of each pair, by a canonical Huffman code of their counts.

    A dictionary of pairs has to be small; more than `most` pairs raise an error."""
    import pandas as pd

    from ..functions.kernels import coders

    counts = df.groupBy(F.col(a).alias("a"), F.col(b).alias("b")).agg(F.count("*").alias("n"))
    found = counts.limit(most + 1).count()
    if found > most:
        raise ValueError(f"more than {most} pairs")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["n", "a", "b"], ascending=[False, True, True], na_position="first").reset_index(drop=True)
        lengths = coders.code_lengths(pdf["n"].to_numpy()) if len(pdf) > 1 else np.ones(len(pdf), np.int64)
        order, code, last, out = np.argsort(lengths, kind="stable"), 0, 0, [""] * len(pdf)
        for k in order.tolist():
            code <<= int(lengths[k]) - last
            last = int(lengths[k])
            out[k] = f"{code:0{last}b}"
            code += 1
        return pdf.assign(code=out)

    return counts.groupBy(F.lit(1).alias("one")).applyInPandas(lambda pdf: run(pdf[["a", "b", "n"]]), counts.withColumn("code", F.lit("")).schema)

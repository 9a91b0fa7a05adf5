"""Cutting ordered rows into blocks on row edges."""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, GroupedData, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.lineage import pin

TOKENS_PER_BLOCK = 131_072


def assign(df: DataFrame, order: list[str], tokens_per_block: int = TOKENS_PER_BLOCK, group: list[str] | None = None, most_bytes: int | None = None) -> DataFrame:
    """df with block_id and rid (from 0) in the order of `order`.

    most_bytes: a block also ends with the row by which the texts of all rows so far pass a multiple of it. Both numbers rise
    with the rows, so their sum is the same only where both are, and tables of fewer bytes have the blocks they have without it.

    Row numbers come in two levels, so no task sees all rows: rows are dealt to ranges of the order, each range is
    counted, and a row's number is what lies before its range plus its place within it."""
    if group:
        n = F.row_number().over(Window.partitionBy(*group).orderBy(*order)) - 1
        return df.withColumn("__n", n).withColumns({"block_id": F.floor(F.col("__n") / tokens_per_block).cast("long"), "rid": (F.col("__n") % tokens_per_block).cast("int")}).drop("__n")
    n = F.col("__n")
    texts = [c for c, kind in df.dtypes if kind in ("string", "binary")]
    if most_bytes and texts:
        size = sum((F.coalesce(F.octet_length(c), F.lit(0)).cast("long") for c in texts), F.lit(0))
        cut = number(df.withColumn("__size", size), order, size="__size")
        cut = cut.withColumn("block_id", (F.floor(n / tokens_per_block) + F.floor(F.col("__before") / most_bytes)).cast("long"))
        place = F.row_number().over(Window.partitionBy("block_id").orderBy("__n")) - 1
        return cut.withColumn("rid", place.cast("int")).drop("__n", "__before", "__size")
    return number(df, order).withColumns({"block_id": F.floor(n / tokens_per_block).cast("long"), "rid": (n % tokens_per_block).cast("int")}).drop("__n")


def number(df: DataFrame, order: list[str], name: str = "__n", size: str | None = None) -> DataFrame:
    """df with the number of each row (from 0) in an order, without a task that sees all rows. size: a column whose sum over
    the rows before a row becomes its __before.

    Where df is a scan and the order begins with a number or a date, ranges of it are cut at quantiles and counted by
    passes over that column alone, and rows are shuffled once. What joins or aggregates would be computed three times that
    way: it is dealt by Spark's own ranges, as other orders are, and written to be counted."""
    kind = df.schema[order[0]].dataType
    if not isinstance(kind, (T.NumericType, T.DateType)) or re.search(r"\b(Join|Aggregate|Window|Generate)\b", df._jdf.queryExecution().optimizedPlan().toString()):
        return _number_written(df, order, name, size)
    ranged = df.withColumn("__part", _range_of(df, F.unix_date(order[0]) if isinstance(kind, T.DateType) else F.col(order[0])))
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)  # one row a range
    bases, within = _bases(ranged.groupBy("__part"), before, size), Window.partitionBy("__part").orderBy(*order)
    placed = ranged.withColumns({"__at": F.row_number().over(within) - 1} | _running(within, size))
    return _based(placed, bases, name, F.col("__at"), size).drop("__at")


def _bases(ranges: GroupedData, before: Window, size: str | None) -> DataFrame:
    """__part, __base and, with a size, __base_size: rows and sizes of the ranges before."""
    sums = {"__base": F.count("*")} | ({"__base_size": F.sum(size)} if size else {})
    return ranges.agg(*[v.alias(c) for c, v in sums.items()]).select("__part", *[F.coalesce(F.sum(c).over(before), F.lit(0)).alias(c) for c in sums])


def _running(within: Window, size: str | None) -> dict[str, Column]:
    return {"__before": F.coalesce(F.sum(size).over(within.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))} if size else {}


def _based(placed: DataFrame, bases: DataFrame, name: str, at: Column, size: str | None) -> DataFrame:
    made = {name: F.col("__base") + at} | ({"__before": F.col("__base_size") + F.col("__before")} if size else {})
    return placed.join(F.broadcast(bases), "__part").withColumns(made).drop("__part", "__base", "__base_size")


def _range_of(df: DataFrame, key: Column, most: int = 16_384, coarse: int = 64) -> Column:
    """A range that rises with a number: cut at quantiles, and evenly between them. Nulls are the first, NaN is in the last."""
    v = key.cast("double")
    wanted = min(most, 4 * int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    quantiles = [k / min(coarse, wanted) for k in range(min(coarse, wanted) + 1)]
    cuts = df.where(~F.isnan(v)).agg(F.percentile_approx(v, quantiles, 1000)).first()[0]
    cuts = sorted(set(cuts or []))
    if len(cuts) < 2:
        return F.when(v.isNull(), -1).when(v > (cuts[0] if cuts else 0.0), 1).otherwise(0)
    fine = -(-wanted // (len(cuts) - 1))

    def leaf(k: int) -> Column:
        begin, end = cuts[k], cuts[k + 1]
        if not math.isfinite(end - begin):
            return F.lit(k * fine)
        return F.lit(k * fine) + F.greatest(F.lit(0), F.least(F.floor((v - begin) * (fine / (end - begin))), F.lit(fine - 1))).cast("int")

    def tree(low: int, high: int) -> Column:
        """A search among the cuts as compiled comparisons."""
        if high - low == 1:
            return leaf(low)
        middle = (low + high) // 2
        return F.when(v <= cuts[middle], tree(low, middle)).otherwise(tree(middle, high))

    return F.when(v.isNull(), -1).when(F.isnan(v), len(cuts) * fine).otherwise(tree(0, len(cuts) - 1))


def _number_written(df: DataFrame, order: list[str], name: str, size: str | None = None) -> DataFrame:
    ranged = pin(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("__at", F.monotonically_increasing_id()))
    part = F.shiftright("__at", 33)
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)  # one row a range
    bases = _bases(ranged.groupBy(part.alias("__part")), before, size)
    placed = ranged.withColumn("__part", part).withColumns(_running(Window.partitionBy("__part").orderBy("__at"), size))
    return _based(placed, bases, name, F.col("__at").bitwiseAND((1 << 33) - 1), size).drop("__at")


def suggest(avg_width: float, cache_bytes: int = 1 << 20, perm_bytes: int = 4) -> int:
    """Tokens per block such that both orders of a block, and the column in work, stay in the cache."""
    return max(1024, int(cache_bytes / (2 * perm_bytes + 1 + min(avg_width, 8) / 8)))


def rechunk(batches: Iterator[pa.RecordBatch], tokens: int, most_bytes: int | None = None) -> Iterator[pa.Table]:
    """The rows of a task as blocks of so many rows, or of fewer once their bytes reach most_bytes."""
    held: list[pa.RecordBatch] = []
    rows = size = 0
    for batch in batches:
        while batch.num_rows:
            room = tokens - rows
            if most_bytes is not None and batch.num_rows:
                each = max(1, batch.nbytes // batch.num_rows)
                room = min(room, max(1, (most_bytes - size) // each))
            part = batch.slice(0, room)
            held.append(part)
            rows, size = rows + part.num_rows, size + part.nbytes
            batch = batch.slice(part.num_rows)
            if rows >= tokens or most_bytes is not None and size >= most_bytes:
                yield pa.Table.from_batches(held)
                held, rows, size = [], 0, 0
    if rows:
        yield pa.Table.from_batches(held)

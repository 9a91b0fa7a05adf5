"""Scans of plain formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_csv(spark: SparkSession, path: str, schema: str, **options: str) -> DataFrame:
    return spark.read.schema(schema).options(**options).csv(path)


def read_json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def read_fixed(spark: SparkSession, path: str, fields: dict[str, tuple[int, int]]) -> DataFrame:
    """Records of fixed-width fields, one a line: name -> (start from 1, width)."""
    return spark.read.text(path).select(*[F.substring("value", a, w).alias(c) for c, (a, w) in fields.items()])


def read_binary(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.format("binaryFile").load(path).select("path", "length", "content")


def read(spark: SparkSession, path: str, kind: str) -> DataFrame:
    return spark.read.format(kind).load(path)


def star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with the attributes of its order, customer, part and supplier (and the supplier's nation and region)."""
    t = lambda n: table(spark, sf_dir, n)
    nation = t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).drop("r_regionkey")
    supplier = t("supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey"))
    return (
        t("lineitem")
        .join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
        .join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
        .join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    )  # dimensions are broadcast as far as their size allows

"""A training corpus from documents: quality, exact and near duplicates, mixing, packing. Each stage reads what the
stage before it has written."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tokenblocks.llm import exact_dedup, mixing, packing, quality, simhash
from tokenblocks.llm.shared import delete, forget_at_exit, shared_dir, table


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier rejects go."""
    return quality.keep_good(docs, quality.train(docs, table(spark, sf_dir, "labels")))


def exact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts, the row with the largest id stays."""
    return exact_dedup.deduplicate(docs)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of near duplicates, the row with the smallest id stays; shingles are of five words,
    the similarity is 0.8."""
    return simhash.deduplicate(docs, words=5, similarity=0.8)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Weights halfway between shares and even ones; rows of small sources are repeated, at most twice; every document
    is used. The rows are written in the order of the mix."""
    mixed, _, names = mixing.mix(docs, repeats=2.0, level=0.5)
    return mixing.in_order(mixed, names).select(*docs.columns)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Where each piece of each document lies in the packed sequences."""
    from tokenblocks import _tokenizer_assets

    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"), portion=1_000_000, most_words=120_000)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality", quality_stage),
    ("exact_dedup", exact_stage),
    ("near_dedup", near_stage),
    ("mixing", mixing_stage),
    ("packing", packing_stage),
]

#: A fitted classifier and fingerprints by XXH64 aren't expressed in SQL; tests compare with a brute-force version.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of the last stage over documents; the stages between are Parquet in the shared folder."""
    docs, past = table(spark, sf_dir, "documents"), None
    home = f"{shared_dir(spark).rstrip('/')}/pipeline-{uuid.uuid4()}"
    forget_at_exit(spark, home)
    for name, stage in STAGES[:-1]:
        stage(spark, docs, sf_dir).write.parquet(f"{home}/{name}")
        if past:  # what the stage before had read
            delete(spark, past)
        past = f"{home}/{name}"
        docs = spark.read.parquet(past)
    return STAGES[-1][1](spark, docs, sf_dir)

"""A corpus pipeline over ``documents``: language ID, exact dedup, near dedup, repeated passages, packing.

Every stage works on all that its predecessor kept and returns the columns of ``documents``; the last returns where each piece of
each document left is packed. Nulls, empty texts, ties and repeated rows are treated as the operators say.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pairsieve.llm import exact_dedup, language_id, near_dedup, repeated_passages
from pairsieve.llm.common import scratch
from pairsieve.llm.packing import pack


def recognised(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a language: some letters, and at least half of them in the language found."""
    return language_id.keep_recognised(docs, language_id.fit(docs))


def without_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of equal texts stays."""
    return exact_dedup.keep_one(docs)


def without_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked by five-word shingles at a similarity of 0.8 or more stays."""
    return near_dedup.keep_one(docs, k=5, percent=80)


def without_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages that an earlier document holds are cut out of the texts."""
    return repeated_passages.without_repeats(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Where every piece of every document left goes."""
    return pack(docs)


STAGES = [
    ("language ID", recognised),
    ("exact dedup", without_copies),
    ("near dedup", without_near_copies),
    ("repeated passages", without_passages),
    ("packing", packed),
]
#: SQL has no tokenizer, suffix sort or language model; the stages are tested against brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each but the last written and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        path = scratch(spark, name.replace(" ", "-"))
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return STAGES[-1][1](spark, docs, sf_dir)

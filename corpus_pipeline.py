"""The corpus pipeline: each stage takes (spark, docs, sf_dir) and returns a DataFrame.

Stages run in the order of ``STAGES``; each result is written as Parquet and read
again as the next stage's documents. All but the last keep the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from topojoin.llm import cdc_dedup, length_buckets, parity_join, pii_boost, quality_fm
from topojoin.llm.common import mark, new_folder, release, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the factorisation machine does not reject."""
    return quality_fm.keep_good(docs, table(spark, sf_dir, "labels"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: five-word shingles, similarity 0.8 or more."""
    return parity_join.keep_one(docs, words=5, similar=80)


def substrings(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without passages that an earlier one has."""
    return cdc_dedup.dedup(docs)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with personal data replaced by the name of its kind."""
    return pii_boost.redact(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The place of every document: bucket, shard, batch."""
    return length_buckets.pack(docs)


STAGES = [
    ("quality", quality), ("near_duplicates", near_duplicates), ("substrings", substrings),
    ("personal_data", personal_data), ("packing", packing),
]

#: SQL has no form for the trained classifier or the chunk hashes.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in turn. What a stage wrote on its way is deleted when its result is written."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        path = new_folder(spark, f"pipeline-{name}")
        since = mark()
        stage(spark, docs, sf_dir).write.parquet(path)
        release(since)
        docs = spark.read.parquet(path)
    return docs

"""Corpus pipeline: quality rules, language, near-duplicates, repeated strings, packing.

Every stage takes ``(spark, docs, sf_dir)`` and works on all rows that the stage before it kept. All
but the last return the columns of ``documents``. Stages are written as Parquet between each other.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from slabsweep.llm import language_id, packing, quality_rules, simhash_dedup, suffix_dedup
from slabsweep.llm.common import written


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the quality rules keep."""
    return quality_rules.accepted(docs)


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose text has a recognised language."""
    return language_id.accepted(docs)


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of every group of near-duplicates."""
    return simhash_dedup.survivors(docs)


def repeats_removed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, without strings that stand in a document with a smaller id; lengths follow the text."""
    cut = suffix_dedup.without_repeats(docs)
    return cut.withColumn("n_chars", F.char_length("text").cast("long")) if "n_chars" in docs.columns else cut


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of at most 4096 tokens."""
    return packing.packed(docs, packing.word_tokenizer()).withColumnRenamed("id", "doc_id")


STAGES = [
    ("quality_rules", good_quality),
    ("language_id", known_language),
    ("simhash_dedup", one_of_each),
    ("suffix_dedup", repeats_removed),
    ("packing", packed),
]

#: No SQL: a trained network decides in the second stage. Tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = written(docs, f"stage-{name}")
    return docs

"""A training-data pipeline over ``documents``: quality rules, near duplicates, repeated passages, personal data, packing.

Each stage takes (spark, docs, sf_dir), works on all that its predecessor kept, and
returns a frame that is written as Parquet and read again as the next one's ``docs``.
All but the last return the columns of ``documents``. Stages handle nulls in any
column, empty and very long texts, repeated rows, empty tables and extra columns, as
their operators' docstrings define.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from ngramspark.llm import jaccard, packing, pii, quality, substrings
from ngramspark.llm.frames import drop, drop_at_end, shared_folder
from ngramspark.shipping import ship


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the current policy keeps."""
    ship(spark)
    return quality.keep(docs)


def ngram_jaccard(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of equal or near-duplicate texts: that with the least id."""
    ship(spark)
    return jaccard.keep_one(docs)


def substring_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the passages of 35 words or more that occur elsewhere too."""
    ship(spark)
    return substrings.remove(docs)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts with personal data replaced by its kind."""
    return pii.redact(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents' tokens in sequences of 4096."""
    ship(spark)
    return packing.pack(docs)


STAGES = [
    ("quality_rules", quality_rules),
    ("ngram_jaccard", ngram_jaccard),
    ("substring_dedup", substring_dedup),
    ("personal_data", personal_data),
    ("packing", packed),
]

#: Packing follows tokens of a byte-pair vocabulary, which SQL can't make; tests/llm holds the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; what lies between them goes to the folder that the session names for checkpoints, and goes away when the next stage has read it."""
    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    drop_at_end(spark, folder)
    docs, before = spark.read.parquet(f"{sf_dir}/documents.parquet"), None
    for name, stage in STAGES[:-1]:
        path = f"{folder}/{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if before:
            drop(spark, before)
        before = path
    return STAGES[-1][1](spark, docs, sf_dir)

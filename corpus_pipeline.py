"""A training-data pipeline: each stage calls one operator and hands on what it keeps.

Every stage takes (spark, docs, sf_dir) and returns the columns of documents (the last one adds
how often a document is taken); `run` writes each stage's result and reads it again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from farspread.llm import decontaminate, exact_dedup, minhash_join, mixing, toxicity
from farspread.llm.frames import stored
from farspread.shipping import ship

#: Similarity, in percent, from which documents count as near copies.
NEAR_PERCENT = 80


def toxic_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop the documents that the toxicity operator rejects."""
    ship(spark)
    return toxicity.drop_toxic(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def exact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts keep the one with the largest doc_id."""
    ship(spark)
    return exact_dedup.drop_exact_copies(docs)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies keep the smallest doc_id."""
    ship(spark)
    return minhash_join.drop_near_copies(docs, percent=NEAR_PERCENT)


def leak_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that hold a window of a benchmark item."""
    ship(spark)
    return decontaminate.drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Take documents by source weight; copies says how often a document is taken."""
    ship(spark)
    return mixing.apply_mix(docs)


STAGES = [
    ("toxicity", toxic_stage),
    ("exact_dedup", exact_stage),
    ("near_dedup", near_stage),
    ("decontamination", leak_stage),
    ("mixing", mix_stage),
]

#: Trained and randomised stages have no SQL; tests compare them with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = stored(spark, stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)

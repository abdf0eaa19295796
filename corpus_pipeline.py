"""The corpus pipeline: each stage works on all that the one before kept, written as Parquet and read again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hyperladder.llm import exact_dedup, mixing, near_dedup, quality, sentencepieces
from hyperladder.llm.common import delete, scratch, tidied

#: Near-duplicates: five-word shingles, a likeness of 0.8.
SHINGLE, PERCENT = 5, 80


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier rejects go."""
    return quality.keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def without_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the one with the largest id stays."""
    return exact_dedup.keep_unique(docs)


def without_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates the one with the smallest id stays."""
    return near_dedup.keep_one_each(docs, size=SHINGLE, percent=PERCENT)


def in_mixed_order(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, in files and rows that follow the mixture of sources."""
    return mixing.mixed(docs)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece ids of every document, with the scores of its best segmentations and what they replace."""
    return sentencepieces.encode(docs, n=4).select("doc_id", "n_pieces", "score", "ids", "nbest_scores", "nbest_edits", F.col("round_trip"))


STAGES = [("quality", good_quality), ("exact_dedup", without_copies), ("near_dedup", without_near_copies), ("mixing", in_mixed_order), ("sentencepiece", encoded)]

#: SQL can express neither the classifier nor the segmentation; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each stage is written before the next one reads it; what a stage settled, and its input, goes once its output is there.

    Null texts, null ids, repeated rows, an empty table and columns of any name pass as each operator states.
    """
    docs, before = spark.read.parquet(f"{sf_dir}/documents.parquet"), None
    for name, stage in STAGES:
        path = scratch(spark, f"pipeline-{name}")
        with tidied(spark):
            stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if before:
            delete(spark, before)
        before = path
    return docs

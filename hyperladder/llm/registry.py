"""Queries of the training-data operators and the DuckDB SQL of those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_ppm(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperladder.llm import ppm

    return ppm.score(_docs(spark, sf_dir))


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperladder.llm import exact_dedup

    return exact_dedup.dedup_in_batches(_docs(spark, sf_dir), batches=2)


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperladder.llm import sharding

    return sharding.shard(_docs(spark, sf_dir), shards=8)


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperladder.llm import quality

    return quality.score(_docs(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def op3_winnowing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperladder.llm import winnowing

    return winnowing.with_edits(_docs(spark, sf_dir)).drop("positions")


def op6_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperladder.llm import near_dedup

    return near_dedup.near_duplicates(_docs(spark, sf_dir), size=3, percent=85)


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperladder.llm import pii

    return pii.spans(_docs(spark, sf_dir))


def op8_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperladder.llm import repeats

    return repeats.cut_repeats(_docs(spark, sf_dir))


def op9_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperladder.llm import sentencepieces

    return sentencepieces.encode(_docs(spark, sf_dir), n=4)


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperladder.llm import mixing

    return mixing.mix(_docs(spark, sf_dir))


QUERIES = {f.__name__: f for f in (op1_ppm, op2_exact_dedup, op3_winnowing, op4_sharding, op5_quality, op6_near_dedup, op7_pii, op8_repeats, op9_sentencepiece, op10_mixing)}

ORACLE_SQL = {
    "op2_exact_dedup": """
        WITH d AS (SELECT doc_id, sha256(coalesce(text, '')) AS text_sha256 FROM documents),
             g AS (SELECT text_sha256, max(doc_id) AS keep_id, count(*) AS group_size FROM d GROUP BY text_sha256)
        SELECT d.doc_id, g.keep_id, g.group_size, d.doc_id = g.keep_id AS kept, d.text_sha256
        FROM d JOIN g USING (text_sha256)""",
}

"""Accuracy and cost measures over results (query_id, rank, id, dist)."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Distances this close count as ties.
TIE = 1e-9


def hits(result: DataFrame, truth: DataFrame) -> DataFrame:
    """Returned rows that count as true: at most as far as the plane's last true neighbour."""
    edge = truth.groupBy("query_id").agg(F.max("dist").alias("edge"))
    return result.join(edge, "query_id").where(F.col("dist") <= F.col("edge") + TIE).drop("edge")


def recall(result: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: mean share of true neighbours returned, in percent, and the number of planes."""
    want = truth.groupBy("query_id").agg(F.count(F.lit(1)).alias("want"))
    got = hits(result, truth).groupBy("query_id").agg(F.count(F.lit(1)).alias("got"))
    each = want.join(got, "query_id", "left").select(F.least(F.coalesce("got", F.lit(0)) / F.col("want"), F.lit(1.0)).alias("r"))
    return each.agg((F.avg("r") * 100).alias("recall"), F.count(F.lit(1)).alias("queries"))


def miss_rate(result: DataFrame, truth: DataFrame) -> DataFrame:
    """Share of true neighbours missed, by their rank."""
    found = hits(result, truth).select("query_id", "id").withColumn("found", F.lit(1))
    return truth.join(found, ["query_id", "id"], "left").groupBy("rank").agg(F.avg(F.when(F.col("found").isNull(), 1.0).otherwise(0.0)).alias("missed"), F.count(F.lit(1)).alias("n"))


def ratio(result: DataFrame, truth: DataFrame) -> DataFrame:
    """Returned over true distance at each rank; 1 where both are 0."""
    both = result.select("query_id", "rank", F.col("dist").alias("got")).join(truth.select("query_id", "rank", F.col("dist").alias("true")), ["query_id", "rank"])
    return both.select("query_id", "rank", F.when(F.col("true") > 0, F.col("got") / F.col("true")).when(F.col("got") <= TIE, 1.0).otherwise(F.lit(float("inf"))).alias("ratio"))


def frontier(runs: DataFrame) -> DataFrame:
    """Of runs (method, time, recall) those that no run of the method beats in both: best recall so far by time."""
    before = Window.partitionBy("method").orderBy("time", F.desc("recall")).rowsBetween(Window.unboundedPreceding, -1)
    return runs.withColumn("best", F.max("recall").over(before)).where(F.col("best").isNull() | (F.col("recall") > F.col("best"))).drop("best")


def speedup(runs: DataFrame, method: str, other: str, target: float) -> DataFrame:
    """Least time of ``other`` over that of ``method`` at a recall of at least ``target``."""
    least = runs.where(F.col("recall") >= target).groupBy("method").agg(F.min("time").alias("t"))
    return least.agg((F.max(F.when(F.col("method") == other, F.col("t"))) / F.max(F.when(F.col("method") == method, F.col("t")))).alias("speedup"))


def alpha(counters: DataFrame, n: int, levels: int, queries: int) -> DataFrame:
    """Mean terminal rung over the number of rungs."""
    return counters.agg((F.sum("enter") / F.lit(float(n * levels * queries))).alias("alpha"))


def beta(counters: DataFrame, n: int, queries: int) -> DataFrame:
    """Shares of pairs that passed a test, and that were measured for any reason."""
    return counters.agg((F.sum("passed") / F.lit(float(n * queries))).alias("passed"), (F.sum(F.col("passed") + F.col("slack_exact")) / F.lit(float(n * queries))).alias("measured"))


def work(counters: DataFrame, sub: int, words64: int, d: int) -> DataFrame:
    """Platform-neutral units of a search by rung: code bytes and lookups, hash words, multiply-adds of exact distances."""
    measured = F.sum(F.col("slack_exact") + F.col("passed"))
    return counters.groupBy("rung").agg((F.sum("enter") * sub).alias("lookups"), (F.sum("tested") * words64).alias("hash_words"), (measured * d).alias("multiply_adds"))


def timed(run, warm: int = 1):
    """(result, seconds) of a call after ``warm`` calls that do not count."""
    for _ in range(warm):
        run()
    began = time.perf_counter()
    out = run()
    return out, time.perf_counter() - began

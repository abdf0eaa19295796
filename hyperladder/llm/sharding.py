"""Byte-balanced sharding by sampled splitters.

Records are ordered by (hash of the text, id). A size-weighted sample of keys gives quantile boundaries of many fine
ranges; ranges that turn out overfull are sampled again and subdivided. Within each range a window gives running bytes
and ranks, the ranges' totals give offsets, and so every record knows its exact place in the whole order. Shard
borders are exact byte quantiles of that order. A group of equal texts stays in one shard where it is small (under a
hundredth of a shard); a larger group is cut at the border, so shards differ by about a hundredth at most.

Edge cases: null text has size 1; null ids sort first; repeated rows take places of their own; an empty table gives an
empty result; with fewer records than shards some shards stay empty; a text heavier than a shard fills one of its own, and
shards beside it may stay empty; other columns are not looked at.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hyperladder.llm.common import partitions_for, range_of, settle, size_weighted_sample, text_or_empty, weighted_splitters

#: Rows a fine range should hold, sample keys a range gets, and fine ranges at first: beyond 1.3e9 records ranges hold more rows
#: each (1.5 million, some 60 MB, at 1e11), which the sort inside a range spills.
RANGE_ROWS, KEYS_PER_RANGE, FIRST_RANGES = 20_000, 32, 65_536
#: A group of equal texts below this share of a shard is not cut.
WHOLE_GROUP = 0.01


def fine_ranges(records: DataFrame, least: int = 32) -> tuple[pd.DataFrame, pd.DataFrame]:
    """Splitters (key, tie) of records with columns h, doc_id, weight, and the rows and bytes of each range.

    Ranges of over twice the mean weight are sampled again and subdivided until none is left or a round finds no new boundary,
    as with one record, or equal ones, heavier than that. At most half of the ranges can be over, so rounds shrink.
    """
    rows, total = records.agg(F.count(F.lit(1)), F.coalesce(F.sum("weight"), F.lit(0.0))).first()
    ranges = min(FIRST_RANGES, partitions_for(rows, RANGE_ROWS, least))
    sample = size_weighted_sample(records, "h", "doc_id", "weight", total, ranges * KEYS_PER_RANGE)
    splitters, turn = whole_groups(weighted_splitters(sample, ranges)), 0
    while True:
        held = _held(records, splitters)
        over = held[held["weight"] > 2 * total / ranges]
        if not len(over):
            return splitters, held
        inside = records.withColumn("range", _range(splitters)).join(F.broadcast(records.sparkSession.createDataFrame([(int(x),) for x in over["range"]], "range int")), "range")
        turn, pieces = turn + 1, int(np.ceil(2 * over["weight"].sum() * ranges / total))
        more = size_weighted_sample(inside, "h", "doc_id", "weight", float(over["weight"].sum()), KEYS_PER_RANGE * pieces, seed=17 + turn)
        parts = [weighted_splitters(more, pieces), splitters]
        finer = pd.concat(parts).sort_values(["key", "tie"]).drop_duplicates().reset_index(drop=True)
        if len(finer) == len(splitters):
            return splitters, held
        splitters = finer


def whole_groups(splitters: pd.DataFrame) -> pd.DataFrame:
    """A key that only one boundary names is not cut: the boundary moves before its first record."""
    alone = ~splitters["key"].duplicated(keep=False)
    return splitters.assign(tie=splitters["tie"].where(~alone, np.iinfo(np.int64).min))


def _range(splitters: pd.DataFrame):
    return range_of(splitters["key"].to_numpy(), splitters["tie"].to_numpy())("h", "doc_id")


def _held(records: DataFrame, splitters: pd.DataFrame) -> pd.DataFrame:
    return records.withColumn("range", _range(splitters)).groupBy("range").agg(F.count(F.lit(1)).alias("rows"), F.sum("size").alias("bytes"), F.sum("weight").alias("weight")).toPandas().sort_values("range")


def shard(docs: DataFrame, shards: int = 8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, size, text_crc32, law ('bytes'), shard (0 .. shards - 1), slot (from 0 without gaps in each shard), grown_shard (null)."""
    spark = docs.sparkSession
    text = text_or_empty(text_col).cast("binary")
    records = docs.select(F.col(id_col).cast("long").alias("doc_id"), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text).alias("text_crc32"), F.xxhash64(text).alias("h"))
    records = settle(records, "records")
    rows, total = records.agg(F.count(F.lit(1)), F.coalesce(F.sum("size"), F.lit(0))).first()
    mean = total / max(rows, 1)
    records = records.withColumn("weight", F.col("size") + F.lit(float(mean)))  # so that neither bytes nor rows of a range run away
    splitters, held = fine_ranges(records)
    ends = held[["rows", "bytes"]].cumsum() - held[["rows", "bytes"]]
    offsets = spark.createDataFrame(
        pd.DataFrame({"range": held["range"].astype("int32"), "row_offset": ends["rows"].astype("int64"), "byte_offset": ends["bytes"].astype("int64")}), "range int, row_offset long, byte_offset long"
    )
    cut = spark.createDataFrame([(int(k),) for k in splitters["key"][splitters["tie"] != np.iinfo(np.int64).min].unique()], "h long")
    placed = records.withColumn("range", _range(splitters)).repartition(max(1, len(held)), "range")
    order = Window.partitionBy("range").orderBy("h", "doc_id", "size")
    placed = placed.withColumn("rank", F.row_number().over(order)).withColumn("upto", F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    group = Window.partitionBy("range", "h")
    placed = placed.withColumn("group_bytes", F.sum("size").over(group)).withColumn("group_upto", F.max("upto").over(group))
    placed = placed.join(F.broadcast(offsets), "range").join(F.broadcast(cut.withColumn("cut", F.lit(True))), "h", "left")  # one row for each range at most
    whole = F.col("cut").isNull() & (F.col("group_bytes") * F.lit(shards) <= F.lit(WHOLE_GROUP * total))
    middle = F.when(whole, F.col("group_upto") * 2 - F.col("group_bytes")).otherwise(F.col("upto") * 2 - F.col("size")) + F.col("byte_offset") * 2
    placed = placed.select(
        "doc_id", "size", "text_crc32", (F.col("row_offset") + F.col("rank") - 1).alias("place"),
        F.least(F.floor(middle.cast("decimal(38,0)") * F.lit(shards) / F.lit(max(1, 2 * total))), F.lit(shards - 1)).cast("int").alias("shard"),
    )
    placed = settle(placed, "placed")
    starts = placed.groupBy("shard").agg(F.min("place").alias("start"))  # one row for each shard
    return placed.join(F.broadcast(starts), "shard").select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("place") - F.col("start")).alias("slot"), F.lit(None).cast("int").alias("grown_shard")
    )

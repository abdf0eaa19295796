"""Helpers that the training-data operators share: scratch tables, stable hashes, sampled splitters and exact ranks."""

from __future__ import annotations

import ctypes
from collections.abc import Iterator
from contextlib import contextmanager, suppress
from typing import TYPE_CHECKING

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hyperladder.sources.scratch import scratch

if TYPE_CHECKING:  # Python workers do without it
    import pandas as pd

#: Words are runs of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


#: Stands for a null id wherever ids are ordered: nulls sort first.
LEAST_ID = -(1 << 63)


#: Folders that ``settle`` wrote and nothing has deleted yet.
_settled: list[str] = []


def settle(df: DataFrame, name: str, compression: str = "snappy") -> DataFrame:
    """Write ``df`` to the shared folder and read it again: the lineage ends there, and a lost executor costs one file."""
    spark, path = df.sparkSession, scratch(df.sparkSession, name)
    df.write.option("compression", compression).parquet(path)
    _settled.append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._settled_at = path
    return out


def delete(spark: SparkSession, path: str) -> None:
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
    if path in _settled:
        _settled.remove(path)


def release(*settled: DataFrame) -> None:
    """Delete settled tables that no plan needs any more."""
    for table in settled:
        delete(table.sparkSession, table._settled_at)


@contextmanager
def tidied(spark: SparkSession) -> Iterator[None]:
    """Whatever is settled inside goes at the end: for a block that writes its own result."""
    before = len(_settled)
    yield
    for path in _settled[before:]:
        delete(spark, path)


def give_back() -> None:
    """What a Python worker has freed goes back to the system at once: workers that wait for a task count as their executor's memory."""
    pa.default_memory_pool().release_unused()
    with suppress(OSError, AttributeError):  # other C libraries have no such call
        ctypes.CDLL(None).malloc_trim(0)


def text_or_empty(col: str) -> Column:
    return F.coalesce(F.col(col).cast("string"), F.lit(""))


def crc_bucket(id_col: str, buckets: int) -> Column:
    """crc32 of the id as text, modulo ``buckets``; a null id falls in bucket -1."""
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(buckets)).cast("int"), F.lit(-1))


def fresh(columns, name: str) -> str:
    """``name``, or a variant of it that no column has (names compare without case)."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


def partitions_for(amount: float, each: float, least: int = 8) -> int:
    return max(least, int(-(-amount // each)))


def range_of(splitters: np.ndarray, ties: np.ndarray | None = None):
    """A function of a key column (and a tie column, where ``ties`` are given) to its range: the number of splitters at or below it.

    Splitters are sorted by (key, tie). Null keys and ties count as the least of all: they never reach Python, where they would
    turn whole numbers to floats.
    """
    keys = np.asarray(splitters, dtype=np.int64)
    second = np.zeros(len(keys), np.int64) if ties is None else np.asarray(ties, dtype=np.int64)
    order = np.lexsort((second, keys))
    if (order != np.arange(len(keys))).any():
        raise ValueError("splitters must be sorted")

    @F.arrow_udf("int")
    def by_key(key: pa.Array) -> pa.Array:
        return pa.array(np.searchsorted(keys, key.to_numpy(), "right").astype(np.int32))

    @F.arrow_udf("int")
    def by_both(key: pa.Array, tie: pa.Array) -> pa.Array:
        k, t = key.to_numpy(), tie.to_numpy()
        low, high = np.searchsorted(keys, k, "left"), np.searchsorted(keys, k, "right")
        out = high.astype(np.int32)
        for start in np.unique(low[low < high]):
            rows = np.flatnonzero((low == start) & (low < high))
            stop = high[rows[0]]
            out[rows] = start + np.searchsorted(second[start:stop], t[rows], "right")
        return pa.array(out)

    least = lambda c: F.coalesce((F.col(c) if isinstance(c, str) else c).cast("long"), F.lit(LEAST_ID))
    return lambda *columns: (by_key if ties is None else by_both)(*map(least, columns))


def weighted_splitters(sample: pd.DataFrame, ranges: int) -> pd.DataFrame:
    """``ranges - 1`` quantile boundaries of a sample with columns key, tie, weight; repeated boundaries count once."""
    if ranges < 2 or sample.empty:
        return sample.iloc[:0][["key", "tie"]]
    sample = sample.sort_values(["key", "tie"], kind="stable")
    at = np.cumsum(sample["weight"].to_numpy(dtype=float))
    cuts = np.searchsorted(at, at[-1] * np.arange(1, ranges) / ranges, "left")
    return sample.iloc[np.minimum(cuts, len(sample) - 1)][["key", "tie"]].drop_duplicates().reset_index(drop=True)


def size_weighted_sample(df: DataFrame, key: str, tie: str, weight: str, total: float, rows: int, seed: int = 17) -> pd.DataFrame:
    """Keys drawn with a chance in proportion to their weight, about ``rows`` of them (a documented bound), the same in every run.

    A key heavier than one draw is always in and carries its whole weight; a lighter one stands for one draw.
    """
    draw = max(total / max(rows, 1), 1e-12)
    u = (F.pmod(F.xxhash64(F.col(key), F.col(tie), F.lit(seed)), F.lit(1 << 30)) + F.lit(0.5)) / F.lit(float(1 << 30))
    picked = df.where(u * F.lit(draw) < F.col(weight)).select(
        *[F.coalesce(F.col(c).cast("long"), F.lit(LEAST_ID)).alias(name) for c, name in ((key, "key"), (tie, "tie"))], F.greatest(F.col(weight).cast("double"), F.lit(draw)).alias("weight")
    )
    return picked.toPandas()


#: A group is hot when it holds more than this share of the rows: at most 1 / share groups can be.
HOT_SHARE = 0.001


def join_groups(rows: DataFrame, groups: DataFrame, key: str, size: str) -> DataFrame:
    """Inner join of rows with one row for each group, without a hot key: groups over a thousandth of the rows, a thousand at
    most, are broadcast; the rest join by sort-merge."""
    least = F.lit(max(1.0, HOT_SHARE * rows.count()))
    hot, cold = groups.where(F.col(size) > least), groups.where(F.col(size) <= least)
    in_hot = rows.join(F.broadcast(hot), key)
    rest = rows.join(F.broadcast(hot.select(key)), key, "left_anti").join(cold.hint("merge"), key)
    return in_hot.unionByName(rest)

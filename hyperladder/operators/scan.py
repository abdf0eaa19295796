"""Exact search: every point against every plane."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hyperladder.functions.distance import distance
from hyperladder.functions.kernels import BestK
from hyperladder.sources.planes import collected

TOPK = "query_id long, rank int, id long, dist double"


def matrix(column: pa.Array) -> np.ndarray:
    """A list column as a matrix of doubles."""
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1).astype(np.float64) if len(column) else np.zeros((0, 0))


def ranked(rows: DataFrame, k: int) -> DataFrame:
    """The k nearest of each plane, ties by id; Spark keeps k rows a plane in each task before the shuffle."""
    order = Window.partitionBy("query_id").orderBy("dist", "id")
    return rows.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "id", "dist")


def linear_scan(df: DataFrame, planes: DataFrame, k: int) -> DataFrame:
    """query_id, rank, id, dist by matrix products; each task sends k rows a plane at most."""
    ids, u, b = collected(planes)
    if not len(ids):
        return df.sparkSession.createDataFrame([], TOPK)
    shared = df.sparkSession.sparkContext.broadcast((ids, u, b))

    def kernel(batches):
        ids_, u_, b_ = shared.value
        best = BestK(len(ids_), k)
        for batch in batches:
            if not batch.num_rows:
                continue
            dist = np.abs(matrix(batch.column(1)) @ u_.T - b_)
            own = batch.column(0).to_numpy()
            take = np.argpartition(dist, k - 1, axis=0)[:k] if len(own) > k else np.repeat(np.arange(len(own))[:, None], len(ids_), 1)
            edge = np.take_along_axis(dist, take, 0).max(0)
            rows, queries = np.nonzero(dist <= edge)  # ties at the edge stay in
            best.add(queries, own[rows], dist[rows, queries])
        yield pa.RecordBatch.from_arrays([pa.array(ids_[best.query]), pa.array(best.id), pa.array(best.dist)], ["query_id", "id", "dist"])

    return ranked(df.select("id", "vec").mapInArrow(kernel, "query_id long, id long, dist double"), k)


def linear_scan_sql(df: DataFrame, planes: DataFrame, k: int) -> DataFrame:
    """The same with built-in expressions only; the planes are the broadcast side."""
    both = df.select("id", "vec").join(F.broadcast(planes.select("query_id", "u", "b")))
    return ranked(both.select("query_id", "id", distance(F.col("vec"), F.col("u"), F.col("b")).alias("dist")), k)


def slab(df: DataFrame, planes: DataFrame, width: float) -> DataFrame:
    """All points within ``width`` of each plane."""
    both = df.select("id", "vec").join(F.broadcast(planes.select("query_id", "u", "b")))
    return both.select("query_id", "id", distance(F.col("vec"), F.col("u"), F.col("b")).alias("dist")).where(F.col("dist") <= width)

"""Hyperplane queries: normalization and generators."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hyperladder.functions.distance import literal, norm, signed_margin

SCHEMA = "query_id long, u array<double>, b double"
#: Planes that one search takes at most: they are held by the driver.
MOST_PLANES = 10_000


def normalize(df: DataFrame, weights: str = "w", const: str = "c") -> DataFrame:
    """(query_id, w, c) of planes w . x + c = 0 to unit normals and offsets; a zero normal raises."""
    n = norm(F.col(weights))
    n = F.when(n > 0, n).otherwise(F.raise_error(F.lit("a plane needs a normal that is not zero")))
    rows = df.select("query_id", F.col(weights).alias("_w"), F.col(const).cast("double").alias("_c"), n.alias("_n"))
    return rows.select("query_id", F.transform("_w", lambda x: x.cast("double") / F.col("_n")).alias("u"), (-F.col("_c") / F.col("_n")).alias("b"))


def of_arrays(spark: SparkSession, u: np.ndarray, b) -> DataFrame:
    u, b = np.asarray(u, float), np.atleast_1d(np.asarray(b, float))
    return spark.createDataFrame([(i, [float(x) for x in row], float(c)) for i, (row, c) in enumerate(zip(u, b, strict=True))], SCHEMA)


def random_normals(d: int, n: int, seed: int = 7) -> np.ndarray:
    u = np.random.default_rng(seed).standard_normal((n, d))
    return u / np.linalg.norm(u, axis=1, keepdims=True)


def random_planes(vectors: DataFrame, d: int, n: int, quantiles=(0.05, 0.5, 0.95), seed: int = 7) -> DataFrame:
    """Random normals; the offset of plane i is a quantile of the margins of all points along it (to a thousandth of the points)."""
    u = random_normals(d, n, seed)
    shared = vectors.sparkSession.sparkContext.broadcast(u)

    def margins(batches):
        for batch in batches:
            if batch.num_rows:
                flat = batch.column(0).flatten().to_numpy(zero_copy_only=False)
                yield pa.RecordBatch.from_arrays([pa.array(list(flat.reshape(batch.num_rows, -1).astype(np.float64) @ shared.value.T), pa.list_(pa.float64()))], ["along"])

    rows = vectors.select("vec").mapInArrow(margins, "along array<double>")
    # midway between two neighbouring quantiles: through no point of the set
    pair = lambda q: F.array(F.lit(q), F.lit(min(1.0, q + 0.005)))
    found = rows.agg(*[F.percentile_approx(F.get("along", F.lit(i)), pair(quantiles[i % len(quantiles)]), 1000).alias(f"q{i}") for i in range(n)]).first()
    return of_arrays(vectors.sparkSession, u, [float(x[0] + x[1]) / 2 if x is not None else 0.0 for x in found])


def bisectors(vectors: DataFrame, pairs: list[tuple[int, int]]) -> DataFrame:
    """The plane midway between two points of the set, for each pair of ids."""
    spark = vectors.sparkSession
    wanted = spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(pairs)], "query_id long, one long, two long")
    one, two = vectors.select(F.col("id").alias("one"), F.col("vec").alias("v1")), vectors.select(F.col("id").alias("two"), F.col("vec").alias("v2"))
    both = F.broadcast(wanted).join(one, "one").join(two, "two")
    w = F.zip_with("v2", "v1", lambda x, y: x.cast("double") - y.cast("double"))
    middle = F.zip_with("v2", "v1", lambda x, y: (x.cast("double") + y.cast("double")) / 2)
    rows = both.select("query_id", w.alias("w"), middle.alias("m"))
    return normalize(rows.withColumn("c", -signed_margin(F.col("m"), F.col("w"), F.lit(0.0))))


def class_mean_planes(labelled: DataFrame, classes: list[int]) -> DataFrame:
    """For each class the plane midway between its mean and that of the rest: (id, vec, label) in, one plane a class out."""
    each = labelled.select("label", F.posexplode("vec").alias("at", "x"))
    sums = each.groupBy("label", "at").agg(F.sum(F.col("x").cast("double")).alias("s"), F.count(F.lit(1)).alias("n"))
    rows = None
    for i, c in enumerate(classes):
        own = F.col("label") == c
        part = sums.groupBy("at").agg((F.sum(F.when(own, F.col("s"))) / F.sum(F.when(own, F.col("n")))).alias("m1"), (F.sum(F.when(~own, F.col("s"))) / F.sum(F.when(~own, F.col("n")))).alias("m0"))
        part = part.agg(F.array_sort(F.collect_list(F.struct("at", "m1", "m0"))).alias("m"))
        w = F.transform("m", lambda x: x["m1"] - x["m0"])
        c0 = -F.aggregate("m", F.lit(0.0), lambda s, x: s + (x["m1"] - x["m0"]) * (x["m1"] + x["m0"]) / 2)
        part = part.select(F.lit(i).cast("long").alias("query_id"), w.alias("w"), c0.alias("c"))
        rows = part if rows is None else rows.unionByName(part)
    return normalize(rows)


def axis_planes(spark: SparkSession, d: int, axes: dict[int, float]) -> DataFrame:
    """Planes x[axis] = value (axes count from 0)."""
    u = np.zeros((len(axes), d))
    for i, a in enumerate(axes):
        u[i, a] = 1.0
    return of_arrays(spark, u, list(axes.values()))


def collected(planes: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    rows = sorted(planes.select("query_id", "u", "b").limit(MOST_PLANES + 1).collect())
    if len(rows) > MOST_PLANES:
        raise ValueError(f"one search takes {MOST_PLANES} planes at most")
    ids, u, b = np.array([r[0] for r in rows], np.int64), np.array([r[1] for r in rows], float), np.array([r[2] for r in rows], float)
    if len(u):
        size = np.linalg.norm(u, axis=1)
        if (size == 0).any():
            raise ValueError("a plane needs a normal that is not zero")
        u, b = u / size[:, None], b / size
    return ids, u, b


__all__ = ["SCHEMA", "axis_planes", "bisectors", "class_mean_planes", "collected", "literal", "normalize", "of_arrays", "random_normals", "random_planes"]

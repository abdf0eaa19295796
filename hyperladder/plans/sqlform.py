"""The ladder in built-in SQL expressions: a second implementation, for tests and for users without Python workers.

The fixture model is drawn from a seed, not trained, so that its constants can stand in a SQL text.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hyperladder.functions import kernels
from hyperladder.functions.distance import collisions, decide, dot, literal, t0
from hyperladder.operators.params import IndexParams

D, CELLS, SUB, WORDS, BITS, LEVELS = 64, 4, 2, 8, 32, 2
#: The plane, cut, tolerance and ratio cap of the fixture queries.
OFFSET, CUT, L0, DELTA = 0.05, 0.02, 3, 0.4


def fixture_model(seed: int = 11) -> kernels.Model:
    rng = np.random.default_rng(seed)
    params = IndexParams(cells=CELLS, levels=LEVELS, sub=SUB, words=WORDS, bits=BITS, seed=seed)
    draw = lambda *shape: np.round(rng.standard_normal(shape) / 8, 4).astype(np.float32)
    books = []
    for _ in range(LEVELS):
        book = draw(SUB, WORDS, D)
        book[:, 0] = 0
        books.append(book)
    return kernels.Model(params, draw(CELLS, D), books, np.round(rng.standard_normal((LEVELS, BITS, D)), 3))


def fixture_plane() -> np.ndarray:
    u = np.random.default_rng(3).standard_normal(D)
    return u / np.linalg.norm(u)


def coarse(df: DataFrame, model: kernels.Model) -> DataFrame:
    """id, vec, cell, r (what the centroid leaves): the nearest centroid, the lowest of equal ones."""
    gaps = [F.aggregate(F.zip_with("vec", literal(c), lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x) for c in model.centroids.astype(float)]
    best = F.array_min(F.array(*[F.struct(g.alias("g"), F.lit(i).alias("cell")) for i, g in enumerate(gaps)]))["cell"]
    rows = df.withColumn("cell", best)
    table = F.array(*[literal(c) for c in model.centroids.astype(float)])
    return rows.withColumn("r", F.zip_with("vec", F.element_at(table, F.col("cell") + 1), lambda x, y: x - y))


def signs(df: DataFrame, model: kernels.Model, level: int = 0, column: str = "r") -> DataFrame:
    """Adds ``h``: the sign word of a vector column."""
    word = F.lit(0).cast("long")
    for j, p in enumerate(model.planes[level]):
        word = word.bitwiseOR(F.when(dot(F.col(column), literal(p)) >= 0, F.lit(1 << j)).otherwise(F.lit(0)).cast("long"))
    return df.withColumn("h", word)


def judged(df: DataFrame, model: kernels.Model, u: np.ndarray, b: float = OFFSET, w: float = CUT, mode: str = "approx") -> DataFrame:
    """One rung from the centroid alone: id, a, rho, tau, collisions, decision."""
    rows = signs(coarse(df, model), model).withColumn("a", dot(F.zip_with("vec", "r", lambda x, y: x - y), literal(u)))
    rows = rows.withColumn("rho", F.sqrt(dot(F.col("r"), F.col("r")))).withColumn("slack", F.abs(F.lit(b) - F.col("a")) - w)
    hq = int(kernels.sign_words(u[None], model.planes[0])[0, 0])
    side = F.signum(F.lit(b) - F.col("a"))
    return rows.select("id", "cell", "a", "rho", t0(F.col("a"), F.lit(b), F.lit(w), F.col("rho")).alias("tau"), collisions(F.col("h"), F.lit(hq).cast("long"), side, model.params.bits).alias("collisions"), decide(F.col("slack"), F.col("rho"), DELTA, F.lit(True), mode).alias("decision"))


def embedded(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperladder.sources.vectors import emb

    return emb(spark, sf_dir)


# ----------------------------------------------------------------------------------------- DuckDB texts of the same
def sql_list(values) -> str:
    return "[" + ",".join(repr(float(x)) for x in values) + "]::DOUBLE[]"


def sql_dot(a: str, b: str) -> str:
    return f"list_dot_product({a}, {b})"


VECTORS = "v AS (SELECT vec_id AS id, embedding::DOUBLE[] AS vec FROM embeddings)"


def coarse_sql(model: kernels.Model) -> str:
    cells = ", ".join(f"({i}, {sql_list(c)})" for i, c in enumerate(model.centroids.astype(float)))
    return f"""{VECTORS}, c(cell, centroid) AS (VALUES {cells}),
        g AS (SELECT id, vec, cell, centroid, row_number() OVER (PARTITION BY id ORDER BY list_distance(vec, centroid), cell) AS n FROM v, c),
        k AS (SELECT id, vec, cell, list_transform(list_zip(vec, centroid), lambda x: x[1] - x[2]) AS r, centroid FROM g WHERE n = 1)"""


def signs_sql(model: kernels.Model) -> str:
    bits = " + ".join(f"(CASE WHEN {sql_dot('r', sql_list(p))} >= 0 THEN {1 << j}::BIGINT ELSE 0 END)" for j, p in enumerate(model.planes[0]))
    return f"{coarse_sql(model)}, s AS (SELECT *, {bits} AS h FROM k)"


def judged_sql(model: kernels.Model, u: np.ndarray, b: float = OFFSET, w: float = CUT) -> str:
    hq = int(kernels.sign_words(u[None], model.planes[0])[0, 0])
    return f"""WITH {signs_sql(model)},
        t AS (SELECT id, cell, {sql_dot('centroid', sql_list(u))} AS a, sqrt({sql_dot('r', 'r')}) AS rho, bit_count(xor(h, {hq}::BIGINT))::INT AS diff FROM s),
        x AS (SELECT *, abs({b} - a) - {w} AS slack FROM t)
        SELECT id, cell, round(a, 6) AS a, round(rho, 6) AS rho, round(slack / rho, 6) AS tau, CASE WHEN {b} - a > 0 THEN {model.params.bits} - diff ELSE diff END AS collisions,
               CASE WHEN slack <= 0 THEN 'exact' WHEN slack > rho THEN 'drop_norm' WHEN slack / rho > {DELTA} THEN 'drop_ratio' ELSE 'test' END AS decision FROM x"""

"""Queries over the given tables, each with DuckDB SQL where SQL can say the same. Distances are rounded to six digits."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hyperladder.functions import distance as dist
from hyperladder.functions import theory
from hyperladder.operators.index import LadderIndex, rung_errors
from hyperladder.operators.params import CellProbe, IndexParams, SearchParams
from hyperladder.operators.scan import linear_scan, linear_scan_sql, slab
from hyperladder.operators.search import ladder_search
from hyperladder.plans import sqlform, sqlladder
from hyperladder.plans.sqlform import VECTORS, sql_dot, sql_list
from hyperladder.sources import planes, vectors
from hyperladder.sources.scratch import scratch
from hyperladder.sources.tables import load

D = 64
#: Five planes that do not depend on the data: random normals and fixed offsets, the last an axis.
NORMALS = np.vstack([planes.random_normals(D, 4, 21), np.eye(D)[:1]])
OFFSETS = [0.0, 0.05, -0.05, 0.1, 0.0]

_indexes: dict[tuple, LadderIndex] = {}


def plane_table(spark: SparkSession) -> DataFrame:
    return planes.of_arrays(spark, NORMALS, OFFSETS)


def plane_values() -> str:
    return "p(query_id, u, b) AS (VALUES " + ", ".join(f"({i}, {sql_list(u)}, {b!r})" for i, (u, b) in enumerate(zip(NORMALS, OFFSETS, strict=True))) + ")"


def built(spark: SparkSession, sf_dir: str, params: IndexParams = IndexParams.small(), kind: str = "emb", df: DataFrame | None = None) -> LadderIndex:
    """An index over a vector set, written once for each session, table folder and parameters."""
    key = (spark.sparkContext.applicationId, sf_dir, params, kind)
    if key not in _indexes:
        df = vector_set(spark, sf_dir, kind) if df is None else df
        _indexes[key] = LadderIndex.build(df, params).materialized(scratch(spark, "index"))
    return _indexes[key]


def vector_set(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    makers = {
        "emb": lambda: vectors.emb(spark, sf_dir), "emb_mix": lambda: vectors.emb_mix(spark, sf_dir, 5), "doc_hash": lambda: vectors.doc_hash(spark, sf_dir), "doc_hash_unit": lambda: vectors.normalized(vectors.doc_hash(spark, sf_dir)),
        "cust_taste": lambda: vectors.cust_taste(spark, sf_dir), "cust_taste_unit": lambda: vectors.normalized(vectors.cust_taste(spark, sf_dir)),
        "line_num": lambda: vectors.line_num(spark, sf_dir, z=True), "user_events": lambda: vectors.user_events(spark, sf_dir), "page_hash": lambda: vectors.page_hash(spark, sf_dir),
    }
    return makers[kind]()


def rounded(df: DataFrame, column: str = "dist", digits: int = 6) -> DataFrame:
    return df.withColumn(column, F.round(column, digits))


def distances(df: DataFrame) -> DataFrame:
    """Rank and distance only: ids of equal distances may differ."""
    return rounded(df).select("query_id", "rank", "dist")


def topk_sql(source: str, values: str, k: int, id_too: bool = True) -> str:
    columns = "query_id, rank, id, round(dist, 6) AS dist" if id_too else "query_id, rank, round(dist, 6) AS dist"
    return f"""WITH {source}, {values}, d AS (SELECT query_id, id, abs({sql_dot('vec', 'u')} - b) AS dist FROM v, p),
        r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, id)::INT AS rank FROM d) SELECT {columns} FROM r WHERE rank <= {k}"""


# ------------------------------------------------------------------------------------------------ exact and ladder
def exact_topk(spark, sf_dir):
    return rounded(linear_scan(vectors.emb(spark, sf_dir), plane_table(spark), 10))


def exact_topk_sql(spark, sf_dir):
    return rounded(linear_scan_sql(vectors.emb(spark, sf_dir), plane_table(spark), 10))


def ladder_lossless_topk(spark, sf_dir):
    return rounded(ladder_search(built(spark, sf_dir), plane_table(spark), 10, mode="exact", seed_size=50).topk)


def ladder_lossless_safe_cells(spark, sf_dir):
    return rounded(ladder_search(built(spark, sf_dir), plane_table(spark), 10, mode="exact", seed_size=50, probe="safe").topk)


def ladder_lossless_waves(spark, sf_dir):
    return rounded(ladder_search(built(spark, sf_dir), plane_table(spark), 10, mode="exact", seed_size=50, cut="waves").topk)


def ladder_lossless_task_local(spark, sf_dir):
    return rounded(ladder_search(built(spark, sf_dir), plane_table(spark), 10, mode="exact", seed_size=50, cut="task_local").topk)


def ladder_lossless_staged(spark, sf_dir):
    return rounded(ladder_search(built(spark, sf_dir), plane_table(spark), 10, mode="exact", seed_size=50, form="staged").topk)


def ladder_lossless_refine(spark, sf_dir):
    return rounded(ladder_search(built(spark, sf_dir), plane_table(spark), 10, mode="exact", seed_size=50, form="refine").topk)


def ladder_recall_tight(spark, sf_dir):
    """Recall mode with the widest tolerance: nothing is lost."""
    return rounded(ladder_search(built(spark, sf_dir), plane_table(spark), 10, mode="recall", l0=64, delta=0.5, seed_size=50).topk)


# The method in its own modes runs on a model of constants, so that a SQL text can say the same from end to end.
def fixture(spark: SparkSession, sf_dir: str, name: str = "norm_explicit") -> LadderIndex:
    """The embeddings encoded by a fixture model, written once for each session and folder."""
    key = (spark.sparkContext.applicationId, sf_dir, "fixture", name)
    if key not in _indexes:
        _indexes[key] = LadderIndex.build(vectors.emb(spark, sf_dir), model=FIXTURES[name]()).materialized(scratch(spark, "index"))
    return _indexes[key]


def _one_rung():
    from dataclasses import replace

    model = sqlladder.model_of()
    return replace(model, params=replace(model.params, levels=1), books=model.books[:1], planes=model.planes[:1])


FIXTURES = {
    "norm_explicit": sqlladder.model_of, "norm_gain": lambda: sqlladder.model_of(gain="norm"), "residual": lambda: sqlladder.model_of("residual", "none"), "residual_projection": lambda: sqlladder.model_of("residual"),
    "product": lambda: sqlladder.model_of("product"), "one_rung": _one_rung, "product_cells": sqlladder.product_cells,
}
_SEED = {"seed_size": 50, "seed_rung": 1}
#: Searches over the fixture: name to model and parameters.
SEARCHES: dict[str, tuple[str, SearchParams]] = {
    "ladder_approx_topk": ("norm_explicit", SearchParams(mode="approx", delta=0.4, **_SEED)),
    "ladder_approx_tight_cap": ("norm_explicit", SearchParams(mode="approx", delta=0.1, seed_size=12)),
    "ladder_approx_packed": ("norm_explicit", SearchParams(mode="approx", delta=0.3, form="packed", **_SEED)),
    "ladder_approx_staged": ("norm_explicit", SearchParams(mode="approx", delta=0.3, form="staged", **_SEED)),
    "ladder_seeds_from_lists": ("norm_explicit", SearchParams(mode="approx", delta=0.4, seed_size=50, seed_rung=0)),
    "ladder_cell_probe": ("norm_explicit", SearchParams(mode="approx", delta=0.4, seed_size=50, probe=CellProbe(0.3))),
    "ladder_recall_topk": ("norm_explicit", SearchParams(mode="recall", epsilon=0.1, delta=0.5, **_SEED)),
    "ladder_recall_l0": ("norm_explicit", SearchParams(mode="recall", l0=3, delta=0.1, **_SEED)),
    "ladder_recall_both_buckets": ("norm_explicit", SearchParams(mode="recall", epsilon=0.1, buckets="both", **_SEED)),
    "ladder_every_rung": ("norm_explicit", SearchParams(mode="recall", policy="every_rung", epsilon=0.1, **_SEED)),
    "ladder_every_rung_approx": ("norm_explicit", SearchParams(mode="approx", policy="every_rung", l0=1, delta=0.3, **_SEED)),
    "ladder_product_approx": ("product", SearchParams(mode="approx", delta=0.2, **_SEED)),
    "ladder_residual_approx": ("residual", SearchParams(mode="approx", delta=0.2, **_SEED)),
    "ladder_norm_gain_recall": ("norm_gain", SearchParams(mode="recall", l0=1, delta=0.2, **_SEED)),
    "fixed_rung_topk": ("norm_explicit", SearchParams(mode="approx", delta=0.5, stop="fixed", stop_rung=2, **_SEED)),
    "fixed_rung_one": ("norm_explicit", SearchParams(mode="approx", delta=0.2, stop="fixed", stop_rung=1, **_SEED)),
    "plain_residual_topk": ("one_rung", SearchParams(mode="recall", epsilon=0.5, **_SEED)),
}
COUNTED = {"ladder_counters": "ladder_approx_topk", "ladder_counters_tight_cap": "ladder_approx_tight_cap", "ladder_counters_recall": "ladder_recall_l0", "ladder_counters_every_rung": "ladder_every_rung_approx", "ladder_counters_staged": "ladder_approx_staged"}


def searched(spark, sf_dir, name: str):
    from dataclasses import asdict

    model, params = SEARCHES[name]
    options = asdict(params) | {"probe": params.probe}
    return ladder_search(fixture(spark, sf_dir, model), plane_table(spark), options.pop("k"), **options)


def _named(name: str, run):
    run.__name__ = name
    return run


SEARCH_QUERIES = {name: _named(name, lambda spark, sf_dir, name=name: rounded(searched(spark, sf_dir, name).topk)) for name in SEARCHES}
SEARCH_QUERIES |= {name: _named(name, lambda spark, sf_dir, of=of: searched(spark, sf_dir, of).counters.drop("floor", "loss")) for name, of in COUNTED.items()}


def ladder_approx_trained(spark, sf_dir):
    """Approximate search with trained codebooks: nothing that SQL could repeat; its recall is measured in the workloads."""
    return rounded(ladder_search(built(spark, sf_dir), plane_table(spark), 10, mode="approx", delta=0.4, seed_size=50).topk)


def promised_ratios(spark, sf_dir):
    """What approximate mode promises for the k-th distance of each plane, from what it dropped."""
    rows = searched(spark, sf_dir, "ladder_approx_tight_cap").promised_ratios(10)
    return rows.select("query_id", F.round("kth", 6).alias("kth"), F.round("ratio", 5).alias("ratio"), F.round("ratio_by_slack", 5).alias("ratio_by_slack"))


def _little_word(h: str):
    """The number that eight bytes, the low one first, stand for; the fixture has 32 bits."""
    return F.conv(F.concat(*[F.substring(F.hex(h), 2 * i + 1, 2) for i in (3, 2, 1, 0)]), 16, 10).cast("long")


def _codes(name: str):
    def run(spark, sf_dir):
        rows = fixture(spark, sf_dir, name).rows
        columns = [c for i in (1, 2) for c in (F.hex(f"q{i}").alias(f"q{i}"), F.round(F.col(f"gain{i}").cast("double"), 5).alias(f"gain{i}"), F.round(F.col(f"rho{i}").cast("double"), 5).alias(f"rho{i}"), _little_word(f"h{i}").alias(f"h{i}"))]
        return rows.select("id", "cell", *columns)

    return run


CODES = {f"codes_{name}": name for name in ("norm_explicit", "norm_gain", "residual", "residual_projection", "product")}
SEARCH_QUERIES |= {query: _named(query, _codes(name)) for query, name in CODES.items()}


def coarse_product_cells(spark, sf_dir):
    """Lists whose centroids are all pairs of two halves; SQL finds the halves apart."""
    return fixture(spark, sf_dir, "product_cells").rows.select("id", "cell")


def shrink_share(spark, sf_dir):
    from hyperladder.operators import audit

    return audit.shrink_share(fixture(spark, sf_dir), plane_table(spark), 0.01)


def rung_shares(spark, sf_dir):
    """Shares of pairs that enter, are tested, pass and are measured, by rung."""
    found = searched(spark, sf_dir, "ladder_approx_topk")
    shares = found.ratios(fixture(spark, sf_dir).rows.count(), 2)
    return shares.select("rung", *[F.round(c, 6).alias(c) for c in ("enter_share", "tested_share", "passed_share", "measured_share")])


def coefficients(spark, sf_dir):
    from hyperladder.operators import metrics

    counters, n = searched(spark, sf_dir, "ladder_approx_topk").counters, fixture(spark, sf_dir).rows.count()
    return metrics.alpha(counters, n, 2, 5).crossJoin(metrics.beta(counters, n, 5)).select(*[F.round(c, 6).alias(c) for c in ("alpha", "passed", "measured")])


def work_units(spark, sf_dir):
    from hyperladder.operators import metrics

    return metrics.work(searched(spark, sf_dir, "ladder_approx_topk").counters, sqlform.SUB, 1, D)


def _runs(spark, sf_dir):
    """Orders as runs (method, time, recall) for the measures over runs: their status, total price and day of the month."""
    return load(spark, sf_dir, "orders").select(F.col("o_orderstatus").alias("method"), F.col("o_totalprice").cast("double").alias("time"), F.dayofmonth("o_orderdate").cast("double").alias("recall"))


_RUNS_SQL = "r AS (SELECT o_orderstatus AS method, o_totalprice::DOUBLE AS time, day(o_orderdate)::DOUBLE AS recall FROM orders)"


def frontier_of_runs(spark, sf_dir):
    from hyperladder.operators import metrics

    return metrics.frontier(_runs(spark, sf_dir))


def speedup_of_runs(spark, sf_dir):
    from hyperladder.operators import metrics

    return metrics.speedup(_runs(spark, sf_dir), "F", "O", 28.0)


def _by_point(spark, sf_dir, rows_of, schema: str):
    """Rows ``rows_of(id, cosine)`` of every embedding, with its cosine to the first plane's normal, by the functions of ``theory``."""
    import pyarrow as pa

    from hyperladder.operators.scan import matrix

    names = [x.split()[0] for x in schema.split(", ")]

    def kernel(batches):
        for batch in batches:
            if batch.num_rows:
                x = matrix(batch.column(1))
                cosine = np.minimum(1.0, np.abs(x @ NORMALS[0]) / np.maximum(np.linalg.norm(x, axis=1), 1e-300))
                rows = [r for i, c in zip(batch.column(0).to_pylist(), cosine.tolist(), strict=True) for r in rows_of(i, c)]
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows, strict=True)], names)

    return vectors.emb(spark, sf_dir).mapInArrow(kernel, schema)


#: CTE ``a``: id and cosine to the first plane's normal.
_COSINES_SQL = f"{VECTORS}, a AS (SELECT id, least(1.0::DOUBLE, abs({sql_dot('vec', sql_list(NORMALS[0]))}) / greatest(sqrt(list_dot_product(vec, vec)), 1e-300)) AS t0 FROM v)"


def collision_table(spark, sf_dir):
    """Agreement of a sign bit at the cosine bound of each point, for points within the cut and for far ones, where they are defined."""
    rows_of = lambda i, t0: [(i, eta, *(round(x, 6) for x in (theory.collision_prob(math.acos(t0)), theory.p0(t0), theory.p1(t0 + 0.3), theory.p0_far(t0, eta), theory.p1_far(t0, eta)))) for eta in (0.0, 0.1, 0.15) if eta <= t0 and eta <= 1 - t0]
    return _by_point(spark, sf_dir, rows_of, "id long, eta double, same double, p0 double, p1 double, p0_far double, p1_far double")


def guarantee_table(spark, sf_dir):
    """What a tolerance promises that just covers as many collisions as a point's bound expects beyond half of the bits."""
    rows_of = lambda i, t0: [(i, m, round(theory.epsilon(m, m * (theory.p0(t0) - 0.5)), 6), round(theory.epsilon(m, m * (theory.p0(t0) - 0.5), True), 6)) for m in (32, 64)]
    return _by_point(spark, sf_dir, rows_of, "id long, m long, one_sided double, two_sided double")


def ladder_product_quantizer(spark, sf_dir):
    return rounded(ladder_search(built(spark, sf_dir, IndexParams.small(quantizer="product")), plane_table(spark), 10, mode="exact", seed_size=50).topk)


def ladder_residual_quantizer(spark, sf_dir):
    return rounded(ladder_search(built(spark, sf_dir, IndexParams.small(quantizer="residual", gain="none", levels=2)), plane_table(spark), 10, mode="exact", seed_size=50).topk)


def exact_topk_lineitem(spark, sf_dir):
    u, b = _line_plane()
    return distances(linear_scan(vectors.line_num(spark, sf_dir), planes.of_arrays(spark, [u], [b]), 10))


def _line_plane() -> tuple[list[float], float]:
    w, c = [0.02, 0.0, 8.0, 0.0, 0.0], -0.7
    size = math.sqrt(sum(x * x for x in w))
    return [x / size for x in w], -c / size


def exact_topk_docs(spark, sf_dir):
    return distances(linear_scan(vectors.doc_hash(spark, sf_dir, 50), planes.of_arrays(spark, planes.random_normals(50, 2, 5), [0.0, 10.0]), 10))


def _customer_planes() -> tuple[np.ndarray, list[float]]:
    return planes.random_normals(CUSTOMER_CELLS, 2, 5), [0.0, 1000.0]


#: Cells of spend: 25 brands and 6 types; fewer occur in small tables.
CUSTOMER_CELLS = 150


def _customers(spark, sf_dir):
    df = vectors.cust_taste(spark, sf_dir)
    d = df.select(F.size("vec")).first()[0]
    normals, offsets = _customer_planes()
    return planes.of_arrays(spark, normals[:, :d], offsets), df


def exact_topk_customers(spark, sf_dir):
    asked, df = _customers(spark, sf_dir)
    return linear_scan(df, asked, 10).select("query_id", "rank", F.round("dist", 3).alias("dist"))


def ladder_lossless_customers(spark, sf_dir):
    """Vectors of very different lengths: spend by brand and type."""
    asked, _ = _customers(spark, sf_dir)
    found = ladder_search(built(spark, sf_dir, IndexParams.small(levels=2, sub=8), "cust_taste"), asked, 10, mode="exact", seed_size=50)
    return found.topk.select("query_id", "rank", F.round("dist", 3).alias("dist"))


def _customer_sql() -> str:
    normals, offsets = _customer_planes()
    p = "p(query_id, u, b) AS (VALUES " + ", ".join(f"({i}::BIGINT, {sql_list(u)}, {b!r})" for i, (u, b) in enumerate(zip(normals, offsets, strict=True))) + ")"
    return f"""WITH {p}, c AS (SELECT cell, row_number() OVER (ORDER BY cell) AS place FROM (SELECT DISTINCT p_brand || '|' || p_type AS cell FROM part)),
        s AS (SELECT o_custkey AS id, place, sum(l_extendedprice) AS spend FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN c ON cell = p_brand || '|' || p_type GROUP BY ALL),
        i AS (SELECT DISTINCT id FROM s), a AS (SELECT id, place FROM i, c), v AS (SELECT a.id, list(coalesce(spend, 0)::DOUBLE ORDER BY a.place) AS vec FROM a LEFT JOIN s ON a.id = s.id AND a.place = s.place GROUP BY a.id),
        w AS (SELECT query_id, list(x / n ORDER BY i) AS u, any_value(b / n) AS b FROM (SELECT query_id, b, i, u[i] AS x, sqrt(list_dot_product(u[1:d], u[1:d])) AS n FROM p, (SELECT count(*) AS d FROM c), LATERAL (SELECT unnest(range(1, d + 1)) AS i)) GROUP BY query_id),
        r AS (SELECT query_id, abs({sql_dot('vec', 'u')} - b) AS dist, row_number() OVER (PARTITION BY query_id ORDER BY abs({sql_dot('vec', 'u')} - b))::INT AS rank FROM v, w) SELECT query_id, rank, round(dist, 3) AS dist FROM r WHERE rank <= 10"""


_DOC_SQL = """c AS (SELECT doc_id AS id, list_transform(list_filter(string_split(lower(text), ''), lambda x: x <> ''), lambda x: unicode(x)) AS c FROM documents WHERE length(text) >= 3),
    g AS (SELECT id, unnest(list_transform(range(1, len(c) - 1), lambda i: (c[i] * 961 + c[i + 1] * 31 + c[i + 2]) % 50)) AS g FROM c),
    n AS (SELECT id, g, count(*) AS n FROM g GROUP BY id, g), i AS (SELECT DISTINCT id FROM n), a AS (SELECT id, h FROM i, (SELECT unnest(range(50)) AS h)),
    v AS (SELECT a.id, list(coalesce(n.n, 0)::DOUBLE ORDER BY a.h) AS vec FROM a LEFT JOIN n ON a.id = n.id AND a.h = n.g GROUP BY a.id)"""


# ----------------------------------------------------------------------------------------------- pieces of the method
def hyperplane_normalize(spark, sf_dir):
    w = load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("query_id"), F.transform("embedding", lambda x: x.cast("double") * 3).alias("w"), (F.col("vec_id") * 0.1).alias("c"))
    return planes.normalize(w).select("query_id", F.round(dist.norm(F.col("u")), 6).alias("size"), (F.round("b", 6) + F.lit(0.0)).alias("b"))


def vector_norms(spark, sf_dir):
    return vectors.emb(spark, sf_dir).select("id", F.round(dist.norm(F.col("vec")), 6).alias("norm"))


def dot_products(spark, sf_dir):
    return vectors.emb(spark, sf_dir).select("id", F.round(dist.dot(F.col("vec"), dist.literal(NORMALS[0])), 6).alias("dot"))


def slab_filter(spark, sf_dir):
    return rounded(slab(vectors.emb(spark, sf_dir), plane_table(spark), 0.02))


def halfspace_count(spark, sf_dir):
    both = vectors.emb(spark, sf_dir).join(F.broadcast(plane_table(spark)))
    return both.groupBy("query_id").agg(F.count_if(dist.signed_margin(F.col("vec"), F.col("u"), F.col("b")) > 0).alias("above"), F.count(F.lit(1)).alias("points"))


def coarse_assign(spark, sf_dir):
    return sqlform.coarse(vectors.emb(spark, sf_dir), sqlform.fixture_model()).select("id", "cell")


def sign_codes(spark, sf_dir):
    return sqlform.signs(sqlform.coarse(vectors.emb(spark, sf_dir), sqlform.fixture_model()), sqlform.fixture_model()).select("id", "h")


def decisions(spark, sf_dir):
    out = sqlform.judged(vectors.emb(spark, sf_dir), sqlform.fixture_model(), sqlform.fixture_plane())
    return out.select("id", "cell", F.round("a", 6).alias("a"), F.round("rho", 6).alias("rho"), F.round("tau", 6).alias("tau"), "collisions", "decision")


def encoded_by_kernel(spark, sf_dir):
    """List and sign word of every point by the Arrow kernel, with the same fixture model as the SQL form."""
    from hyperladder.operators.index import encoded

    model = sqlform.fixture_model()
    rows = encoded(vectors.emb(spark, sf_dir), model, vectors=False)
    return rows.select("id", "cell", F.round(F.col("rho0").cast("double"), 4).alias("rho0"))


def bounds_t0_t1(spark, sf_dir):
    margin = dist.dot(F.col("vec"), dist.literal(NORMALS[0]))
    rows = vectors.emb(spark, sf_dir).select("id", margin.alias("a"), F.lit(0.05).alias("b"), F.lit(0.01).alias("w"), F.lit(0.5).alias("rho"))
    args = [F.col(c) for c in ("a", "b", "w", "rho")]
    return rows.select("id", F.round(dist.t0(*args), 6).alias("t0"), F.round(dist.t1(*args), 6).alias("t1"), F.round(dist.agreement(dist.t1(*args)), 6).alias("p1"))


def bucket_shrinks(spark, sf_dir):
    rows = vectors.emb(spark, sf_dir).select("id", dist.dot(F.col("vec"), dist.literal(NORMALS[0])).alias("cosine"))
    return rows.select("id", (F.col("cosine") <= (F.lit(1.0) - F.lit(0.6)) / F.lit(1.0) * F.lit(0.3)).alias("shrinks"))


def tolerance_table(spark, sf_dir):
    """The tolerance whose error is the share of directions that lie beyond a point's bound."""
    rows_of = lambda i, t0: [(i, m, round(theory.tolerance(m, 1 - theory.p0(t0)), 6), round(theory.tolerance(m, 1 - theory.p0(t0), True), 6)) for m in (16, 32, 64, 128) if t0 < 1]
    return _by_point(spark, sf_dir, rows_of, "id long, m long, one_sided double, two_sided double")


def pass_prob_table(spark, sf_dir):
    """Predicted pass probabilities at the bounds of all points, to a fiftieth, and how many points have each."""
    import pyarrow as pa

    points = _by_point(spark, sf_dir, lambda i, t0: [(i, math.floor(50 * t0))], "id long, t long").groupBy("t").agg(F.count(F.lit(1)).alias("points"))

    def kernel(batches):
        for batch in batches:
            for t, n in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                rows = [(d, t / 50, n, round(theory.pass_prob(d, 64, 3, t / 50, limit=True), 6), round(theory.pass_prob(d, 64, 3, t / 50), 6)) for d in (64, 100, 384)]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows, strict=True)], ["d", "t0", "points", "limit_form", "exact_form"])

    return points.mapInArrow(kernel, "d long, t0 double, points long, limit_form double, exact_form double")


def rung_stats(spark, sf_dir):
    rows = rung_errors(fixture(spark, sf_dir).rows)
    return rows.select("rung", *[F.round(c, 5).alias(c) for c in ("mean", "p50", "p95")])


def cells_range_join(spark, sf_dir):
    """Groups of points (by label) whose ball meets the slab around each plane."""
    emb = load(spark, sf_dir, "embeddings").select("label", F.transform("embedding", lambda x: x.cast("double")).alias("vec"))
    along = emb.join(F.broadcast(plane_table(spark))).select("label", "query_id", dist.signed_margin(F.col("vec"), F.col("u"), F.col("b")).alias("m"))
    reach = along.groupBy("label", "query_id").agg(F.min("m").alias("low"), F.max("m").alias("high"))
    return reach.where("low <= 0.01 and high >= -0.01").select("label", "query_id", F.round("low", 6).alias("low"), F.round("high", 6).alias("high"))


def recall_hits_intersect(spark, sf_dir):
    exact = linear_scan(vectors.emb(spark, sf_dir), plane_table(spark), 10).select("query_id", "id")
    near = slab(vectors.emb(spark, sf_dir), plane_table(spark), 0.01).select("query_id", "id")
    return exact.intersect(near)


#: Width of a slab that misses some of the ten nearest points.
MISSED_BEYOND = 0.0005


def missed_except(spark, sf_dir):
    exact = linear_scan(vectors.emb(spark, sf_dir), plane_table(spark), 10).select("query_id", "id")
    near = slab(vectors.emb(spark, sf_dir), plane_table(spark), MISSED_BEYOND).select("query_id", "id")
    return exact.exceptAll(near)


def unindexed_anti(spark, sf_dir):
    docs, labels = load(spark, sf_dir, "documents").select("doc_id"), load(spark, sf_dir, "labels").select("doc_id")
    return docs.join(labels, "doc_id", "left_anti")


def survivor_semi(spark, sf_dir):
    docs, labels = load(spark, sf_dir, "documents").select("doc_id", "lang", "source"), load(spark, sf_dir, "labels").where("toxic = 1").select("doc_id")
    return docs.join(labels, "doc_id", "left_semi")


def margin_gap(spark, sf_dir):
    """Distance between neighbours in the order of margins along the first plane."""
    m = vectors.emb(spark, sf_dir).select("id", dist.signed_margin(F.col("vec"), dist.literal(NORMALS[0]), F.lit(OFFSETS[0])).alias("m"))
    near = m.where("abs(m) <= 0.05")
    order = Window.partitionBy((F.col("m") > 0)).orderBy("m", "id")
    return near.select("id", F.round("m", 6).alias("margin"), F.round(F.col("m") - F.lag("m").over(order), 6).alias("gap"))


def running_pass(spark, sf_dir):
    counts = load(spark, sf_dir, "embeddings").groupBy("label").agg(F.count(F.lit(1)).alias("n"))
    return counts.select("label", "n", F.sum("n").over(Window.orderBy("label").rowsBetween(Window.unboundedPreceding, 0)).alias("upto"))  # ten labels


def label_cube(spark, sf_dir):
    c, n = load(spark, sf_dir, "customer"), load(spark, sf_dir, "nation")
    both = c.join(F.broadcast(n), c["c_nationkey"] == n["n_nationkey"])
    return both.cube("n_regionkey", "c_mktsegment").agg(F.count(F.lit(1)).alias("customers"), F.round(F.avg("c_acctbal"), 4).alias("mean_balance"))


def rung_stats_rollup(spark, sf_dir):
    rows = load(spark, sf_dir, "lineitem").select("l_returnflag", "l_linestatus", "l_discount")
    return rows.rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("l_discount"), 4).alias("mean_discount"))


def cust_taste_pivot(spark, sf_dir):
    part = load(spark, sf_dir, "part").select("p_partkey", "p_type")
    kinds = sorted(r[0] for r in part.select("p_type").distinct().collect())
    lines = load(spark, sf_dir, "lineitem").select("l_partkey", "l_returnflag", "l_quantity").join(part, F.col("l_partkey") == F.col("p_partkey"))
    return lines.groupBy("l_returnflag").pivot("p_type", kinds).agg(F.sum("l_quantity")).select("l_returnflag", F.round(sum(F.coalesce(F.col(f"`{k}`"), F.lit(0.0)) for k in kinds), 2).alias("quantity"))


def event_hour_features(spark, sf_dir):
    return load(spark, sf_dir, "events").groupBy("user_id", "event_type", F.hour("ts").alias("hour")).agg(F.count(F.lit(1)).alias("events"))


def props_json(spark, sf_dir):
    k = F.get_json_object("props", "$.k")
    return load(spark, sf_dir, "events").groupBy(k.alias("k")).agg(F.count(F.lit(1)).alias("events"), F.round(F.sum("value"), 4).alias("total"))


def events_asof(spark, sf_dir):
    """The latest event of the customer's user number before each of the first orders, by one union and a window, no range join."""
    orders = load(spark, sf_dir, "orders").select(F.pmod("o_custkey", F.lit(15)).alias("user"), "o_orderkey", F.col("o_orderdate").alias("at"))
    events = load(spark, sf_dir, "events").select(F.pmod("user_id", F.lit(15)).alias("user"), F.col("ts").alias("at"), "event_id")
    both = orders.select("user", "at", "o_orderkey", F.lit(None).cast("long").alias("event_id")).unionByName(events.select("user", "at", F.lit(None).cast("long").alias("o_orderkey"), "event_id"))
    order = Window.partitionBy("user").orderBy("at", F.col("event_id").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("last", F.last("event_id", ignorenulls=True).over(order)).where("o_orderkey is not null").select("o_orderkey", F.col("last").alias("event_id"))


def drift_tumbling(spark, sf_dir):
    from hyperladder.streaming.standing import tumbling

    out = tumbling(load(spark, sf_dir, "events"), "1 hour")
    return out.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "events", F.round("mean_value", 6).alias("mean_value"))


def sessions_per_user(spark, sf_dir):
    from hyperladder.streaming.standing import sessions

    return sessions(load(spark, sf_dir, "events")).groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("events").alias("events"))


def standing_plane_alerts(spark, sf_dir):
    from hyperladder.streaming.standing import alerts

    return rounded(alerts(vectors.emb(spark, sf_dir), plane_table(spark), 0.01)).select("query_id", "id", "dist")


def upsert_equals_rebuild(spark, sf_dir):
    """Half encoded, the rest put in later, a few deleted: the same answers as on the whole set without them."""
    from hyperladder.streaming.updates import delete, upsert

    index, emb = built(spark, sf_dir), vectors.emb(spark, sf_dir)
    half = LadderIndex.build(emb.where("id % 2 = 0"), model=index.model)
    whole = delete(upsert(half, emb.where("id % 2 = 1")), emb.where("id % 20 = 0").select("id"))
    return rounded(ladder_search(whole, plane_table(spark), 10, mode="exact", seed_size=50).topk)


def active_learning_round(spark, sf_dir):
    """The documents nearest to a fixed plane: those a classifier is least sure of."""
    p = planes.of_arrays(spark, planes.random_normals(50, 1, 9), [5.0])
    return distances(linear_scan(vectors.doc_hash(spark, sf_dir, 50), p, 20))


def sql_topk(spark, sf_dir):
    from hyperladder.plans.sql import register

    register(spark)
    vectors.emb(spark, sf_dir).createOrReplaceTempView("points_for_sql_topk")
    u = "array(" + ",".join(f"{float(x)!r}D" for x in NORMALS[1]) + ")"
    return spark.sql(f"SELECT id, round(d, 6) AS dist FROM (SELECT id, plane_distance(vec, {u}, {OFFSETS[1]}D) AS d FROM points_for_sql_topk) ORDER BY d, id LIMIT 10")


# ------------------------------------------------------------------------------------------- baselines and measures
#: Small tables of product hashes whose normals can stand in a SQL text.
HASH_BITS, HASH_TABLES, HASH_SEED = 3, 2, 3


def _product_normals(factors: int) -> np.ndarray:
    return np.random.default_rng(HASH_SEED).standard_normal((HASH_TABLES, HASH_BITS, factors, D + 1))


def _product_topk(spark, sf_dir, factors: int):
    from hyperladder.operators.baselines import product_hash

    return rounded(product_hash(vectors.emb(spark, sf_dir), plane_table(spark), 10, HASH_BITS, HASH_TABLES, factors, HASH_SEED))


def bilinear_topk(spark, sf_dir):
    return _product_topk(spark, sf_dir, 2)


def multilinear_topk(spark, sf_dir):
    return _product_topk(spark, sf_dir, 4)


def _product_sql(factors: int) -> str:
    normals = _product_normals(factors)

    def key(vector: str, table: int, plane: bool) -> str:
        bits = []
        for j in range(HASH_BITS):
            sign = " * ".join(f"(CASE WHEN list_dot_product({vector}, {sql_list(normals[table, j, f])}) >= 0 THEN 1 ELSE -1 END)" for f in range(factors))
            bits.append(f"(CASE WHEN {sign} {'< 0' if plane else '>= 0'} THEN {1 << j} ELSE 0 END)")
        return " + ".join(bits)

    points = " UNION ALL ".join(f"SELECT id, {t} AS t, {key('z', t, False)} AS key FROM zv" for t in range(HASH_TABLES))
    asked = " UNION ALL ".join(f"SELECT query_id, {t} AS t, {key('z', t, True)} AS key FROM zp" for t in range(HASH_TABLES))
    return f"""WITH {VECTORS}, {plane_values()}, zv AS (SELECT id, list_append(vec, 1.0::DOUBLE) AS z FROM v), zp AS (SELECT query_id, list_append(u, (-b)::DOUBLE) AS z FROM p),
        k AS ({points}), a AS ({asked}), c AS (SELECT DISTINCT query_id, id FROM k JOIN a USING (t, key)),
        d AS (SELECT query_id, id, abs({sql_dot('vec', 'u')} - b) AS dist FROM c JOIN v USING (id) JOIN p USING (query_id)), r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, id)::INT AS rank FROM d)
        SELECT query_id::BIGINT AS query_id, rank, id, round(dist, 6) AS dist FROM r WHERE rank <= 10"""


#: A small lift whose coordinates and rays can stand in a SQL text, and the width of its windows.
LIFT_HASHES, LIFT_WIDTH, LIFT_CANDIDATES = 4, {False: 0.5, True: 1.2}, 100


def _lift(spark, sf_dir, far: bool):
    from hyperladder.operators.baselines import LiftIndex, LiftParams

    params = LiftParams(hashes=LIFT_HASHES, coordinates=1, groups=2, least=1, candidates=LIFT_CANDIDATES)
    return LiftIndex(vectors.emb(spark, sf_dir), scratch(spark, "lift"), params, far)


def nn_lift_topk(spark, sf_dir):
    return rounded(_lift(spark, sf_dir, False).search(plane_table(spark), 10, width=LIFT_WIDTH[False]))


def fn_lift_topk(spark, sf_dir):
    return rounded(_lift(spark, sf_dir, True).search(plane_table(spark), 10, width=LIFT_WIDTH[True]))


def nn_lift_collisions(spark, sf_dir):
    return _lift(spark, sf_dir, False).collisions(plane_table(spark), LIFT_WIDTH[False])


def fn_lift_collisions(spark, sf_dir):
    return _lift(spark, sf_dir, True).collisions(plane_table(spark), LIFT_WIDTH[True])


def _lift_sql(far: bool) -> str:
    """CTE ``c``: query_id, id, n (collisions) and ``t``: the nearest of the candidates."""
    from hyperladder.operators.baselines import LiftParams, lifted, sampled_coordinates

    rng = np.random.default_rng(LiftParams().seed)
    at = sampled_coordinates(D + 1, D + 1, rng)
    rays = rng.standard_normal((LIFT_HASHES, len(at) + 1))
    q = lifted(np.column_stack([NORMALS, -np.array(OFFSETS)]), at) * (1 if far else -1)
    f = "[" + ", ".join(f"z[{i + 1}] * z[{j + 1}]" + ("" if i == j else " * sqrt(2.0::DOUBLE)") for i, j in at.tolist()) + "]"
    edge = "(SELECT min(s) FILTER (WHERE i >= 0.5 * n) FROM (SELECT s, row_number() OVER (ORDER BY s) AS i, count(*) OVER () AS n FROM f))" if far else "'inf'::DOUBLE"
    q = q / np.maximum(np.linalg.norm(q, axis=1, keepdims=True), 1e-300)
    asked = ", ".join(f"({i}::BIGINT, {sql_list(x)})" for i, x in enumerate(q @ rays[:, :-1].T))
    along = "[" + ", ".join(f"({sql_dot('f', sql_list(r[:-1]))} + pad * {float(r[-1])!r})::FLOAT::DOUBLE" for r in rays) + "]"
    sign = ">=" if far else "<="
    return f"""WITH {VECTORS}, z AS (SELECT id, list_append(vec, 1.0::DOUBLE) AS z FROM v), l AS (SELECT id, {f} AS f FROM z), f AS (SELECT id, f, list_dot_product(f, f) AS s FROM l),
        e AS (SELECT max(s) AS top, {edge} AS low FROM f), o AS (SELECT id, f, s, CASE WHEN s <= low AND low < top THEN low ELSE top END AS own FROM f, e), g AS (SELECT id, f, own, sqrt(greatest(0.0, own - s)) AS pad FROM o),
        h AS (SELECT id, own, {along} AS along FROM g), a(query_id, asked) AS (VALUES {asked}),
        c AS (SELECT query_id, id, len(list_filter(list_zip(along, asked), lambda x: abs(x[1] - sqrt(own) * x[2]) {sign} {LIFT_WIDTH[far]})) AS n FROM h, a),
        w AS (SELECT query_id, id FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY n DESC, id) AS i FROM c WHERE n >= 1) WHERE i <= {LIFT_CANDIDATES}), {plane_values()},
        d AS (SELECT w.query_id, id, abs({sql_dot('vec', 'u')} - b) AS dist FROM w JOIN v USING (id) JOIN p ON p.query_id = w.query_id), t AS (SELECT query_id, id, dist, row_number() OVER (PARTITION BY query_id ORDER BY dist, id)::INT AS rank FROM d)"""


def lift_identity(spark, sf_dir):
    """The product of lifted vectors is the square of the margin: both from the same kernel, the latter checked in SQL."""
    import pyarrow as pa

    from hyperladder.operators.baselines import lifted
    from hyperladder.operators.scan import matrix

    q = lifted(np.append(NORMALS[1], -OFFSETS[1])[None])

    def kernel(batches):
        for batch in batches:
            if batch.num_rows:
                x = matrix(batch.column(1))
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array((lifted(np.column_stack([x, np.ones(len(x))])) @ q.T)[:, 0])], ["id", "squared"])

    return rounded(vectors.emb(spark, sf_dir).mapInArrow(kernel, "id long, squared double"), "squared")


def flat_code_rerank_all(spark, sf_dir):
    """With as many candidates as there are points, reranking codes is the exact answer."""
    from hyperladder.operators.baselines import flat_code_rerank

    index = built(spark, sf_dir)
    return rounded(flat_code_rerank(index, plane_table(spark), 10, index.rows.count()))


def flat_code_rerank_topk(spark, sf_dir):
    from hyperladder.operators.baselines import flat_code_rerank

    return rounded(flat_code_rerank(fixture(spark, sf_dir), plane_table(spark), 10, 50))


def _found_and_true(spark, sf_dir):
    return searched(spark, sf_dir, "ladder_approx_tight_cap").topk, linear_scan(vectors.emb(spark, sf_dir), plane_table(spark), 10)


def recall_table(spark, sf_dir):
    """Recall of an approximate search with a tight ratio cap."""
    from hyperladder.operators.metrics import recall

    return rounded(recall(*_found_and_true(spark, sf_dir)), "recall")


def miss_rate_table(spark, sf_dir):
    from hyperladder.operators.metrics import miss_rate

    return rounded(miss_rate(*_found_and_true(spark, sf_dir)), "missed")


def approx_ratio_table(spark, sf_dir):
    from hyperladder.operators.metrics import ratio

    return rounded(ratio(*_found_and_true(spark, sf_dir)), "ratio", 4)


def exact_topk_events(spark, sf_dir):
    u = planes.random_normals(120, 1, 4)
    return distances(linear_scan(vectors.user_events(spark, sf_dir), planes.of_arrays(spark, u, [3.0]), 10))


def lateral_topk(spark, sf_dir):
    """The five nearest points of each plane by a lateral join."""
    points, asked = vectors.emb(spark, sf_dir), plane_table(spark)
    points.createOrReplaceTempView("points_for_lateral")
    asked.createOrReplaceTempView("planes_for_lateral")
    margin = "abs(aggregate(zip_with(vec, u, (x, y) -> x * y), 0D, (s, x) -> s + x) - b)"
    return spark.sql(f"SELECT query_id, id, round(dist, 6) AS dist FROM planes_for_lateral, LATERAL (SELECT id, {margin} AS dist FROM points_for_lateral ORDER BY dist, id LIMIT 5)")


def inner_product_is_not_distance(spark, sf_dir):
    """How many of the ten points with the largest inner product are among the ten nearest to the plane."""
    dots = vectors.emb(spark, sf_dir).join(F.broadcast(plane_table(spark))).select("query_id", "id", dist.dot(F.col("vec"), F.col("u")).alias("dot"))
    top = dots.withColumn("n", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("dot"), "id"))).where("n <= 10").select("query_id", "id")
    near = linear_scan(vectors.emb(spark, sf_dir), plane_table(spark), 10).select("query_id", "id")
    return near.join(top.withColumn("top", F.lit(1)), ["query_id", "id"], "left").groupBy("query_id").agg(F.count("top").alias("shared"))


# ------------------------------------------------------------------------------------ sources, sinks, administration
#: Plane, cut and ratio cap of the SQL table function's query.
CANDIDATES = (1, 0.02, 0.3)


def sql_candidates(spark, sf_dir):
    """Ids that approximate mode has to measure, from a SQL text."""
    from hyperladder.plans.sql import register_search

    plane, cut, delta = CANDIDATES
    index = fixture(spark, sf_dir)
    register_search(spark, "ladder_candidates", index)
    index.rows.createOrReplaceTempView("rows_for_candidates")
    u = "array(" + ",".join(f"{float(x)!r}D" for x in NORMALS[plane]) + ")"
    return spark.sql(f"SELECT id FROM ladder_candidates(TABLE(rows_for_candidates), {u}, {OFFSETS[plane]}D, {cut}D, {delta}D)")


def scan_index_cells(spark, sf_dir):
    """Two lists of an index by the data source of index folders."""
    from hyperladder.sources.datasource import register

    register(spark)
    index = fixture(spark, sf_dir)
    return spark.read.format("ladder").option("path", index.stats["path"]).option("cells", "1,3").load().select("id", "cell")


def scan_embeddings_text(spark, sf_dir):
    """Vectors written as JSON lines and read back with a schema of ours."""
    path = scratch(spark, "json")
    load(spark, sf_dir, "embeddings").select("vec_id", "label").write.json(path)
    return spark.read.schema("vec_id long, label int").json(path)


def results_sink(spark, sf_dir):
    """Results in folders by plane, and one plane read back from its folder alone."""
    path = scratch(spark, "results")
    linear_scan(vectors.emb(spark, sf_dir), plane_table(spark), 10).write.partitionBy("query_id").parquet(path)
    return rounded(spark.read.parquet(path).where("query_id = 2")).select(F.col("query_id").cast("long").alias("query_id"), "rank", "id", "dist")


def bucketed_measure(spark, sf_dir):
    """Points and candidate pairs in tables bucketed by id: their join needs no shuffle."""
    import uuid

    points, pairs = (f"hyperladder_{x}_{uuid.uuid4().hex[:8]}" for x in ("points", "pairs"))
    vectors.emb(spark, sf_dir).write.format("parquet").option("path", scratch(spark, points)).bucketBy(8, "id").sortBy("id").saveAsTable(points)
    chosen = slab(vectors.emb(spark, sf_dir), plane_table(spark), 0.01).select("query_id", "id")
    chosen.write.format("parquet").option("path", scratch(spark, pairs)).bucketBy(8, "id").sortBy("id").saveAsTable(pairs)
    both = spark.table(points).join(spark.table(pairs).hint("merge"), "id").join(F.broadcast(plane_table(spark)), "query_id")
    return both.select("query_id", "id", F.round(dist.distance(F.col("vec"), F.col("u"), F.col("b")), 6).alias("dist"))


def validate_index(spark, sf_dir):
    from hyperladder.operators.index import validate

    return validate(fixture(spark, sf_dir))


def drift_by_day(spark, sf_dir):
    """Mean residual of the points that came in each day against that of the whole index; points take the times of events."""
    from hyperladder.streaming.updates import drift

    index = fixture(spark, sf_dir)
    rows = index.rows.join(load(spark, sf_dir, "events").select(F.col("event_id").alias("id"), "ts"), "id")
    out = drift(rows, index, "1 day", limit=1.0)
    return out.select(F.date_format("start", "yyyy-MM-dd").alias("start"), F.round("mean_rho", 5).alias("mean_rho"), "points", F.round("ratio", 5).alias("ratio"))


QUERIES = {f.__name__: f for f in (
    bilinear_topk, multilinear_topk, nn_lift_topk, fn_lift_topk, nn_lift_collisions, fn_lift_collisions, lift_identity, flat_code_rerank_all, flat_code_rerank_topk, recall_table, miss_rate_table, approx_ratio_table, exact_topk_events, lateral_topk, inner_product_is_not_distance,
    exact_topk, exact_topk_sql, ladder_lossless_topk, ladder_lossless_safe_cells, ladder_lossless_waves, ladder_lossless_task_local, ladder_lossless_staged, ladder_lossless_refine, ladder_recall_tight,
    ladder_approx_trained, promised_ratios, coarse_product_cells, shrink_share, rung_shares, coefficients, work_units, frontier_of_runs, speedup_of_runs, collision_table, guarantee_table, ladder_lossless_customers, ladder_product_quantizer, ladder_residual_quantizer, exact_topk_lineitem, exact_topk_docs, exact_topk_customers, hyperplane_normalize, vector_norms, dot_products, slab_filter,
    halfspace_count, coarse_assign, sign_codes, decisions, encoded_by_kernel, bounds_t0_t1, bucket_shrinks, tolerance_table, pass_prob_table, rung_stats, cells_range_join, recall_hits_intersect, missed_except, unindexed_anti,
    survivor_semi, margin_gap, running_pass, label_cube, rung_stats_rollup, cust_taste_pivot, event_hour_features, props_json, events_asof, drift_tumbling, sessions_per_user, standing_plane_alerts, upsert_equals_rebuild,
    active_learning_round, sql_topk, sql_candidates, scan_index_cells, scan_embeddings_text, results_sink, bucketed_measure, validate_index, drift_by_day,
)} | SEARCH_QUERIES


def oracles() -> dict[str, str]:
    exact = topk_sql(VECTORS, plane_values(), 10)
    model, u = sqlform.fixture_model(), sqlform.fixture_plane()
    line_u, line_b = _line_plane()
    line = f"""v AS (SELECT 0::BIGINT AS id, [l_quantity, l_extendedprice, l_discount, l_tax, date_diff('day', DATE '1995-01-01', l_shipdate::DATE)::DOUBLE] AS vec FROM lineitem)"""
    docs = "p(query_id, u, b) AS (VALUES " + ", ".join(f"({i}, {sql_list(x)}, {b!r})" for i, (x, b) in enumerate(zip(planes.random_normals(50, 2, 5), (0.0, 10.0), strict=True))) + ")"
    learn = f"p(query_id, u, b) AS (VALUES (0, {sql_list(planes.random_normals(50, 1, 9)[0])}, 5.0))"
    margin = f"{sql_dot('vec', sql_list(NORMALS[0]))}"
    hits = f"WITH {VECTORS}, {plane_values()}, d AS (SELECT query_id::BIGINT AS query_id, id, abs({sql_dot('vec', 'u')} - b) AS dist FROM v, p), r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, id) AS rank FROM d), e AS (SELECT query_id, id FROM r WHERE rank <= 10), n AS (SELECT query_id, id FROM d WHERE dist <= 0.01)"
    p = plane_values()
    climbed = sqlladder.climbed_sql(p, SEARCHES["ladder_approx_topk"][1])
    rated = f"{sqlladder.climbed_sql(p, SEARCHES['ladder_approx_tight_cap'][1])}, t AS (SELECT query_id::BIGINT AS query_id, id, abs({sql_dot('vec', 'u')} - b) AS dist FROM v, p), w AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, id) AS rank FROM t) WHERE rank <= 10), h AS (SELECT * FROM topk)"
    out = {name: exact for name in ("exact_topk", "exact_topk_sql", "ladder_lossless_topk", "ladder_lossless_safe_cells", "ladder_lossless_waves", "ladder_lossless_task_local", "ladder_lossless_staged", "ladder_lossless_refine", "ladder_recall_tight", "ladder_product_quantizer", "ladder_residual_quantizer")}
    out |= {
        "exact_topk_lineitem": topk_sql(line, f"p(query_id, u, b) AS (VALUES (0, {sql_list(line_u)}, {line_b!r}))", 10, False),
        "exact_topk_docs": topk_sql(_DOC_SQL, docs, 10, False),
        "active_learning_round": topk_sql(_DOC_SQL, learn, 20, False),
        "hyperplane_normalize": "WITH w AS (SELECT vec_id AS query_id, list_transform(embedding::DOUBLE[], lambda x: x * 3) AS w, vec_id * 0.1::DOUBLE AS c FROM embeddings), n AS (SELECT *, sqrt(list_dot_product(w, w)) AS n FROM w) SELECT query_id, round(sqrt(list_dot_product(list_transform(w, lambda x: x / n), list_transform(w, lambda x: x / n))), 6) AS size, round(-c / n, 6) + 0.0::DOUBLE AS b FROM n",
        "vector_norms": f"WITH {VECTORS} SELECT id, round(sqrt(list_dot_product(vec, vec)), 6) AS norm FROM v",
        "dot_products": f"WITH {VECTORS} SELECT id, round({margin}, 6) AS dot FROM v",
        "slab_filter": f"WITH {VECTORS}, {plane_values()} SELECT query_id, id, round(abs({sql_dot('vec', 'u')} - b), 6) AS dist FROM v, p WHERE abs({sql_dot('vec', 'u')} - b) <= 0.02",
        "standing_plane_alerts": f"WITH {VECTORS}, {plane_values()} SELECT query_id, id, round(abs({sql_dot('vec', 'u')} - b), 6) AS dist FROM v, p WHERE abs({sql_dot('vec', 'u')} - b) <= 0.01",
        "halfspace_count": f"WITH {VECTORS}, {plane_values()} SELECT query_id, count(*) FILTER (WHERE {sql_dot('vec', 'u')} - b > 0) AS above, count(*) AS points FROM v, p GROUP BY query_id",
        "coarse_assign": f"WITH {sqlform.coarse_sql(model)} SELECT id, cell FROM k",
        "sign_codes": f"WITH {sqlform.signs_sql(model)} SELECT id, h::BIGINT AS h FROM s",
        "decisions": sqlform.judged_sql(model, u),
        "encoded_by_kernel": f"WITH {sqlform.coarse_sql(model)} SELECT id, cell, round(sqrt(list_dot_product(r, r)), 4) AS rho0 FROM k",
        "bounds_t0_t1": f"WITH {VECTORS}, a AS (SELECT id, {margin} AS a FROM v), t AS (SELECT id, (abs(0.05::DOUBLE - a) - 0.01) / 0.5 AS t0, least(1.0, (abs(0.05::DOUBLE - a) + 0.01) / 0.5) AS t1 FROM a) SELECT id, round(t0, 6) AS t0, round(t1, 6) AS t1, round(1 - acos(t1) / pi(), 6) AS p1 FROM t",
        "bucket_shrinks": f"WITH {VECTORS} SELECT id, {margin} <= (1.0::DOUBLE - 0.6::DOUBLE) / 1.0 * 0.3::DOUBLE AS shrinks FROM v",
        "tolerance_table": f"WITH {_COSINES_SQL}, e AS (SELECT id, acos(t0) / pi() AS e FROM a WHERE t0 < 1) SELECT id, m::BIGINT AS m, round(sqrt(m / 2 * ln(1 / e)), 6) AS one_sided, round(sqrt(m / 2 * ln(2 / e)), 6) AS two_sided FROM (VALUES (16.0::DOUBLE), (32.0), (64.0), (128.0)) b(m), e",
        "cells_range_join": f"WITH e AS (SELECT label, embedding::DOUBLE[] AS vec FROM embeddings), {plane_values()}, m AS (SELECT label, query_id, {sql_dot('vec', 'u')} - b AS m FROM e, p), r AS (SELECT label, query_id, min(m) AS low, max(m) AS high FROM m GROUP BY label, query_id) SELECT label, query_id, round(low, 6) AS low, round(high, 6) AS high FROM r WHERE low <= 0.01 AND high >= -0.01",
        "recall_hits_intersect": f"{hits} SELECT * FROM e INTERSECT SELECT * FROM n",
        "missed_except": f"{hits}, x AS (SELECT query_id, id FROM d WHERE dist <= {MISSED_BEYOND}) SELECT * FROM e EXCEPT ALL SELECT * FROM x",
        "unindexed_anti": "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)",
        "survivor_semi": "SELECT doc_id, lang, source FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)",
        "margin_gap": f"WITH {VECTORS}, m AS (SELECT id, {margin} - 0.0 AS m FROM v), n AS (SELECT * FROM m WHERE abs(m) <= 0.05) SELECT id, round(m, 6) AS margin, round(m - lag(m) OVER (PARTITION BY m > 0 ORDER BY m, id), 6) AS gap FROM n",
        "running_pass": "WITH c AS (SELECT label, count(*) AS n FROM embeddings GROUP BY label) SELECT label, n, (sum(n) OVER (ORDER BY label))::BIGINT AS upto FROM c",
        "label_cube": "SELECT n_regionkey, c_mktsegment, count(*) AS customers, round(avg(c_acctbal), 4) AS mean_balance FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY CUBE (n_regionkey, c_mktsegment)",
        "rung_stats_rollup": "SELECT l_returnflag, l_linestatus, count(*) AS n, round(avg(l_discount), 4) AS mean_discount FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)",
        "cust_taste_pivot": "SELECT l_returnflag, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_returnflag",
        "event_hour_features": "SELECT user_id, event_type, hour(ts)::INT AS hour, count(*) AS events FROM events GROUP BY ALL",
        "props_json": "SELECT json_extract_string(props, '$.k') AS k, count(*) AS events, round(sum(value), 4) AS total FROM events GROUP BY 1",
        "events_asof": "WITH o AS (SELECT o_orderkey, o_custkey % 15 AS u, o_orderdate AS at FROM orders), e AS (SELECT user_id % 15 AS u, ts AS at, max(event_id) AS event_id FROM events GROUP BY 1, 2) SELECT o.o_orderkey, e.event_id FROM o ASOF LEFT JOIN e ON o.u = e.u AND o.at >= e.at",
        "drift_tumbling": "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS events, round(avg(value), 6) AS mean_value FROM events GROUP BY 1, 2",
        "sessions_per_user": "WITH g AS (SELECT user_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events) SELECT user_id, sum(new)::BIGINT AS sessions, count(*) AS events FROM g GROUP BY user_id",
        "upsert_equals_rebuild": topk_sql(VECTORS + ", w AS (SELECT 1)", plane_values(), 10).replace("FROM v, p)", "FROM v, p WHERE id % 20 <> 0)"),
        "bilinear_topk": _product_sql(2),
        "multilinear_topk": _product_sql(4),
        "flat_code_rerank_all": exact,
        "lift_identity": f"WITH {VECTORS} SELECT id, round(pow({sql_dot('vec', sql_list(NORMALS[1]))} - {OFFSETS[1]}, 2), 6) AS squared FROM v",
        "recall_table": f"{rated}, x AS (SELECT w.query_id, count(h.id) / 10.0 AS r FROM w LEFT JOIN h ON w.query_id = h.query_id AND w.id = h.id GROUP BY w.query_id) SELECT round(avg(r) * 100, 6) AS recall, count(*) AS queries FROM x",
        "miss_rate_table": f"{rated} SELECT w.rank::INT AS rank, round(avg(CASE WHEN h.id IS NULL THEN 1.0 ELSE 0.0 END), 6) AS missed, count(*) AS n FROM w LEFT JOIN h ON w.query_id = h.query_id AND w.id = h.id GROUP BY w.rank",
        "approx_ratio_table": f"{rated} SELECT w.query_id, w.rank::INT AS rank, round(CASE WHEN w.dist > 0 THEN h.dist / w.dist ELSE 1.0 END, 4) AS ratio FROM w JOIN h USING (query_id, rank)",
        "exact_topk_events": topk_sql("""k AS (SELECT event_type, row_number() OVER (ORDER BY event_type) - 1 AS k FROM (SELECT DISTINCT event_type FROM events)), n AS (SELECT user_id AS id, k * 24 + hour(ts) AS g, count(*) AS n FROM events JOIN k USING (event_type) GROUP BY ALL),
            i AS (SELECT DISTINCT id FROM n), a AS (SELECT id, h FROM i, (SELECT unnest(range(120)) AS h)), v AS (SELECT a.id, list(coalesce(n.n, 0)::DOUBLE ORDER BY a.h) AS vec FROM a LEFT JOIN n ON a.id = n.id AND a.h = n.g GROUP BY a.id)""", f"p(query_id, u, b) AS (VALUES (0, {sql_list(planes.random_normals(120, 1, 4)[0])}, 3.0))", 10, False),
        "lateral_topk": topk_sql(VECTORS, plane_values(), 5).replace("query_id, rank, id", "query_id, id"),
        "inner_product_is_not_distance": f"WITH {VECTORS}, {plane_values()}, d AS (SELECT query_id, id, {sql_dot('vec', 'u')} AS dot, abs({sql_dot('vec', 'u')} - b) AS dist FROM v, p), r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, id) AS n, row_number() OVER (PARTITION BY query_id ORDER BY dot DESC, id) AS m FROM d) SELECT query_id, count(*) FILTER (WHERE m <= 10) AS shared FROM r WHERE n <= 10 GROUP BY query_id",
        "sql_topk": f"WITH {VECTORS} SELECT id, round(abs({sql_dot('vec', sql_list(NORMALS[1]))} - {OFFSETS[1]}), 6) AS dist FROM v ORDER BY abs({sql_dot('vec', sql_list(NORMALS[1]))} - {OFFSETS[1]}), id LIMIT 10",
    }
    out |= {name: sqlladder.topk_sql(p, search, FIXTURES[model]()) for name, (model, search) in SEARCHES.items()}
    out |= {name: sqlladder.counters_sql(p, SEARCHES[of][1]) for name, of in COUNTED.items()}
    out |= {query: sqlladder.codes_sql(FIXTURES[name]()) for query, name in CODES.items()}
    halves = sqlladder.product_cells().centroids.astype(float)
    half = lambda rows, part: "[" + ", ".join(sql_list(x[part]) for x in rows) + "]"
    nearest = lambda table, part: f"list_position(list_transform({table}, lambda c: list_distance(vec[{part}], c)), list_min(list_transform({table}, lambda c: list_distance(vec[{part}], c)))) - 1"
    one, two = half(halves[::3], slice(0, D // 2)), half(halves[:3], slice(D // 2, D))
    for far, name in ((False, "nn_lift"), (True, "fn_lift")):
        out |= {f"{name}_topk": f"{_lift_sql(far)} SELECT query_id, rank, id, round(dist, 6) AS dist FROM t WHERE rank <= 10", f"{name}_collisions": f"{_lift_sql(far)} SELECT query_id, id, n::BIGINT AS n FROM c"}
    plane, cut, delta = CANDIDATES
    out |= {
        "sql_candidates": f"{sqlladder.climbed_sql(p, SearchParams(mode='approx', delta=delta), cut=cut)} SELECT id FROM hits WHERE query_id = {plane}",
        "scan_index_cells": f"WITH {sqlladder.encoded_sql(sqlladder.model_of())} SELECT id, cell FROM e0 WHERE cell IN (1, 3)",
        "scan_embeddings_text": "SELECT vec_id, label::INT AS label FROM embeddings",
        "results_sink": f"{exact} AND query_id = 2",
        "bucketed_measure": f"WITH {VECTORS}, {p} SELECT query_id::BIGINT AS query_id, id, round(abs({sql_dot('vec', 'u')} - b), 6) AS dist FROM v, p WHERE abs({sql_dot('vec', 'u')} - b) <= 0.01",
        "validate_index": f"WITH {sqlladder.encoded_sql(sqlladder.model_of())} SELECT count(*) FILTER (WHERE rho1 > rho0 * (1 + 1e-5) OR rho2 > rho1 * (1 + 1e-5)) AS grew, 0::BIGINT AS wrong_length, count(*) AS points, (count(*) - count(DISTINCT id))::BIGINT AS repeated_ids FROM e2",
        "drift_by_day": f"WITH {sqlladder.encoded_sql(sqlladder.model_of())}, a AS (SELECT avg(rho2) AS whole FROM e2), m AS (SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS start, avg(rho2) AS mean_rho, count(*) AS points FROM e2 JOIN events ON event_id = id GROUP BY 1) SELECT start, round(mean_rho, 5) AS mean_rho, points, round(mean_rho / whole, 5) AS ratio FROM m, a",
        "promised_ratios": sqlladder.promises_sql(p, SEARCHES["ladder_approx_tight_cap"][1]),
        "flat_code_rerank_topk": sqlladder.seeds_sql(p, SearchParams(k=10, seed_size=50, seed_rung=1)),
        "exact_topk_customers": _customer_sql(), "ladder_lossless_customers": _customer_sql(),
        "coarse_product_cells": f"WITH {VECTORS} SELECT id, (3 * ({nearest(one, f'1:{D // 2}')}) + {nearest(two, f'{D // 2 + 1}:{D}')})::INT AS cell FROM v",
        "shrink_share": sqlladder.shrinks_sql(p, w=0.01),
        "rung_stats": f"WITH {sqlladder.encoded_sql(sqlladder.model_of())}, x AS (SELECT unnest([{{'rung': 0, 'rho': rho0}}, {{'rung': 1, 'rho': rho1}}, {{'rung': 2, 'rho': rho2}}], recursive := true) FROM e2), y AS (SELECT *, row_number() OVER (PARTITION BY rung ORDER BY rho) AS i, count(*) OVER (PARTITION BY rung) AS n FROM x) SELECT rung::INT AS rung, round(avg(rho), 5) AS mean, round(min(rho) FILTER (WHERE i >= 0.5 * n), 5) AS p50, round(min(rho) FILTER (WHERE i >= 0.95 * n), 5) AS p95 FROM y GROUP BY rung",
        "rung_shares": f"{climbed}, n AS (SELECT count(*) * 5.0 AS pairs FROM v) SELECT rung, round(sum(enter) / any_value(pairs), 6) AS enter_share, round(sum(tested) / any_value(pairs), 6) AS tested_share, round(sum(passed) / any_value(pairs), 6) AS passed_share, round(sum(slack_exact + passed) / any_value(pairs), 6) AS measured_share FROM counts, n GROUP BY rung",
        "coefficients": f"{climbed}, n AS (SELECT count(*) * 5.0 AS pairs FROM v) SELECT round(sum(enter) / (2 * any_value(pairs)), 6) AS alpha, round(sum(passed) / any_value(pairs), 6) AS passed, round(sum(slack_exact + passed) / any_value(pairs), 6) AS measured FROM counts, n",
        "work_units": f"{climbed} SELECT rung, (sum(enter) * {sqlform.SUB})::BIGINT AS lookups, sum(tested)::BIGINT AS hash_words, (sum(slack_exact + passed) * {D})::BIGINT AS multiply_adds FROM counts GROUP BY rung",
        "frontier_of_runs": f"WITH {_RUNS_SQL}, b AS (SELECT *, max(recall) OVER (PARTITION BY method ORDER BY time, recall DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS best FROM r) SELECT method, time, recall FROM b WHERE best IS NULL OR recall > best",
        "speedup_of_runs": f"WITH {_RUNS_SQL} SELECT (min(time) FILTER (WHERE method = 'O') / min(time) FILTER (WHERE method = 'F'))::DOUBLE AS speedup FROM r WHERE recall >= 28",
        "collision_table": f"WITH {_COSINES_SQL}, e AS (SELECT id, t0, eta FROM a, (VALUES (0.0::DOUBLE), (0.1), (0.15)) b(eta) WHERE eta <= t0 AND eta <= 1 - t0), g AS (SELECT id, eta, 1 - acos(t0) / pi() AS x, 1 - acos(least(1.0, t0 + 0.3)) / pi() AS y, 1 - acos(t0 - eta) / pi() AS z, 1 - acos(least(1.0, t0 + eta)) / pi() AS f FROM e) SELECT id, eta, round(x, 6) AS same, round(x, 6) AS p0, round(y, 6) AS p1, round(z, 6) AS p0_far, round(f, 6) AS p1_far FROM g",
        "guarantee_table": f"WITH {_COSINES_SQL}, l AS (SELECT id, m, m * (0.5 - acos(t0) / pi()) AS l0 FROM a, (VALUES (32.0::DOUBLE), (64.0)) b(m)) SELECT id, m::BIGINT AS m, round(exp(-2 * l0 * l0 / m), 6) AS one_sided, round(2 * exp(-2 * l0 * l0 / m), 6) AS two_sided FROM l",
        "pass_prob_table": _PASS_SQL,
    }
    return out


#: The pass probabilities by the midpoint rule, whose sums converge fast: the integrands vanish at both ends.
_PASS_SQL = f"""WITH {_COSINES_SQL}, n AS (SELECT floor(50 * t0) / 50 AS t0, count(*) AS points FROM a GROUP BY 1), g AS (SELECT pi() * (i + 0.5) / 4000 AS x FROM range(4000) r(i)), s AS (SELECT d, t0 FROM (VALUES (64), (100), (384)) b(d), n),
    k AS (SELECT d, t0, unnest(range(greatest(0, ceil(64 * (1 - acos(t0) / pi()) - 3 - 1e-12)::BIGINT), 65)) AS k FROM s),
    t AS (SELECT d, t0, x, sum(exp(lgamma(65) - lgamma(k + 1) - lgamma(65 - k) + k * ln(1 - x / pi()) + (64 - k) * ln(x / pi()))) AS tail FROM k, g GROUP BY d, t0, x)
    SELECT d::BIGINT AS d, t0, any_value(points) AS points, round(sum(sqrt(d / (2 * pi())) * exp(-d * pow(cos(x), 2) / 2) * sin(x) * tail) * pi() / 4000, 6) AS limit_form,
           round(sum(exp(lgamma(d / 2.0) - lgamma((d - 1) / 2.0)) / sqrt(pi()) * pow(sin(x), d - 2) * tail) * pi() / 4000, 6) AS exact_form FROM t JOIN n USING (t0) GROUP BY d, t0"""

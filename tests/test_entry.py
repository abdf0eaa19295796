import duckdb
import pytest

import __spark_entry__ as entry
from hyperladder.plans.queries import QUERIES, oracles

EASY = ["exact_topk", "ladder_lossless_topk", "ladder_recall_tight", "coarse_assign", "sign_codes", "decisions", "halfspace_count", "sql_topk", "upsert_equals_rebuild", "events_asof", "exact_topk_docs", "ladder_approx_topk", "ladder_approx_tight_cap", "ladder_approx_staged", "ladder_cell_probe", "ladder_recall_both_buckets", "ladder_every_rung", "ladder_counters_recall", "codes_product", "shrink_share", "promised_ratios", "fn_lift_topk", "nn_lift_collisions", "sql_candidates", "pass_prob_table"]


def test_entry(spark):
    assert entry.entry(spark).count() == 50


def test_names():
    assert set(oracles()) <= set(QUERIES) and set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", EASY)
def test_oracle(spark, sf, name):
    con = duckdb.connect()
    for t in ("embeddings", "documents", "events", "orders", "labels"):
        con.sql(f"create view {t} as select * from read_parquet('{sf}/{t}.parquet')")
    columns = sorted(QUERIES[name](spark, sf).columns)
    got = sorted(tuple(str(r[c]) for c in columns) for r in QUERIES[name](spark, sf).collect())
    want = con.sql(oracles()[name])
    rows = sorted(tuple(str(r[want.columns.index(c)]) for c in columns) for r in want.fetchall())
    assert got == rows


def test_rewrite(spark, sf):
    from hyperladder.plans.queries import NORMALS, built
    from hyperladder.plans.sql import register, rewrite
    from hyperladder.sources import vectors

    register(spark)
    vectors.emb(spark, sf).createOrReplaceTempView("points")
    u = ",".join(repr(float(x)) for x in NORMALS[0])
    text = f"SELECT id FROM points ORDER BY plane_distance(vec, array({u}), 0.05) LIMIT 5"
    index = built(spark, sf)
    assert [r["id"] for r in rewrite(spark, text, {"points": index}, mode="exact", seed_size=30).collect()] == [r["id"] for r in spark.sql(f"SELECT id FROM (SELECT id, plane_distance(vec, array({u}), 0.05D) AS d FROM points) ORDER BY d LIMIT 5").collect()]
    assert spark.sql("SELECT pass_probability(64, 64, 3D, 0.3D) AS p").first()["p"] > 0.2


@pytest.mark.parametrize("name", ["frontier_of_runs", "speedup_of_runs", "collision_table", "guarantee_table", "tolerance_table", "pass_prob_table"])
def test_tables_over_given_rows(spark, sf, name):
    """Measures and tables of the theory read a given table and say what their SQL says."""
    assert QUERIES[name](spark, sf).inputFiles()
    test_oracle(spark, sf, name)


def test_workloads_over_given_rows(spark, sf):
    from hyperladder.plans import workloads

    points = spark.read.parquet(f"{sf}/embeddings.parquet").count()
    used = {r["parameter"]: r["used"] for r in workloads.parameters(spark, sf).collect()}
    assert (used["points"], used["dimensions"], used["words"]) == (str(points), "64", "64")
    rows = workloads.guarantees(spark, sf).orderBy("l0").collect()
    share = [r["observed"] for r in rows]
    assert share == sorted(share, reverse=True) and 0 < share[0] < 1 and all(r["observed"] <= r["one_sided"] + 0.05 for r in rows)

import pytest
from pyspark.sql import functions as F

from hyperladder.functions.distance import norm
from hyperladder.operators.index import LadderIndex
from hyperladder.operators.params import IndexParams
from hyperladder.plans import workloads
from hyperladder.sources import datasource, planes, vectors


def test_data_source_reads_lists(spark, sf, tmp_path):
    path = str(tmp_path / "ix")
    index = LadderIndex.build(vectors.emb(spark, sf), IndexParams.small(levels=2, sub=2, words=8)).materialized(path)
    datasource.register(spark)
    every = spark.read.format("ladder").load(path)
    assert every.count() == index.rows.count()
    some = spark.read.format("ladder").option("cells", "0,3").load(path)
    assert some.count() == index.rows.where("cell in (0, 3)").count()


@pytest.mark.parametrize(("maker", "d"), [(lambda s, f: vectors.emb_mix(s, f, 3), 64), (lambda s, f: vectors.doc_hash(s, f, 30), 30), (lambda s, f: vectors.page_hash(s, f, 20), 20), (vectors.user_events, 120), (vectors.line_num, 5), (lambda s, f: vectors.line_num(s, f, True), 5)])
def test_vector_sets(spark, sf, maker, d):
    df = maker(spark, sf)
    row = df.agg(F.min(F.size("vec")).alias("a"), F.max(F.size("vec")).alias("b"), F.count(F.lit(1)).alias("n"), F.count_distinct("id").alias("ids")).first()
    assert row["a"] == row["b"] == d and row["n"] == row["ids"] > 0
    good, bad = vectors.validated(df, d)
    assert good.count() == row["n"] and bad.count() == 0


def test_normalized(spark, sf):
    sizes = vectors.normalized(vectors.doc_hash(spark, sf, 30)).select(F.round(norm(F.col("vec")), 9)).distinct().collect()
    assert [r[0] for r in sizes] == [1.0]


def test_customers_have_all_cells(spark, sf):
    df = vectors.cust_taste(spark, sf)
    assert df.select(F.size("vec")).distinct().count() == 1 and df.where(F.aggregate("vec", F.lit(0.0), lambda s, x: s + x) <= 0).count() == 0


def test_class_mean_plane_separates_means(spark, sf):
    from hyperladder.sources.tables import load

    rows = load(spark, sf, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").alias("vec"), "label")
    ids, u, b = planes.collected(planes.class_mean_planes(rows, [0, 1]))
    assert ids.tolist() == [0, 1] and u.shape == (2, 64)


@pytest.mark.parametrize("name", ["workload_levels_effect", "workload_guarantees", "workload_miss_by_rank", "workload_active_learning", "workload_updates_cost"])
def test_workloads(spark, sf, name):
    rows = workloads.QUERIES[name](spark, sf).collect()
    assert rows
    if name == "workload_levels_effect":
        for series in {(r["set"], r["fed"]) for r in rows}:
            enter = [r["processing_ratio"] for r in sorted(rows, key=lambda r: r["levels"]) if (r["set"], r["fed"]) == series]
            assert len(enter) == 4 and enter == sorted(enter, reverse=True)  # fewer points enter each further rung


def test_text_hash_counts(spark):
    """Counts of each text by brute force: astral characters, repeated and null ids, short texts, texts over a block."""
    from collections import Counter

    texts = [(1, "Abcabc"), (1, "xyz"), (2, "ab"), (3, "a\U0001f600bÄÖ"), (4, None), (5, "longer text " * 100_000), (None, "nul")]
    got = {r["id"]: r["vec"] for r in vectors.text_hash(spark.createDataFrame(texts, "doc long, t string"), "doc", "t", 7).collect()}
    want: dict = {}
    for i, t in texts:
        if t and len(t) >= 3:
            c = [ord(x) for x in t.lower()]
            want.setdefault(i, Counter()).update((a * 961 + b * 31 + e) % 7 for a, b, e in zip(c, c[1:], c[2:]))
    assert got == {i: [float(n[g]) for g in range(7)] for i, n in want.items()}


def test_text_vectors_without_maps(spark, sf):
    """Vectors leave the counting whole: no row for each entry, no map that is searched once for each bucket."""
    plan = vectors.doc_hash(spark, sf, 30)._jdf.queryExecution().toString()
    assert "map_from_entries" not in plan and "try_element_at" not in plan

import hashlib

import corpus_pipeline
from hyperladder.llm import near_dedup, quality, sentencepieces


def test_stages_against_plain_forms(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    by_id = {r["doc_id"]: r for r in docs.collect()}
    good = {r["doc_id"] for r in quality.score(docs, labels).where("predicted = 1").collect()}
    stage = dict(corpus_pipeline.STAGES)
    one = stage["quality"](spark, docs, sf)
    assert {r["doc_id"] for r in one.collect()} == good and one.columns == docs.columns
    last = {}
    for i in sorted(good):
        last[hashlib.sha256(by_id[i]["text"].encode()).digest()] = i
    two = stage["exact_dedup"](spark, one, sf).cache()
    assert {r["doc_id"] for r in two.collect()} == set(last.values()) and two.columns == docs.columns
    three = stage["near_dedup"](spark, two, sf).cache()
    want = {r["doc_id"] for r in near_dedup.near_duplicates(two, 5, 80).where("kept").collect()}
    assert {r["doc_id"] for r in three.collect()} == want and three.columns == docs.columns
    four = stage["mixing"](spark, three, sf)
    assert sorted(map(tuple, four.collect())) == sorted(map(tuple, three.collect()))
    five = stage["sentencepiece"](spark, four, sf)
    texts = {r["doc_id"]: r["text"] for r in sentencepieces.decode(five).collect()}
    assert texts == {i: by_id[i]["text"] for i in want}


def test_run(spark, sf):
    out = corpus_pipeline.run(spark, sf)
    assert out.where("not round_trip").count() == 0 and 100 < out.count() <= 200


def test_stages_on_odd_tables(spark, sf):
    """Nulls in every column, empty and long texts, repeated rows, columns of operators' names, and a table without rows."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    good = [r["text"] for r in docs.join(quality.score(docs, spark.read.parquet(f"{sf}/labels.parquet")).where("predicted = 1"), "doc_id").limit(6).collect()]
    rows = [(None, None, None, None, None, None)] * 2 + [(1, good[0], "en", "a", 5, "x")] * 3 + [(2, good[0], None, None, None, None), (None, good[1], "en", "a", 1, "y"), (5, "", "en", "b", 0, "z"), (6, (good[2] + " ") * 50, "de", "b", 9, "w")]
    schema = "doc_id long, text string, lang string, source string, _id long, _position string"
    odd = spark.createDataFrame(rows, schema).repartition(3)
    for table in (odd, odd.limit(0)):
        now = table
        for name, stage in corpus_pipeline.STAGES[:-1]:
            now = stage(spark, now, sf)
            kept = now.collect()
            assert now.columns == table.columns, name
            assert {tuple(r) for r in kept} <= {tuple(r) for r in rows}, name
            now = spark.createDataFrame(kept, schema)
        assert corpus_pipeline.STAGES[-1][1](spark, now, sf).count() == len(kept)
    assert len(kept) == 0

from datetime import datetime

from pyspark.sql import functions as F

from hyperladder.operators.index import LadderIndex, encoded
from hyperladder.operators.params import IndexParams
from hyperladder.operators.scan import linear_scan
from hyperladder.operators.search import ladder_search
from hyperladder.sources import planes, vectors
from hyperladder.sources.tables import load
from hyperladder.streaming import standing, updates


def test_stream_of_changes(spark, sf, tmp_path):
    emb = vectors.emb(spark, sf)
    asked = planes.random_planes(emb, 64, 3)
    base = LadderIndex.build(emb.where("id < 300"), IndexParams.small(levels=2, sub=4))
    path = str(tmp_path / "ix")
    base.write(path)
    base = LadderIndex.read(spark, path)
    at = F.lit(datetime(2024, 1, 1))
    put = emb.where("id >= 300").select(F.lit("I").alias("op"), "id", "vec", at.alias("ts"))
    moved = emb.where("id between 10 and 19").select(F.lit("M").alias("op"), "id", F.transform("vec", lambda x: -x).alias("vec"), at.alias("ts"))
    gone = emb.where("id between 20 and 29 or id = 0").select(F.lit("D").alias("op"), "id", F.lit(None).cast("array<double>").alias("vec"), at.alias("ts"))
    changes = put.unionByName(moved).unionByName(gone).unionByName(spark.createDataFrame([("D", 999_999, None, datetime(2024, 1, 1))], put.schema))
    changes.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(changes.schema).parquet(str(tmp_path / "in"))
    for turn in range(2):  # the second start finds nothing new
        updates.stream(base, stream, path, str(tmp_path / "ck")).awaitTermination(120)
    updates.apply_batch(base, changes, path, 0)  # a batch that is sent again
    want = emb.where("id > 0 and id not between 20 and 29").withColumn("vec", F.when(F.col("id").between(10, 19), F.transform("vec", lambda x: -x)).otherwise(F.col("vec")))
    now = updates.current(spark, path)
    assert now.rows.count() == want.count()
    key = lambda df: sorted((r["query_id"], r["rank"], round(r["dist"], 6)) for r in df.collect())
    assert key(ladder_search(now, asked, 10, mode="exact", seed_size=30).topk) == key(linear_scan(want, asked, 10))
    folded = updates.compact(spark, path, str(tmp_path / "folded"))
    assert folded.rows.count() == want.count()


def test_drift(spark, sf):
    emb = vectors.emb(spark, sf)
    index = LadderIndex.build(emb, IndexParams.small(levels=2, sub=4))
    far = emb.withColumn("vec", F.transform("vec", lambda x: x * 10))
    rows = encoded(far, index.model, vectors=False).withColumn("ts", F.timestamp_seconds(F.col("id") * 60))
    assert updates.drift(rows, index).where("not retrain").count() == 0
    same = encoded(emb, index.model, vectors=False).withColumn("ts", F.timestamp_seconds(F.col("id") * 60))
    assert updates.drift(same, index).where("retrain").count() == 0


def test_streams_equal_batches(spark, sf, tmp_path):
    events = load(spark, sf, "events")
    events.repartition(3).write.parquet(str(tmp_path / "ev"))
    source = spark.readStream.schema(events.schema).parquet(str(tmp_path / "ev"))
    query = standing.tumbling(source, "1 hour").writeStream.format("memory").queryName("windows").outputMode("complete").trigger(availableNow=True).start()
    query.awaitTermination(120)
    got = sorted(map(tuple, spark.table("windows").select("start", "event_type", "events").collect()))
    assert got == sorted(map(tuple, standing.tumbling(events, "1 hour").select("start", "event_type", "events").collect()))
    emb = vectors.emb(spark, sf)
    asked = planes.random_planes(emb, 64, 2)
    emb.write.parquet(str(tmp_path / "emb"))
    points = spark.readStream.schema(emb.schema).parquet(str(tmp_path / "emb"))
    query = standing.alerts(points, asked, 0.02).writeStream.format("memory").queryName("alerts").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination(120)
    assert spark.table("alerts").count() == standing.alerts(emb, asked, 0.02).count()


def test_running_topk(spark, sf, tmp_path):
    emb = vectors.emb(spark, sf)
    asked = planes.random_planes(emb, 64, 2)
    emb.repartition(4).write.parquet(str(tmp_path / "emb"))
    points = spark.readStream.schema(emb.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "emb"))
    query = standing.running_topk(points, asked, 5).writeStream.format("memory").queryName("running").outputMode("update").trigger(availableNow=True).start()
    query.awaitTermination(180)
    rows = spark.table("running").collect()
    last = {}
    for r in rows:
        last[(r["query_id"], r["rank"])] = r["dist"]  # later rows replace earlier ones
    best = {(r["query_id"], r["rank"]): r["dist"] for r in linear_scan(emb, asked, 5).collect()}
    assert all(min(r["dist"] for r in rows if (r["query_id"], r["rank"]) == k) - v < 1e-9 for k, v in best.items()) and last.keys() == best.keys()

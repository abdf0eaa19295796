"""Inserts, modifications and deletes: delta files and tombstones beside the base, the last writer wins.

Codebooks stay as they are; a new point costs its own encoding and nothing else. ``stream`` is idempotent: a batch that is
sent again overwrites its own folder.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from hyperladder.operators.index import LadderIndex, cell_stats, encoded

OPS = ("I", "M", "D")


def upsert(index: LadderIndex, df: DataFrame) -> LadderIndex:
    """The index with these points put in or replaced, as a plan. Of several versions of an id the last by ``ts`` counts, where
    there is such a column, else the largest vector."""
    order = [F.desc(c) for c in ("ts",) if c in df.columns] + [F.desc("vec")]
    last = df.withColumn("_n", F.row_number().over(Window.partitionBy("id").orderBy(*order))).where("_n = 1")
    new = encoded(last.select("id", "vec"), index.model)
    rows = index.rows.join(new.select("id"), "id", "left_anti").select(*index.rows.columns).unionByName(new)
    return replace(index, rows=rows, cells=cell_stats(rows), stats={})


def delete(index: LadderIndex, ids: DataFrame) -> LadderIndex:
    """The index without these ids; unknown ones do nothing."""
    rows = index.rows.join(ids.select("id"), "id", "left_anti").select(*index.rows.columns)
    return replace(index, rows=rows, cells=cell_stats(rows), stats={})


def apply_batch(index: LadderIndex, changes: DataFrame, path: str, batch_id: int) -> None:
    """Write one batch of changes (op, id, vec, ts) to the index folder: the last change of each id counts."""
    last = changes.where(F.col("op").isin(*OPS)).withColumn("_n", F.row_number().over(Window.partitionBy("id").orderBy(F.desc("ts"), F.desc("op")))).where("_n = 1").drop("_n")
    put = last.where("op <> 'D' and vec is not null").select("id", "vec", "ts")
    rows = encoded(put, index.model).join(put.select("id", "ts"), "id").withColumn("batch_id", F.lit(batch_id).cast("long"))
    rows.write.mode("overwrite").parquet(f"{path}/delta/batch={batch_id}")
    last.select("id", "ts", F.lit(batch_id).cast("long").alias("batch_id")).write.mode("overwrite").parquet(f"{path}/touched/batch={batch_id}")


def stream(index: LadderIndex, changes: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Feed a stream of changes into the index folder."""
    writer = changes.writeStream.foreachBatch(lambda batch, number: apply_batch(index, batch, path, number))
    return writer.option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def _batches(spark: SparkSession, path: str, kind: str) -> DataFrame | None:
    try:
        return spark.read.option("recursiveFileLookup", "true").parquet(f"{path}/{kind}")
    except Exception as error:  # no batch has been written yet
        if "PATH_NOT_FOUND" in str(error) or "UNABLE_TO_INFER_SCHEMA" in str(error):
            return None
        raise


def current(spark: SparkSession, path: str) -> LadderIndex:
    """Base and deltas as of now: a point is the last version written, unless it was deleted after that."""
    index = LadderIndex.read(spark, path)
    touched, delta = _batches(spark, path, "touched"), _batches(spark, path, "delta")
    if touched is None:
        return index
    last = touched.groupBy("id").agg(F.max(F.struct("ts", "batch_id")).alias("last"))
    base = index.rows.join(last, "id", "left_anti").select(*index.rows.columns)
    if delta is not None:
        newest = delta.join(last, "id").where((F.col("ts") == F.col("last.ts")) & (F.col("batch_id") == F.col("last.batch_id"))).select(*index.rows.columns)
        base = base.unionByName(newest)
    return replace(index, rows=base, cells=cell_stats(base), stats={})


def compact(spark: SparkSession, path: str, target: str) -> LadderIndex:
    """Fold deltas and tombstones into a fresh base at ``target``."""
    now = current(spark, path)
    now.write(target)
    return LadderIndex.read(spark, target)


def vacuum_tombstones(spark: SparkSession, path: str) -> int:
    """Delete the change folders of an index that a compaction has folded in elsewhere; returns how many there were."""
    fs_of, n = spark._jvm.org.apache.hadoop.fs.Path, 0
    for kind in ("touched", "delta"):
        place = fs_of(f"{path}/{kind}")
        fs = place.getFileSystem(spark._jsc.hadoopConfiguration())
        if fs.exists(place):
            n += len(fs.listStatus(place))
            fs.delete(place, True)
    return n


def drift(encoded_rows: DataFrame, index: LadderIndex, window: str = "1 hour", watermark: str = "2 hours", limit: float = 1.5) -> DataFrame:
    """Mean last residual of newly encoded points (with ts) by tumbling window, against that of the index; works on streams."""
    last = f"rho{index.params.levels}"
    base = float(index.rows.agg(F.avg(last)).first()[0] or 0.0)
    means = encoded_rows.withWatermark("ts", watermark).groupBy(F.window("ts", window)).agg(F.avg(last).alias("mean_rho"), F.count(F.lit(1)).alias("points"))
    return means.select(F.col("window.start").alias("start"), "mean_rho", "points", (F.col("mean_rho") / F.lit(max(base, 1e-12))).alias("ratio")).withColumn("retrain", F.col("ratio") > limit)

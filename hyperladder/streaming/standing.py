"""Streams beside the index: standing planes over new points, sessions, windows, running top k."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperladder.functions.distance import distance


def alerts(points: DataFrame, planes: DataFrame, width: float) -> DataFrame:
    """New points (id, vec, ...) within ``width`` of a standing plane; the planes are the static, broadcast side."""
    both = points.join(F.broadcast(planes.select("query_id", "u", "b")))
    return both.withColumn("dist", distance(F.col("vec"), F.col("u"), F.col("b"))).where(F.col("dist") <= width).drop("u", "b", "vec")


def timed(events: DataFrame) -> DataFrame:
    """Event times with a zone (that of the session), as watermarks need them."""
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def sessions(events: DataFrame, gap: str = "30 minutes", watermark: str = "1 hour") -> DataFrame:
    grouped = timed(events).withWatermark("ts", watermark).groupBy("user_id", F.session_window("ts", gap).alias("s"))
    return grouped.agg(F.count(F.lit(1)).alias("events")).select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "events")


def tumbling(events: DataFrame, window: str = "1 hour", slide: str | None = None, watermark: str = "2 hours") -> DataFrame:
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    grouped = timed(events).withWatermark("ts", watermark).groupBy(w, "event_type")
    return grouped.agg(F.count(F.lit(1)).alias("events"), F.avg("value").alias("mean_value")).select(F.col("window.start").alias("start"), "event_type", "events", "mean_value")


def once_each(events: DataFrame, watermark: str = "1 hour") -> DataFrame:
    return timed(events).withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def running_topk(points: DataFrame, planes: DataFrame, k: int) -> DataFrame:
    """The k nearest points of each standing plane so far, kept as state (k rows a plane); updated ones are emitted."""
    both = points.join(F.broadcast(planes.select("query_id", "u", "b"))).select("query_id", "id", distance(F.col("vec"), F.col("u"), F.col("b")).alias("dist"))

    def step(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows = [*parts]
        if state.exists:
            ids, dist = state.get
            rows.append(pd.DataFrame({"id": ids, "dist": dist}))
        best = pd.concat([r[["id", "dist"]] for r in rows]).drop_duplicates("id").sort_values(["dist", "id"]).head(k)
        state.update((best["id"].tolist(), best["dist"].tolist()))
        yield pd.DataFrame({"query_id": key[0], "rank": range(1, len(best) + 1), "id": best["id"].to_numpy(), "dist": best["dist"].to_numpy()})

    return both.groupBy("query_id").applyInPandasWithState(step, "query_id long, rank int, id long, dist double", "ids array<long>, dist array<double>", "update", "NoTimeout")

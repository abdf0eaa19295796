"""Where intermediate tables go: the shared folder of ``spark.checkpoint.dir``. Where that is unset, a folder of our own: below
the warehouse on a cluster, whose machines share it, and a temporary one in local mode, where there is one machine."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

_own: dict[str, str] = {}


def shared_folder(spark: SparkSession) -> str:
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/hyperladder-scratch"
    app = spark.sparkContext.applicationId
    if app not in _own:
        _own[app] = "file://" + tempfile.mkdtemp(prefix="hyperladder-")
    return _own[app]


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path below the shared folder."""
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def settled(df: DataFrame, name: str) -> DataFrame:
    """Write to the shared folder and read again: what several consumers read runs once, and lineage ends there."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def settled_counted(df: DataFrame, name: str, number: Column) -> tuple[DataFrame, int]:
    """The same, with the sum of a number over the rows, added up as they are written."""
    seen = Observation()
    out = settled(df.observe(seen, F.sum(number).alias("n")), name)
    return out, int(seen.get["n"] or 0)

"""SQL surface: functions for SQL texts, a table function, and a rewrite of top-k-by-distance into a ladder search."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hyperladder.functions import theory
from hyperladder.operators.index import LadderIndex
from hyperladder.operators.search import ladder_search
from hyperladder.sources import planes


def register(spark: SparkSession) -> None:
    """plane_distance, plane_margin, sign_word, pass_probability, mean_vector (aggregate) and parallel_offsets (table function)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION plane_margin(vec ARRAY<DOUBLE>, u ARRAY<DOUBLE>, b DOUBLE) RETURNS DOUBLE RETURN aggregate(zip_with(vec, u, (x, y) -> x * y), 0D, (s, x) -> s + x) - b")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION plane_distance(vec ARRAY<DOUBLE>, u ARRAY<DOUBLE>, b DOUBLE) RETURNS DOUBLE RETURN abs(aggregate(zip_with(vec, u, (x, y) -> x * y), 0D, (s, x) -> s + x) - b)")

    def probability(d: pd.Series, m: pd.Series, l0: pd.Series, t0: pd.Series) -> pd.Series:
        return pd.Series([theory.pass_prob(int(a), int(b), float(c), float(t)) for a, b, c, t in zip(d, m, l0, t0, strict=True)])

    def mean(v: pd.Series) -> list[float]:
        return np.stack(v.to_list()).mean(0).tolist() if len(v) else []

    def sign_word(vec: pd.Series, seed: pd.Series) -> pd.Series:
        out = []
        for v, s in zip(vec, seed, strict=True):
            p = np.random.default_rng(int(s)).standard_normal((64, len(v)))
            out.append(int((p @ np.asarray(v) >= 0).astype(np.uint64) @ (np.uint64(1) << np.arange(64, dtype=np.uint64))) - (1 << 63))
        return pd.Series(out)

    spark.udf.register("pass_probability", F.pandas_udf(probability, "double"))
    spark.udf.register("sign_word", F.pandas_udf(sign_word, "long"))
    spark.udf.register("mean_vector", F.pandas_udf(mean, T.ArrayType(T.DoubleType()), F.PandasUDFType.GROUPED_AGG))

    class Offsets:
        """Planes parallel to one another: (u, first offset, step, number) to rows (query_id, b)."""

        def eval(self, first: float, step: float, number: int) -> Iterator:
            for i in range(number):
                yield i, first + i * step

    spark.udtf.register("parallel_offsets", F.udtf(Offsets, returnType="query_id int, b double"))


def register_search(spark: SparkSession, name: str, index: LadderIndex) -> None:
    """A table function for SQL texts, ``name(TABLE(index rows), u, b, cut, delta)``: ids of the points that approximate mode has to
    measure for the plane (u, b) at a cut. Their distances are one join with the raw vectors away."""
    from hyperladder.functions import kernels
    from hyperladder.operators.index import arrays, rung_columns
    from hyperladder.operators.params import SearchParams

    model, wanted = index.model, rung_columns(range(1, index.params.levels + 1), range(index.params.levels, index.params.levels + 1))

    class Candidates:
        """Collects rows of a partition and climbs them together."""

        def __init__(self):
            self.rows, self.plane = [], None

        def eval(self, row, u, b, cut, delta):
            self.plane = (np.array(u, float), float(b), float(cut), float(delta))
            self.rows.append(tuple(bytes(x) if isinstance(x := row[c], bytearray) else x for c in wanted))

        def terminate(self):
            if not self.rows:
                return
            u, b, cut, delta = self.plane
            batch = pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*self.rows, strict=True), kinds, strict=True)], wanted)
            size = float(np.linalg.norm(u))
            prep = kernels.prepare(model, np.zeros(1, np.int64), u[None] / size, np.array([b / size]))
            columns = arrays(batch, model.params)
            found, _, _, _ = kernels.climb(model, prep, SearchParams(delta=delta), columns, np.array([cut]))
            for i in found:
                yield (int(columns["id"][i]),)

    from pyspark.sql.pandas.types import to_arrow_type

    kinds = [to_arrow_type(index.rows.schema[c].dataType) for c in wanted]
    spark.udtf.register(name, F.udtf(Candidates, returnType="id long"))


_SHAPE = re.compile(
    r"^\s*SELECT\s+(?P<columns>[\w\s,]+?)\s+FROM\s+(?P<table>\w+)\s+ORDER\s+BY\s+plane_distance\(\s*(?P<vec>\w+)\s*,\s*array\((?P<u>[^)]*)\)\s*,\s*(?P<b>[-+.\deED]+)\s*\)(?:\s*,\s*id)?\s+LIMIT\s+(?P<k>\d+)\s*;?\s*$",
    re.IGNORECASE,
)


def rewrite(spark: SparkSession, text: str, indexes: dict[str, LadderIndex], **options) -> DataFrame:
    """Run ``SELECT id FROM t ORDER BY plane_distance(vec, array(...), b) LIMIT k`` as a ladder search when ``t`` has an index;
    any other text, or an unindexed table, runs as it is."""
    m = _SHAPE.match(text)
    if not m or m["table"] not in indexes or {c.strip().lower() for c in m["columns"].split(",")} - {"id"}:
        return spark.sql(text)
    number = lambda x: float(x.strip().rstrip("dD"))
    p = planes.normalize(spark.createDataFrame([(0, [number(x) for x in m["u"].split(",")], -number(m["b"]))], "query_id long, w array<double>, c double"))
    return ladder_search(indexes[m["table"]], p, int(m["k"]), **options).topk.orderBy("rank").select("id")

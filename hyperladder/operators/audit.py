"""What the theory says of an index, counted on it."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperladder.functions import kernels
from hyperladder.functions.theory import bucket_shrinks
from hyperladder.operators.index import LadderIndex, arrays, rung_columns
from hyperladder.sources.planes import collected


def shrink_share(index: LadderIndex, planes: DataFrame, w: float = 0.0) -> DataFrame:
    """rung, pairs, shrinks: pairs (point, plane) that a rung leaves open at the cut ``w``, and those whose next bucket lies inside this one."""
    ids, u, b = collected(planes)
    shared = index.rows.sparkSession.sparkContext.broadcast((index.model, kernels.prepare(index.model, ids, u, b)))
    levels = index.params.levels

    def kernel(batches):
        model, prep = shared.value
        total = np.zeros((levels - 1, 2), np.int64)
        for batch in batches:
            for at in range(0, batch.num_rows, 4096):
                columns = arrays(batch.slice(at, 4096), model.params)
                a = prep.dots[columns["cell"]]
                for level in range(levels):
                    codes = columns[f"q{level + 1}"]
                    along = sum(prep.luts[level][j][codes[:, j]] for j in range(codes.shape[1]))
                    size = np.linalg.norm(sum(model.books[level][j][codes[:, j]].astype(np.float64) for j in range(codes.shape[1])), axis=1)
                    if level:
                        cosine = side * np.where(size[:, None] > 0, along / np.where(size > 0, size, 1)[:, None], 0)
                        inside = bucket_shrinks(cosine, rho[:, None], columns[f"rho{level + 1}"].astype(np.float64)[:, None], t0)
                        total[level - 1] += open_.sum(), (inside & open_).sum()
                    a = a + columns[f"gain{level + 1}"].astype(np.float64)[:, None] * along
                    rho = columns[f"rho{level + 1}"].astype(np.float64)
                    side, safe = np.sign(prep.b - a), np.where(rho > 0, rho, 1)
                    t0 = (np.abs(prep.b - a) - w) / safe[:, None]
                    open_ = (rho > 0)[:, None] & (t0 > 0) & (t0 <= 1)
                    rho = safe
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(1, levels, dtype=np.int32)), pa.array(total[:, 0]), pa.array(total[:, 1])], ["rung", "pairs", "shrinks"])

    rows = index.rows.select(*rung_columns(range(1, levels + 1))).mapInArrow(kernel, "rung int, pairs long, shrinks long")
    return rows.groupBy("rung").agg(F.sum("pairs").alias("pairs"), F.sum("shrinks").alias("shrinks"))

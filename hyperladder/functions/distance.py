"""Signed margins and distances to hyperplanes, and the bounds of the collision test, as Spark columns."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T


def literal(values) -> Column:
    return F.array(*[F.lit(float(v)) for v in values])


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def norm(v: Column) -> Column:
    return F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")))


def signed_margin(vec: Column, u: Column, b: Column) -> Column:
    """Side and distance at once: u . x - b for a unit normal u."""
    return dot(vec, u) - b


def distance(vec: Column, u: Column, b: Column) -> Column:
    return F.abs(signed_margin(vec, u, b))


def margin_udf(u, b: float):
    """The fast form for one fixed plane: a matrix product over whole Arrow columns."""
    u = np.asarray(u, float)

    @F.arrow_udf(T.DoubleType())
    def margin(vec: pa.Array) -> pa.Array:
        flat = vec.flatten().to_numpy(zero_copy_only=False)
        return pa.array(flat.reshape(-1, len(u)).astype(float) @ u - b)

    return margin


def t0(a: Column, b: Column, w: Column, rho: Column) -> Column:
    return (F.abs(b - a) - w) / rho


def t1(a: Column, b: Column, w: Column, rho: Column) -> Column:
    return F.least(F.lit(1.0), (F.abs(b - a) + w) / rho)


def agreement(t: Column) -> Column:
    return F.lit(1.0) - F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), t))) / F.pi()


def decide(slack: Column, rho: Column, delta: float, last: Column, mode: str) -> Column:
    """exact | drop_norm | drop_ratio | test | next for one rung, from the slack abs(b - a) - w and the residual's length."""
    tau = F.when(rho > 0, slack / rho).otherwise(F.lit(float("inf")))
    out = F.when(slack <= 0, "exact").when(slack > rho, "drop_norm")
    if mode == "approx":
        return out.when(tau > delta, "drop_ratio").when(last, "test").otherwise("next")
    return out.when((tau > delta) | last, "test").otherwise("next")


def collisions(h: Column, hq: Column, side: Column, m: int) -> Column:
    """Agreeing bits of a point's and a plane's sign word; on the other side of the plane those that differ."""
    mismatches = F.bit_count(h.bitwiseXOR(hq)).cast("int")
    return F.when(side > 0, F.lit(m) - mismatches).otherwise(mismatches)

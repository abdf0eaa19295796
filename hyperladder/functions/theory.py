"""Probabilities and bounds behind the collision test; plain numbers and arrays, no Spark."""

from __future__ import annotations

import math
from functools import lru_cache

import numpy as np


def collision_prob(theta: float) -> float:
    """Chance that a random sign bit agrees for two directions at angle ``theta``."""
    return 1 - theta / math.pi


def _agreement(cosine: float) -> float:
    return 1 - math.acos(max(-1.0, min(1.0, cosine))) / math.pi


def p0(t0: float) -> float:
    """Least agreement of a point within the cut, from the lower cosine bound."""
    return _agreement(t0)


def p1(t1: float) -> float:
    """Largest agreement of a point within the cut; the upper cosine bound is capped at 1."""
    return _agreement(min(1.0, t1))


def p0_far(t0: float, eta: float) -> float:
    """Most agreement of a far point on the near side; eta = (c - 1) w / rho must not exceed t0."""
    if eta > t0:
        raise ValueError("undefined for eta > t0: the point is measured exactly")
    return _agreement(t0 - eta)


def p1_far(t1: float, eta: float) -> float:
    """Least agreement of a point far beyond; eta must not exceed 1 - t1."""
    if eta > 1 - t1:
        raise ValueError("undefined for eta > 1 - t1: no point is so far beyond")
    return _agreement(t1 + eta)


def tolerance(m: int, epsilon: float, two_sided: bool = False) -> float:
    """Collisions to allow so that a point within the cut fails with chance ``epsilon`` at most."""
    if not 0 < epsilon < (2 if two_sided else 1):
        raise ValueError("epsilon must lie between 0 and 1")
    return math.sqrt(m / 2 * math.log((2 if two_sided else 1) / epsilon))


def epsilon(m: int, l0: float, two_sided: bool = False) -> float:
    """The error that a tolerance stands for; above 1 it says nothing."""
    return (2 if two_sided else 1) * math.exp(-2 * l0 * l0 / m)


def binomial_tail(m: int, p: float, least: float) -> float:
    """Pr[Bin(m, p) >= least] for a real threshold."""
    first = max(0, math.ceil(least - 1e-12))
    if first > m:
        return 0.0
    if first == 0:
        return 1.0
    return float(sum(math.comb(m, k) * p**k * (1 - p) ** (m - k) for k in range(first, m + 1)))


def binomial_tolerance(m: int, t0: float, eps: float) -> int:
    """Smallest whole tolerance whose exact lower tail at agreement p0(t0) is at most ``eps``: tighter than the general bound."""
    p = p0(t0)
    for l0 in range(m + 1):
        if 1 - binomial_tail(m, p, m * p - l0) <= eps:
            return l0
    return m


@lru_cache(maxsize=None)
def _nodes(n: int = 400) -> tuple[np.ndarray, np.ndarray]:
    x, w = np.polynomial.legendre.leggauss(n)
    return (x + 1) * math.pi / 2, w * math.pi / 2


def _tail_over_angles(m: int, threshold: float) -> np.ndarray:
    theta, _ = _nodes()
    first = max(0, math.ceil(threshold - 1e-12))
    if first > m:
        return np.zeros_like(theta)
    p = (1 - theta / math.pi)[:, None]
    k = np.arange(first, m + 1)[None, :]
    logs = np.array([math.lgamma(m + 1) - math.lgamma(j + 1) - math.lgamma(m - j + 1) for j in range(first, m + 1)])[None, :]
    return np.exp(logs + k * np.log(p) + (m - k) * np.log1p(-p)).sum(1)


def pass_prob_exact(d: int, m: int, threshold: float) -> float:
    """Chance that a residual of random direction in ``d`` dimensions has at least ``threshold`` collisions."""
    theta, w = _nodes()
    density = math.exp(math.lgamma(d / 2) - math.lgamma((d - 1) / 2)) / math.sqrt(math.pi) * np.sin(theta) ** (d - 2)
    return float((w * density * _tail_over_angles(m, threshold)).sum())


def pass_prob_limit(d: int, m: int, threshold: float) -> float:
    """The same in the limit of many dimensions (a normal law of the scaled cosine)."""
    theta, w = _nodes()
    density = math.sqrt(d / (2 * math.pi)) * np.exp(-d * np.cos(theta) ** 2 / 2) * np.sin(theta)
    return float((w * density * _tail_over_angles(m, threshold)).sum())


def pass_prob(d: int, m: int, l0: float, t0: float, limit: bool = False) -> float:
    return (pass_prob_limit if limit else pass_prob_exact)(d, m, m * p0(t0) - l0)


def suggest_delta(d: int, m: int, l0: float, target: float = 0.05) -> float:
    """Smallest ratio whose predicted pass probability is at most ``target``."""
    low, high = 0.0, 1.0
    for _ in range(40):
        mid = (low + high) / 2
        if pass_prob(d, m, l0, mid) <= target:
            high = mid
        else:
            low = mid
    return high


def bucket_shrinks(cosine, rho, rho_next, t0):
    """Whether the next rung's bucket lies inside this one's, for the cosine between the next word and the plane's normal."""
    return np.asarray(cosine) <= (np.asarray(rho) - np.asarray(rho_next)) / np.asarray(rho) * np.asarray(t0)


def approx_ratio(w: float, slack: float, delta: float) -> float | None:
    """Approximation ratio that approx mode guarantees for a neighbour with this slack; None where the condition fails."""
    loss = (1 / delta - 1) * slack
    return w / (w - loss) if loss < w else None


def mismatch_limits(m: int, l0: float) -> np.ndarray:
    """For each number of mismatches the largest ratio tau that still passes: above it the point is out.

    collisions >= m p0(tau) - l0 is the same as tau <= cos(pi (mismatches - l0) / m); up to l0 mismatches always pass.
    """
    j = np.arange(m + 1)
    return np.where(j <= l0, np.inf, np.cos(np.pi * np.minimum(j - l0, m) / m))


def work_per_query(n: int, d: int, levels: int, sub: int, m: int, alpha: float, beta: float) -> dict[str, float]:
    """Platform-neutral work units of one query."""
    return {"lookups": alpha * levels * sub * n, "hash_bits": n * m, "multiply_adds": beta * n * d}


def storage_bytes(n: int, d: int, levels: int, sub: int, m: int) -> dict[str, float]:
    raw, codes = 4.0 * n * d, levels * (sub * n + n * m / 8)
    return {"raw": raw, "codes": codes, "norms_and_ids": n * (8 * levels + 16.0), "total": raw + codes + n * (8 * levels + 16.0)}


def encode_work(n: int, d: int, levels: int, sub: int, words: int, m: int) -> dict[str, float]:
    return {"quantize": float(n) * d * levels * sub * words, "hash": float(n) * d * m * levels}

import math

import numpy as np
import pytest

from hyperladder.functions import theory as t


def test_tolerances_and_errors():
    assert [round(t.epsilon(64, x), 4) for x in (1, 3, 5, 7, 9)] == [0.9692, 0.7548, 0.4578, 0.2163, 0.0796]
    assert [round(t.tolerance(64, e), 4) for e in (0.05, 0.1, 0.2, 0.5)] == [9.7910, 8.5839, 7.1765, 4.7096]
    assert t.tolerance(64, 0.1, True) == pytest.approx(t.tolerance(64, 0.05))
    with pytest.raises(ValueError):
        t.tolerance(64, 1.5)


def test_agreement_bounds():
    assert [round(64 * t.p0(x), 2) for x in (0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.9)] == [34.04, 36.10, 38.21, 40.38, 42.67, 45.11, 47.80, 54.81]
    assert t.p1(5.0) == 1.0 and t.p0(1.0) == 1.0 and t.p0(0.0) == pytest.approx(0.5)
    assert t.p0_far(0.5, 0.2) < t.p0(0.5) and t.p1_far(0.5, 0.2) > t.p1(0.5)
    with pytest.raises(ValueError):
        t.p0_far(0.1, 0.2)
    with pytest.raises(ValueError):
        t.p1_far(0.9, 0.2)


@pytest.mark.parametrize(("d", "l0", "limit", "values"), [
    (100, 3, True, [0.54420, 0.36951, 0.21825, 0.11031, 0.04701, 0.00921, 0.00240]),
    (100, 3, False, [0.54419, 0.36955, 0.21831, 0.11034, 0.04701, 0.00919, 0.00239]),
    (64, 3, True, [0.54179, 0.37642, 0.23102, 0.12348, 0.05673, 0.01294, 0.00385]),
    (384, 5, True, [0.72716, 0.54807, 0.35852, 0.19867, 0.09141, 0.01939, 0.00521]),
])
def test_pass_probabilities(d, l0, limit, values):
    got = [t.pass_prob(d, 64, l0, x, limit) for x in (0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7)]
    assert np.allclose(got, values, atol=2e-5)


def test_exact_binomial_miss():
    got = [1 - t.binomial_tail(64, t.p0(0.2), 64 * t.p0(0.2) - x) for x in (1, 3, 5, 7, 9)]
    assert np.allclose(got, [0.4377, 0.2551, 0.1233, 0.0486, 0.0154], atol=1e-4)
    assert t.binomial_tolerance(64, 0.2, 0.1) <= math.ceil(t.tolerance(64, 0.1))


def test_toy_walk_through():
    """Three rungs, 16 bits, tolerance 2: passes, passes, is dropped."""
    thresholds = [16 * t.p0(x) - 2 for x in (0.25, 0.5, 0.75)]
    assert np.allclose(thresholds, [7.29, 8.67, 10.32], atol=0.01)
    assert [c >= x for c, x in zip((8, 9, 9), thresholds, strict=True)] == [True, True, False]


def test_mismatch_form_equals_acos_form():
    rng = np.random.default_rng(0)
    limit = t.mismatch_limits(64, 3)
    for tau, j in zip(rng.random(20_000), rng.integers(0, 65, 20_000), strict=True):
        assert (64 - j >= 64 * t.p0(tau) - 3) == (tau <= limit[j]) or abs(64 - j - 64 * t.p0(tau) + 3) < 1e-9


def test_bucket_shrinks_matches_its_meaning():
    rng = np.random.default_rng(1)
    for _ in range(2000):
        rho, nxt, slack = rng.random() + 0.1, 0.0, 0.0
        nxt, t0 = rho * rng.random(), rng.random()
        slack, cos = t0 * rho, rng.random() * t0
        inside = slack / rho <= (slack - rho * cos) / nxt
        assert bool(t.bucket_shrinks(cos, rho, nxt, t0)) == inside or abs(slack / rho - (slack - rho * cos) / nxt) < 1e-9


def test_ratio_and_suggestion():
    assert t.approx_ratio(0.1, 0.0, 0.5) == 1.0 and t.approx_ratio(0.1, 0.2, 0.5) is None and t.approx_ratio(0.1, 0.05, 0.5) == pytest.approx(2.0)
    d = t.suggest_delta(100, 64, 3, 0.05)
    assert 0.4 < d <= 0.5 and t.pass_prob(100, 64, 3, d) <= 0.05


def test_collision_rate_is_that_of_the_angle():
    rng = np.random.default_rng(2)
    a, b = rng.standard_normal((2, 20))
    theta = math.acos(a @ b / np.linalg.norm(a) / np.linalg.norm(b))
    p = rng.standard_normal((20_000, 20))
    assert ((p @ a >= 0) == (p @ b >= 0)).mean() == pytest.approx(t.collision_prob(theta), abs=0.015)

import numpy as np
import pytest

from hyperladder.functions import kernels as K
from hyperladder.operators.params import IndexParams, SearchParams

RNG = np.random.default_rng(4)
X = RNG.standard_normal((400, 12))


def model(**changes):
    return K.train(X, IndexParams(cells=4, levels=3, sub=4, words=16, bits=64, **changes))


@pytest.mark.parametrize("changes", [{}, {"quantizer": "residual", "gain": "none"}, {"quantizer": "product"}, {"gain": "norm"}, {"coarse": "product2"}, {"planes": "sphere"}, {"planes": "rademacher"}])
def test_decomposition_and_norms(changes):
    m = model(**changes)
    e = K.encode(m, X)
    total = m.centroids[e["cell"]].astype(float)
    for level in range(3):
        total += e[f"gain{level + 1}"].astype(float)[:, None] * sum(m.books[level][j][e[f"q{level + 1}"][:, j]].astype(float) for j in range(len(m.books[level])))
        rest = np.linalg.norm(X - total, axis=1)
        assert np.allclose(rest, e[f"rho{level + 1}"], atol=1e-5) and (e[f"rho{level + 1}"] >= rest - 1e-9).all()
        if changes.get("gain", "projection") == "projection":
            before = e[f"rho{level}"]
            assert (e[f"rho{level + 1}"] <= before * (1 + 1e-5)).all()
    assert np.allclose(X - total, e["residual"], atol=1e-6)


def climb(m, e, **options):
    u = np.linalg.qr(RNG.standard_normal((12, 3)))[0].T
    b = np.array([0.0, 0.5, -0.5])
    prep = K.prepare(m, np.arange(3), u, b)
    true = np.abs(X @ u.T - b)
    w = np.sort(true, 0)[9] * 1.2
    rows, queries, by_test, counters = K.climb(m, prep, SearchParams(k=10, **options), e, w)
    return set(zip(queries.tolist(), rows.tolist(), strict=True)), counters, true, w


@pytest.mark.parametrize("options", [{"mode": "approx", "delta": 0.5}, {"mode": "recall", "delta": 0.5, "l0": 8.58}, {"mode": "exact"}, {"mode": "recall", "policy": "every_rung", "epsilon": 0.1}, {"mode": "recall", "buckets": "both", "epsilon": 0.1}])
def test_counters_conserve_pairs(options):
    m = model()
    _, counters, _, _ = climb(m, K.encode(m, X), **options)
    for level in (1, 2, 3):
        c = counters[level]
        after = counters[level + 1][:, 0] if level < 3 else 0
        gone = c[:, 1] + c[:, 2] + c[:, 3] + (c[:, 4] if options.get("policy") != "every_rung" or level == 3 else c[:, 4] - c[:, 5])
        assert (c[:, 0] == gone + after).all()


def test_lossless_mode_keeps_all_within_the_cut():
    m = model()
    found, _, true, w = climb(m, K.encode(m, X), mode="exact")
    assert {(q, r) for r, q in zip(*np.nonzero(true <= w), strict=True)} <= found


def test_survivors_nest():
    global RNG
    m = model()
    e = K.encode(m, X)
    sets = []
    for options in ({"mode": "recall", "l0": 3}, {"mode": "recall", "l0": 5}, {"mode": "recall", "l0": 9}):
        RNG = np.random.default_rng(9)
        sets.append(climb(m, e, **options)[0])
    assert sets[0] <= sets[1] <= sets[2]
    sets = []
    for delta in (0.2, 0.4, 0.8):
        RNG = np.random.default_rng(9)
        sets.append(climb(m, e, mode="approx", delta=delta)[0])
    assert sets[0] <= sets[1] <= sets[2]


def test_guarantee_and_the_literal_reading():
    """Recall mode misses at most epsilon of true neighbours; without the test on the last rung it loses many."""
    global RNG
    missed = lost = total = 0
    for seed in range(25):
        m = K.train(X, IndexParams(cells=4, levels=3, sub=2, words=8, bits=64, seed=seed))
        e = K.encode(m, X)
        for strict in (False, True):
            RNG = np.random.default_rng(seed)
            found, _, true, w = climb(m, e, mode="recall", epsilon=0.1, delta=0.5, strict_text=strict)
            near = {(q, int(r)) for q in range(3) for r in np.argsort(true[:, q])[:10]}
            if strict:
                lost += len(near - found)
            else:
                missed, total = missed + len(near - found), total + len(near)
    assert missed / total <= 0.1 + 3 * (0.09 / total) ** 0.5
    assert lost > 5 * missed and lost / total > 0.2


@pytest.mark.parametrize("bits", [16, 63, 64, 65, 128])
def test_sign_words(bits):
    p = np.random.default_rng(1).standard_normal((bits, 12))
    words = K.sign_words(X[:20], p)
    assert words.shape == (20, -(-bits // 64))
    for j in (0, bits - 1):
        assert (((words[:, j // 64] >> np.uint64(j % 64)) & np.uint64(1)) == (X[:20] @ p[j] >= 0)).all()
    assert (np.bitwise_count(K.sign_words(-X[:20], p) ^ words).sum(1) == bits).all()


def test_best_k_and_edges():
    best = K.BestK(2, 3)
    best.add(np.array([0, 0, 0, 0, 1]), np.array([5, 4, 3, 2, 1]), np.array([1.0, 1.0, 0.5, 2.0, 7.0]))
    assert best.id.tolist() == [3, 4, 5, 1] and best.cut().tolist() == [1.0, np.inf]
    m = K.train(np.zeros((3, 4)), IndexParams(cells=8, levels=1, sub=2, words=8, bits=8))
    e = K.encode(m, np.zeros((2, 4)))
    assert (e["rho1"] == 0).all() and (e["h1"] == 0).all() and (e["gain1"] == 0).all()


def test_training_in_parts():
    """Nearest words and codebooks do not depend on the parts that rows are gone through in; copies are never drawn twice."""
    rng = np.random.default_rng(4)
    x, words = rng.standard_normal((12_000, 5)), rng.standard_normal((9, 5))
    assert (K.nearest(x, words) == ((x[:, None] - words) ** 2).sum(2).argmin(1)).all()
    few = np.repeat(rng.standard_normal((6, 5)), 3_000, 0)
    found = K.kmeans(few, 6, 3, np.random.default_rng(1))
    assert len(np.unique(found.round(4), axis=0)) == 6


def test_starts_follow_the_law_of_single_draws(monkeypatch):
    """Blocks of draws choose starts as often as draws one by one do, and never the same point twice; no block draws k - 1 times."""
    x = np.array([[0.0], [1.0], [3.0], [7.0]])
    seen = np.zeros((4, 4))
    for seed in range(6_000):
        one = K.spread_starts(x, 3, np.random.default_rng(seed))
        assert len(set(one.tolist())) == 3
        seen[one[1], one[2]] += 1
    want = np.zeros((4, 4))
    for a in range(4):
        gap = (x[:, 0] - x[a, 0]) ** 2
        for b in np.flatnonzero(gap):
            left = np.minimum(gap, (x[:, 0] - x[b, 0]) ** 2)
            want[b] += gap[b] / gap.sum() * left / left.sum() / 4
    assert np.abs(seen / 6_000 - want).max() < 0.03
    blocks = []
    monkeypatch.setattr(K, "_in_parts", lambda part, n, own=K._in_parts: (blocks.append(n), own(part, n)))
    K.spread_starts(RNG.standard_normal((3_000, 16)), 200, np.random.default_rng(1))
    assert len(blocks) < 50


@pytest.mark.parametrize("scale", [1e-20, 1.0, 1e6, 1e25])
def test_nearest_words_by_single_precision_are_those_by_double(scale, monkeypatch):
    """Rows whose two best words are too close for single precision are compared again, the others are not."""
    rng = np.random.default_rng(6)
    x = rng.standard_normal((3_000, 40)) * scale
    words = x[rng.permutation(3_000)[:200]].astype(np.float32)
    words = np.concatenate([np.nan_to_num(words, posinf=0, neginf=0), words[:20] * np.float32(1 + 1e-5)])
    double = (words.astype(np.float64) ** 2).sum(1) - 2 * x @ words.T.astype(np.float64)
    assert (K.nearest(x, words) == double.argmin(1)).all()
    seen = []
    monkeypatch.setattr(np, "argmin", lambda far, axis, real=np.argmin: (seen.append((far.dtype, len(far))), real(far, axis=axis))[1])
    K.nearest(x, words)
    again = sum(n for kind, n in seen if kind == np.float64)
    assert again < 1_500 if scale in (1.0, 1e6) else again <= 3_000

"""NumPy kernels of the ladder: training, encoding, climbing. No Spark in here."""

from __future__ import annotations

import functools
import os
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

import numpy as np

from hyperladder.functions.theory import epsilon, mismatch_limits, tolerance
from hyperladder.operators.params import IndexParams, SearchParams

COUNTERS = ("enter", "slack_exact", "pruned_norm", "pruned_ratio", "tested", "passed")
#: Of the pairs dropped over the ratio cap: no one's distance is below ``floor``; ``loss`` is what the cap costs at most.
EDGES = ("floor", "loss")


def no_edges(q: int) -> np.ndarray:
    return np.tile([np.inf, 0.0], (q, 1))


def wider(one: np.ndarray, two: np.ndarray) -> np.ndarray:
    return np.stack([np.minimum(one[:, 0], two[:, 0]), np.maximum(one[:, 1], two[:, 1])], 1)


# ------------------------------------------------------------------------------------------------------- training
#: Rows that are compared with all words at once: of many rows longer runs, between which threads wait for each other less often.
_ROWS, _LONG = 2048, 8192


@functools.cache
def _threads(process: int) -> ThreadPoolExecutor:
    """Threads of this process, kept: fresh ones would have to ask for their memory anew each time."""
    return ThreadPoolExecutor(os.cpu_count())


def _in_parts(part, n: int) -> None:
    """``part(a, b)`` for runs of rows, by all cores where there are many; encoding in a task stays on its own core.

    Where matrix products have threads of their own, parts go one by one: both together stand in each other's way.
    """
    rows = _LONG if n > 8 * _LONG else _ROWS
    runs = [(a, min(n, a + rows)) for a in range(0, n, rows)]
    if len(runs) > 4 and os.environ.get("OMP_NUM_THREADS") == "1":
        list(_threads(os.getpid()).map(lambda ab: part(*ab), runs))
    else:
        for a, b in runs:
            part(a, b)


#: Relative error of single precision, twice over, for each addend of a product.
_SINGLE = 2.4e-7


def nearest(x: np.ndarray, words: np.ndarray) -> np.ndarray:
    """Nearest word of each row; the lowest of equal ones.

    Single precision decides where the best word leads by more than it can err; the other rows are compared in double precision.
    """
    words = words.astype(np.float64)
    size, out = (words**2).sum(1)[None, :], np.zeros(len(x), np.int64)
    if not words.size:
        return out
    with np.errstate(over="ignore"):
        most, near, small = float(size.max()), (-2.0 * words.T).astype(np.float32), size.astype(np.float32)

    def exact(rows: np.ndarray) -> np.ndarray:
        far = rows @ words.T
        far *= -2.0
        far += size
        return np.argmin(far, axis=1)

    def part(a: int, b: int) -> None:
        own = x[a:b]
        if len(words) < 32 or b - a < 32:
            out[a:b] = exact(own)
            return
        with np.errstate(over="ignore", invalid="ignore"):
            far = own.astype(np.float32) @ near
            far += small
            best, row = np.argmin(far, axis=1), np.arange(b - a)
            first = far[row, best].astype(np.float64)
            far[row, best] = np.inf
            lead = far.min(1) - first
            clear = lead > _SINGLE * (x.shape[1] + 8) * (2 * np.sqrt(np.einsum("ij,ij->i", own, own) * most) + most) + 1e-30
        if not clear.all():
            best[~clear] = exact(own[~clear])
        out[a:b] = best

    _in_parts(part, len(x))
    return out


#: Starts that are drawn at once.
_DRAWS = 64


def spread_starts(x: np.ndarray, k: int, rng: np.random.Generator) -> np.ndarray:
    """Rows of a k-means++ start: each is drawn by its squared distance to those before it.

    Draws come in blocks, by the distances at the start of a block, and one is kept with the chance that its own distance has
    left of that: the law is that of single draws, and points meet a block of starts in one matrix product.
    """
    size, n = np.empty(len(x)), len(x)

    def sizes(a: int, b: int) -> None:
        np.einsum("ij,ij->i", x[a:b], x[a:b], out=size[a:b])

    _in_parts(sizes, n)

    def settle(rows: np.ndarray) -> None:
        words, own = -2.0 * x[rows], size[rows, None]

        def part(a: int, b: int) -> None:
            far = words @ x[a:b].T
            far += own
            least = far.min(0)
            least += size[a:b]
            least[least < 2e-12 * size[a:b]] = 0.0  # the point itself and its copies
            np.minimum(gap[a:b], least, out=gap[a:b])

        _in_parts(part, n)

    starts, gap = [int(rng.integers(n))], np.full(n, np.inf)
    settle(np.array(starts))
    while len(starts) < k:
        up_to = np.cumsum(gap)
        if not up_to[-1] > 0:
            return np.array([*starts, *rng.integers(n, size=k - len(starts))])
        drawn = np.minimum(np.searchsorted(up_to, rng.random(_DRAWS) * up_to[-1], "right"), n - 1)
        limit, left, fresh = rng.random(_DRAWS) * gap[drawn], gap[drawn], []
        whole = size[drawn][:, None] + size[drawn]
        between = whole - 2.0 * (x[drawn] @ x[drawn].T)
        between[between < 1e-12 * whole] = 0.0
        for i in range(_DRAWS):
            if limit[i] < left[i] and len(starts) + len(fresh) < k:
                fresh.append(int(drawn[i]))
                left = np.minimum(left, between[i])
        if fresh:
            settle(np.array(fresh))
        starts += fresh
    return np.array(starts)


def kmeans(x: np.ndarray, k: int, rounds: int, rng: np.random.Generator) -> np.ndarray:
    """Lloyd's rounds from a k-means++ start, until nothing moves; an empty cell moves to the point farthest from its own.

    Rounds go by single precision, around the mean of the points; sums of parts are added up in double precision.
    """
    k = max(1, min(k, len(x)))
    x = np.ascontiguousarray(x, np.float64)
    middle, starts = x.mean(0), spread_starts(x, k, rng)
    whole, x = x, np.empty(x.shape, np.float32)

    def centred(a: int, b: int) -> None:
        np.subtract(whole[a:b], middle, out=x[a:b], casting="same_kind")

    _in_parts(centred, len(x))
    centers, of = x[starts].astype(np.float64), np.full(len(x), -1)
    for _ in range(rounds):
        words, half = np.ascontiguousarray(centers.T, np.float32), ((centers**2).sum(1) / 2).astype(np.float32)
        sums, counts, moved = {}, {}, {}

        def part(a: int, b: int, words=words, half=half, sums=sums, counts=counts, moved=moved) -> None:
            near = x[a:b] @ words
            near -= half
            own = np.argmax(near, axis=1)
            moved[a] = bool((own != of[a:b]).any())
            of[a:b] = own
            near[:] = 0
            near[np.arange(b - a), own] = 1
            sums[a], counts[a] = near.T @ x[a:b], np.bincount(own, minlength=k)

        _in_parts(part, len(x))
        if not any(moved.values()):
            break
        total, count = np.zeros(centers.shape), sum(counts.values())
        for a in sorted(sums):  # in one order, whichever thread was first
            total += sums[a]
        full = count > 0
        centers[full] = total[full] / count[full, None]
        if not full.all():
            far = np.argsort(-((x - centers[of]) ** 2).sum(1), kind="stable")
            centers[~full] = x[far[: int((~full).sum())]]
            of[:] = -1
    return (centers + middle).astype(np.float32)


@dataclass
class Model:
    params: IndexParams
    centroids: np.ndarray  # [cells, d]
    books: list[np.ndarray]  # for each rung [sub, words, d] (product: zero outside its slice)
    planes: np.ndarray  # [levels, bits, d]
    train_s: float = 0.0
    radius: np.ndarray | None = field(default=None)

    @property
    def d(self) -> int:
        return self.centroids.shape[1]

    @property
    def words64(self) -> int:
        return -(-self.params.bits // 64)


def draw_planes(params: IndexParams, d: int) -> np.ndarray:
    rng = np.random.default_rng([params.seed, 1])
    p = rng.standard_normal((params.levels, params.bits, d))
    if params.planes == "sphere":
        p /= np.linalg.norm(p, axis=2, keepdims=True)
    elif params.planes == "rademacher":
        p = np.where(p >= 0, 1.0, -1.0)
    return p


def _slices(d: int, sub: int) -> list[slice]:
    edge = np.linspace(0, d, min(sub, d) + 1).astype(int)
    return [slice(a, b) for a, b in zip(edge[:-1], edge[1:], strict=True)]


def train_book(x: np.ndarray, params: IndexParams, rng: np.random.Generator) -> np.ndarray:
    """Sub-codebooks of one rung, fitted to directions (norm_explicit) or residuals themselves."""
    d = x.shape[1]
    if params.quantizer == "norm_explicit" and params.gain != "none":
        length = np.linalg.norm(x, axis=1, keepdims=True)
        x = x[length[:, 0] > 0] / length[length[:, 0] > 0]
    if not len(x):
        x = np.zeros((1, d))
    out, left = [], x.copy()
    parts = _slices(d, params.sub) if params.quantizer == "product" else [slice(0, d)] * params.sub
    for part in parts:
        own = np.zeros((params.words, d), np.float32)
        found = kmeans(left[:, part], params.words - params.zero_word, params.rounds, rng)
        own[int(params.zero_word) : int(params.zero_word) + len(found), part] = found
        spare = int(params.zero_word) + len(found)
        own[spare:, part] = own[0, part] if params.zero_word else found[0]
        out.append(own)
        if params.quantizer != "product":
            near = nearest(left, own)

            def take(a: int, b: int, near=near, own=own) -> None:
                left[a:b] -= own[near[a:b]]

            _in_parts(take, len(left))
    return np.stack(out)


def train(sample: np.ndarray, params: IndexParams) -> Model:
    """All rungs from one bounded sample: each learns on what the one before it leaves."""
    import time

    began = time.time()
    rng = np.random.default_rng([params.seed, 0])
    x = np.asarray(sample, np.float64)
    if params.coarse == "product2" and x.shape[1] > 1:
        half, side = x.shape[1] // 2, max(1, int(round(params.cells**0.5)))
        one, two = kmeans(x[:, :half], side, params.rounds, rng), kmeans(x[:, half:], side, params.rounds, rng)
        centroids = np.concatenate([np.repeat(one, len(two), 0), np.tile(two, (len(one), 1))], 1)
    else:
        centroids = kmeans(x, params.cells, params.rounds, rng)
    model = Model(params, centroids, [], draw_planes(params, x.shape[1]))
    left = x - centroids[nearest(x, centroids)]
    for _ in range(params.levels):
        book = train_book(left, params, rng)
        model.books.append(book)

        def rest(a: int, b: int, book=book) -> None:
            left[a:b] = quantize(left[a:b], book, params)[2]

        _in_parts(rest, len(left))
    model.train_s = time.time() - began
    return model


# ------------------------------------------------------------------------------------------------------- encoding
def quantize(r: np.ndarray, book: np.ndarray, params: IndexParams) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Codes, stored gains and the residual left. The quantized vector is gain * sum of the words."""
    sub, d = len(book), r.shape[1]
    length = np.linalg.norm(r, axis=1)
    explicit = params.quantizer == "norm_explicit" and params.gain != "none"
    x = r / np.where(length > 0, length, 1)[:, None] if explicit else r
    codes, total, left = np.zeros((len(r), sub), np.uint8), np.zeros_like(r), x.copy()
    parts = _slices(d, sub) if params.quantizer == "product" else None
    for j in range(sub):
        if parts is not None:
            codes[:, j] = nearest(x[:, parts[j]], book[j][:, parts[j]].astype(np.float64))
        else:
            codes[:, j] = nearest(left, book[j].astype(np.float64))
        word = book[j][codes[:, j]].astype(np.float64)
        total += word
        left -= word
    size = np.linalg.norm(total, axis=1)
    unit = np.where(size > 0, 1 / np.where(size > 0, size, 1), 0)
    if not explicit:
        gain = np.where(size > 0, 1.0, 0.0)
        if params.gain == "projection":  # never makes the residual longer
            gain = np.maximum(0, (r * total).sum(1)) * unit * unit
    elif params.gain == "norm":
        gain = length * unit
    else:
        gain = np.maximum(0, (r * total).sum(1)) * unit * unit
    gain = gain.astype(np.float32)
    return codes, gain, r - gain.astype(np.float64)[:, None] * total


def sign_words(r: np.ndarray, planes: np.ndarray) -> np.ndarray:
    """Bit j of the words: plane j has the vector on its upper side; 64 bits a word, little end first."""
    bits = (r @ planes.T >= 0).astype(np.uint8)
    pad = (-bits.shape[1]) % 64
    bits = np.pad(bits, ((0, 0), (0, pad)))
    return np.packbits(bits, axis=1, bitorder="little").view("<u8").astype(np.uint64)


def up(x: np.ndarray) -> np.ndarray:
    """float32, never below the value."""
    y = x.astype(np.float32)
    return np.where(y.astype(np.float64) < x, np.nextafter(y, np.float32(np.inf)), y)


def encode(model: Model, x: np.ndarray) -> dict[str, np.ndarray]:
    """Everything the index holds of a block of points, by column name."""
    x = np.asarray(x, np.float64)
    cell = nearest(x, model.centroids.astype(np.float64))
    left = x - model.centroids[cell]
    out = {"cell": cell.astype(np.int32), "rho0": up(np.linalg.norm(left, axis=1))}
    for level in range(model.params.levels):
        codes, gain, left = quantize(left, model.books[level], model.params)
        length = np.linalg.norm(left, axis=1)
        out[f"q{level + 1}"], out[f"gain{level + 1}"], out[f"rho{level + 1}"] = codes, gain, up(length)
        words = sign_words(left, model.planes[level])
        words[length == 0] = 0
        out[f"h{level + 1}"] = words
    out["residual"] = left
    return out


# ------------------------------------------------------------------------------------------------------- climbing
@dataclass
class Prepared:
    """What the kernels need of a block of planes: sent to every task, so blocks are kept small."""

    ids: np.ndarray
    u: np.ndarray  # [Q, d]
    b: np.ndarray
    dots: np.ndarray  # [cells, Q] centroid . u
    luts: list[np.ndarray]  # for each rung [sub, words, Q]
    words: np.ndarray  # [levels, Q, W] sign words of u


def prepare(model: Model, ids: np.ndarray, u: np.ndarray, b: np.ndarray) -> Prepared:
    luts = [np.einsum("mtd,qd->mtq", book.astype(np.float64), u) for book in model.books]
    words = np.stack([sign_words(u, p) for p in model.planes])
    return Prepared(ids, u, b, model.centroids.astype(np.float64) @ u.T, luts, words)


def tolerances(model: Model, search: SearchParams) -> float:
    """Collisions allowed at one test."""
    if search.mode == "exact":
        return float(model.params.bits)
    if search.epsilon is not None:
        share = search.epsilon / (model.params.levels if search.policy == "every_rung" else 1)
        return tolerance(model.params.bits, share, search.buckets == "both")
    return 3.0 if search.l0 is None else search.l0


def guarantee(model: Model, search: SearchParams) -> dict:
    """What the parameters promise, in both readings of the tolerance."""
    l0 = tolerances(model, search)
    tests = model.params.levels if search.policy == "every_rung" else 1
    if search.cut != "frozen" and search.mode == "recall":
        tests = model.params.levels
    return {
        "mode": search.mode, "l0": l0, "epsilon_one_sided": min(1.0, tests * epsilon(model.params.bits, l0)), "epsilon_two_sided": min(1.0, tests * epsilon(model.params.bits, l0, True)),
        "holds_for": "all points" if search.probe in ("all", "safe") else "the lists that were fed", "delta": search.delta,
    }


def project(columns: dict, prep: Prepared, level: int, a: np.ndarray, rows: np.ndarray, queries: np.ndarray) -> np.ndarray:
    """Running inner products after one more rung, for pairs (row, query)."""
    codes, lut = columns[f"q{level + 1}"], prep.luts[level]
    total = np.zeros(len(rows))
    for j in range(codes.shape[1]):
        total += lut[j][codes[rows, j], queries]
    return a + columns[f"gain{level + 1}"][rows] * total


def judge(m: int, l0: float, prep: Prepared, search: SearchParams, level: int, hashes: np.ndarray | None, rho: np.ndarray, scale: np.ndarray, w: np.ndarray, rows: np.ndarray, queries: np.ndarray, a: np.ndarray, final: bool):
    """What becomes of pairs (row, query) on one rung: to be measured, by a passed test or not; to go on; counters [Q, 6]; edges [Q, 2].

    ``rho`` and ``scale`` are lengths by row, ``a`` the products so far by pair. A pair is measured at once if it may lie within
    the cut whatever its residual, dropped if it cannot, dropped over the ratio cap in approx mode, tested on its
    terminal rung, and goes on otherwise.
    """
    count = np.zeros((len(prep.b), len(COUNTERS)), np.int64)
    count[:, 0] = np.bincount(queries, minlength=len(prep.b))
    if search.stop == "fixed" and not final:
        none = np.zeros(len(rows), bool)
        return none, none, ~none, count, no_edges(len(prep.b))
    length = rho[rows].astype(np.float64)
    gap = prep.b[queries] - a
    slack = np.abs(gap) - w[queries]
    guard = 1e-6 * (np.abs(prep.b[queries]) + scale[rows].astype(np.float64) + 1)
    tau = np.divide(slack, length, out=np.full(len(slack), np.inf), where=length > 0)
    exact = slack <= 0
    norm = ~exact & (slack > length + guard)
    open_ = ~exact & ~norm
    ratio = open_ & (tau > search.delta) if search.mode == "approx" else np.zeros(len(rows), bool)
    open_ &= ~ratio
    edges, cut_off = no_edges(len(prep.b)), np.flatnonzero(ratio)
    np.minimum.at(edges[:, 0], queries[cut_off], np.abs(gap[cut_off]) - length[cut_off])
    np.maximum.at(edges[:, 1], queries[cut_off], (1 / search.delta - 1) * slack[cut_off])
    if search.policy == "every_rung":
        test = open_.copy()
    elif search.mode == "recall":
        test = open_ & ((tau > search.delta) | (final and not search.strict_text))
    else:
        test = open_ & final
    at = np.flatnonzero(test)
    passed = np.zeros(0, bool)
    if len(at):
        diff = np.bitwise_count(hashes[rows[at]] ^ prep.words[level][queries[at]]).sum(1).astype(np.int64)
        mismatch = np.where(gap[at] > 0, diff, m - diff)
        passed = np.minimum(tau[at], 1.0) <= mismatch_limits(m, l0)[mismatch]
        if search.buckets == "both" and search.mode != "exact":
            top = np.minimum(1.0, tau[at] + 2 * w[queries[at]] / np.where(length[at] > 0, length[at], 1))
            passed &= (m - mismatch) <= m * (1 - np.arccos(np.clip(top, -1, 1)) / np.pi) + l0
    went = np.zeros(len(rows), bool)
    went[at[passed]] = True
    for place, sel in enumerate((exact, norm, ratio, test, went), 1):
        count[:, place] = np.bincount(queries[sel], minlength=len(prep.b))
    keep = open_ & ~test
    if search.policy == "every_rung" and not final:
        return exact, np.zeros(len(rows), bool), went, count, edges
    return exact | went, went, keep, count, edges


def sift(prep: Prepared, search: SearchParams, a: np.ndarray, rho: np.ndarray, scale: np.ndarray, w: np.ndarray, alive: np.ndarray | None):
    """What bounds and the ratio cap decide of a whole block on one rung, as matrices [n, Q] and without a list of pairs.

    Pairs to be measured, pairs that stay open, counters [Q, 6] without tests, edges [Q, 2].
    """
    rho, gap = rho.astype(np.float64)[:, None], np.abs(prep.b - a)
    slack = gap - w
    exact = slack <= 0
    open_ = slack <= rho + 1e-6 * (np.abs(prep.b) + scale.astype(np.float64)[:, None] + 1)
    if alive is not None:
        exact &= alive
        open_ &= alive
    open_ &= ~exact
    count, edges = np.zeros((len(prep.b), len(COUNTERS)), np.int64), no_edges(len(prep.b))
    count[:, 0] = len(a) if alive is None else alive.sum(0)
    count[:, 1] = exact.sum(0)
    count[:, 2] = count[:, 0] - count[:, 1] - open_.sum(0)
    if search.mode == "approx" and len(a):
        over = open_ & (slack > search.delta * rho)
        if over.any():
            count[:, 3] = over.sum(0)
            edges[:, 0] = np.where(over, gap - rho, np.inf).min(0)
            edges[:, 1] = (1 / search.delta - 1) * np.where(over, slack, 0).max(0)
            open_ &= ~over
    return exact, open_, count, edges


def climb(model: Model, prep: Prepared, search: SearchParams, columns: dict, w: np.ndarray, allowed: np.ndarray | None = None, edges: dict | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, dict[int, np.ndarray]]:
    """Candidates of a block of points: rows, queries, by_test; and counters by rung, [Q, 6]. ``edges`` takes [Q, 2] by rung.

    ``w`` is the cut of each query, ``allowed`` [cells, Q] says which lists are fed.
    """
    n, q, levels, m = len(columns["cell"]), len(prep.b), model.params.levels, model.params.bits
    l0 = tolerances(model, search)
    alive = None if allowed is None else allowed[columns["cell"]]
    last = levels if search.stop_rung is None else min(search.stop_rung, levels)
    found, counters, before = [], {}, None
    total = np.zeros((n, q))
    for j in range(columns["q1"].shape[1]):
        total += prep.luts[0][j][columns["q1"][:, j]]
    matrix = prep.dots[columns["cell"]] + columns["gain1"].astype(np.float64)[:, None] * total
    if search.stop == "fixed" and last > 1:
        rows, queries = np.nonzero(np.ones((n, q), bool) if alive is None else alive)
    else:  # most pairs end here: they never become rows of a list
        exact, open_, *before = sift(prep, search, matrix, columns["rho1"], columns["rho0"], w, alive)
        rows, queries = np.nonzero(exact)
        found.append((rows, queries, np.zeros(len(rows), bool)))
        rows, queries = np.nonzero(open_)
    a = matrix[rows, queries]
    for level in range(last):
        if level:
            a = project(columns, prep, level, a, rows, queries)
        hit, by_test, keep, count, edge = judge(m, l0, prep, search, level, columns.get(f"h{level + 1}"), columns[f"rho{level + 1}"], columns["rho0"], w, rows, queries, a, level + 1 == last)
        if level == 0 and before is not None:
            count[:, :4], edge = before[0][:, :4], wider(before[1], edge)
        counters[level + 1] = count
        found.append((rows[hit], queries[hit], by_test[hit]))
        if edges is not None:
            edges[level + 1] = edge
        rows, queries, a = rows[keep], queries[keep], a[keep]
    r, qs, t = (np.concatenate(x) for x in zip(*found, strict=True))
    return r, qs, t, counters


def climb_rung(model: Model, prep: Prepared, search: SearchParams, columns: dict, w: np.ndarray, allowed: np.ndarray | None, level: int, final: bool):
    """One rung for all pairs (level 1) or for those given by columns q and a: rows, queries, products, which go on, counters, edges."""
    n, q = len(columns["id"]), len(prep.b)
    if level == 1:
        feed = np.ones((n, q), bool) if allowed is None else allowed[columns["cell"]]
        rows, queries = np.nonzero(feed)
        a = prep.dots[columns["cell"]][feed]
    else:
        rows, queries, a = np.arange(n), columns["q"], columns["a"]
    a = project(columns, prep, level - 1, a, rows, queries)
    hit, _, keep, count, edges = judge(model.params.bits, tolerances(model, search), prep, search, level - 1, columns.get(f"h{level}"), columns[f"rho{level}"], columns["rho0"], w, rows, queries, a, final)
    both = np.concatenate([np.flatnonzero(hit), np.flatnonzero(keep)])
    return rows[both], queries[both], a[both], np.arange(len(both)) >= hit.sum(), count, edges


class BestK:
    """The k nearest of each query so far, by (distance, id). What lies beyond a query's k-th distance is not even sorted."""

    def __init__(self, q: int, k: int):
        self.k = k
        self.query, self.id, self.dist = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
        self.q = q

    def add(self, query: np.ndarray, ids: np.ndarray, dist: np.ndarray) -> None:
        if len(self.dist):
            near = dist <= self.cut()[query]
            query, ids, dist = query[near], ids[near], dist[near]
        query, ids, dist = np.concatenate([self.query, query]), np.concatenate([self.id, ids]), np.concatenate([self.dist, dist])
        order = np.lexsort((ids, dist, query))
        query, ids, dist = query[order], ids[order], dist[order]
        first = np.searchsorted(query, np.arange(self.q))
        keep = np.arange(len(query)) - first[query] < self.k
        self.query, self.id, self.dist = query[keep], ids[keep], dist[keep]

    def cut(self) -> np.ndarray:
        """The k-th distance of each query, infinite before there are k."""
        out = np.full(self.q, np.inf)
        count = np.bincount(self.query, minlength=self.q)
        ends = np.cumsum(count) - 1
        full = count >= self.k
        out[full] = self.dist[ends[full]]
        return out

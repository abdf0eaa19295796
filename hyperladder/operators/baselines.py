"""The methods that the ladder is compared with; each ends in exact distances and a top k.

In homogeneous form a point is z = (x, 1), a plane q = (u, -b), and the distance is |z . q|.
"""

from __future__ import annotations

import math
import time
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hyperladder.functions import kernels
from hyperladder.functions.kernels import BestK
from hyperladder.operators.index import LadderIndex, column_bytes_of, folder_bytes
from hyperladder.operators.params import SearchParams
from hyperladder.operators.scan import TOPK, linear_scan, matrix, ranked
from hyperladder.operators.search import SearchResult, _names, _seed, ladder_search
from hyperladder.sources.planes import collected
from hyperladder.sources.scratch import scratch, settled


#: Pairs of points and planes that a task looks at in one go.
PAIRS_AT_ONCE = 2_000_000


# ------------------------------------------------------------------------------------- products of projections
def product_keys(z: np.ndarray, normals: np.ndarray, plane: bool = False) -> np.ndarray:
    """Bucket keys [n, tables] from normals [tables, bits, factors, d + 1]: a bit is the sign of a product of projections, turned round for planes."""
    tables, bits, factors, _ = normals.shape
    out = np.zeros((len(z), tables), np.int64)
    for t in range(tables):
        sign = np.ones((len(z), bits))
        for f in range(factors):
            sign *= np.where(z @ normals[t, :, f].T >= 0, 1.0, -1.0)
        bit = (sign < 0) if plane else (sign >= 0)
        out[:, t] = (bit.astype(np.int64) << np.arange(bits)).sum(1)
    return out


def product_collision(alpha: float, factors: int = 2) -> float:
    """Chance that a bit of a point at angle ``alpha`` to the plane agrees with the plane's."""
    return (1 - (2 * alpha / np.pi) ** factors) / 2


def product_hash(df: DataFrame, planes: DataFrame, k: int, bits: int = 6, tables: int = 32, factors: int = 2, seed: int = 3) -> DataFrame:
    """Tables of buckets: points that share a bucket with the plane in any table are measured, where they are; a task hands on k a plane."""
    ids, u, b = collected(planes)
    spark = df.sparkSession
    if not len(ids):
        return spark.createDataFrame([], TOPK)
    normals = np.random.default_rng(seed).standard_normal((tables, bits, factors, u.shape[1] + 1))
    keys = product_keys(np.column_stack([u, -b]), normals, plane=True)
    shared = spark.sparkContext.broadcast((ids, u, b, normals, keys))
    rows_at_once = max(1, min(4096, PAIRS_AT_ONCE // len(ids)))

    def kernel(batches):
        ids_, u_, b_, normals_, keys_ = shared.value
        best = BestK(len(ids_), k)
        for batch in batches:
            for at in range(0, batch.num_rows, rows_at_once):
                own, x = batch.column(0).slice(at, rows_at_once).to_numpy(), matrix(batch.column(1).slice(at, rows_at_once))
                found = product_keys(np.column_stack([x, np.ones(len(x))]), normals_)
                hit = np.zeros((len(x), len(ids_)), bool)
                for t in range(found.shape[1]):
                    hit |= found[:, t, None] == keys_[:, t]
                dist = np.where(hit, np.abs(x @ u_.T - b_), np.inf)
                edge = np.partition(dist, k - 1, axis=0)[k - 1] if len(x) > k else np.inf
                rows, queries = np.nonzero(hit & (dist <= edge))  # ties at the edge stay in
                best.add(queries, own[rows], dist[rows, queries])
        yield pa.RecordBatch.from_arrays([pa.array(ids_[best.query]), pa.array(best.id), pa.array(best.dist)], ["query_id", "id", "dist"])

    return ranked(df.select("id", "vec").mapInArrow(kernel, "query_id long, id long, dist double"), k)


def bilinear_hash(df: DataFrame, planes: DataFrame, k: int, bits: int = 6, tables: int = 32, seed: int = 3) -> DataFrame:
    return product_hash(df, planes, k, bits, tables, 2, seed)


def multilinear_hash(df: DataFrame, planes: DataFrame, k: int, bits: int = 6, tables: int = 32, factors: int = 4, seed: int = 3) -> DataFrame:
    if factors % 2:
        raise ValueError("the number of factors must be even: a plane has no direction")
    return product_hash(df, planes, k, bits, tables, factors, seed)


def measured(df: DataFrame, planes: DataFrame, pairs: DataFrame, k: int) -> DataFrame:
    """Exact distances of candidate pairs (query_id, id) and their top k. A vector moves once, with all planes that ask for it."""
    ids, u, b = collected(planes)
    shared = df.sparkSession.sparkContext.broadcast((ids, u, b))
    rows_at_once = max(1, min(4096, PAIRS_AT_ONCE // max(1, len(ids))))

    def kernel(batches):
        ids_, u_, b_ = shared.value
        best = BestK(len(ids_), k)
        for batch in batches:
            for at in range(0, batch.num_rows, rows_at_once):
                own, x, lists = (batch.column(i).slice(at, rows_at_once) for i in range(3))
                own, x, q = own.to_numpy(), matrix(x), np.searchsorted(ids_, lists.flatten().to_numpy())
                rows = np.repeat(np.arange(len(own)), np.diff(lists.offsets.to_numpy()))
                if 16 * len(q) > len(own) * len(ids_):  # many pairs: one matrix product beats gathering their rows
                    dist = np.abs(x @ u_.T - b_)[rows, q]
                else:
                    dist = np.abs((x[rows] * u_[q]).sum(1) - b_[q])
                best.add(q, own[rows], dist)
        yield pa.RecordBatch.from_arrays([pa.array(ids_[best.query]), pa.array(best.id), pa.array(best.dist)], ["query_id", "id", "dist"])

    asked = pairs.groupBy("id").agg(F.collect_list("query_id").alias("asked"))  # as many as there are planes
    rows = df.select("id", "vec").join(asked, "id").select("id", "vec", "asked")
    return ranked(rows.mapInArrow(kernel, "query_id long, id long, dist double"), k)


# ------------------------------------------------------------------------------------------------- quadratic lift
def quantiles(values: DataFrame, column: str, shares: list[float], most: int = 100_000) -> list[float]:
    """For each share the least value whose rank is at least that share of all, exactly; empty for no values.

    Approximate percentiles bracket the wanted rank, counts tell where in the bracket it lies, until ``most`` values at most are left.
    """
    n, x, out = values.count(), F.col(column), []
    for share in shares if n else []:
        rank, inside, part, found = max(1, math.ceil(share * n)), n, values, None
        while found is None and inside > most:
            at = rank / inside
            a, b = part.agg(F.percentile_approx(x, [max(0.0, at - 0.001), min(1.0, at + 0.001)])).first()[0]
            less, low, high, more = part.agg(F.count_if(x < a), F.count_if(x == a), F.count_if(x == b), F.count_if(x > b)).first()
            if less < rank <= less + low:
                found = a
            elif inside - more - high < rank <= inside - more:
                found = b
            elif rank <= less:
                part, inside = part.where(x < a), less
            elif rank > inside - more:
                part, rank, inside = part.where(x > b), rank - (inside - more), more
            else:
                part, rank, inside = part.where((x > a) & (x < b)), rank - less - low, inside - less - low - high - more
        out.append(float(np.partition(part.select(column).toArrow().column(0).to_numpy(), rank - 1)[rank - 1]) if found is None else float(found))
    return out


def lifted(z: np.ndarray, at: np.ndarray | None = None) -> np.ndarray:
    """Upper triangle of z z' with the square root of two off the diagonal, so that lifted products are squares of products.

    ``at`` picks coordinates (pairs of places); what is not picked is never formed.
    """
    if at is None:
        at = np.stack(np.triu_indices(z.shape[1]), 1)
    return z[:, at[:, 0]] * z[:, at[:, 1]] * np.where(at[:, 0] == at[:, 1], 1.0, np.sqrt(2.0))


def sampled_coordinates(d: int, number: int, rng: np.random.Generator) -> np.ndarray:
    total = d * (d + 1) // 2
    pick = np.sort(rng.choice(total, min(number, total), replace=False))
    return np.stack(np.triu_indices(d), 1)[pick]


@dataclass(frozen=True)
class LiftParams:
    hashes: int = 64
    coordinates: int = 4  # times d; 0: all of them
    candidates: int = 1000
    share: float = 0.2  # of all points that one hash function accepts
    least: int = 2  # collisions a candidate needs
    groups: int = 4  # norm groups of the furthest search
    seed: int = 3


class LiftIndex:
    """Projections of all lifted points, written once: (id, grp, along), beside the raw vectors (vec) where these are kept, so that
    candidates are measured where they are found; else a search joins them.

    Lengths are completed to the largest of a point's group by one more coordinate: one group for the nearest search, quantiles
    of the lifted length for the furthest.
    """

    def __init__(self, df: DataFrame, path: str, params: LiftParams = LiftParams(), far: bool = False, vectors: bool = True):
        began = time.perf_counter()
        self.df, self.path, self.params, self.far, spark = df, path, params, far, df.sparkSession
        self.d = len(df.select("vec").first()[0]) + 1
        rng = np.random.default_rng(params.seed)
        self.at = sampled_coordinates(self.d, params.coordinates * self.d or self.d * self.d, rng)
        self.rays = rng.standard_normal((params.hashes, len(self.at) + 1))
        groups = params.groups if far else 1
        at = spark.sparkContext.broadcast((self.at, self.rays))

        def lengths(batches):
            for batch in batches:
                if batch.num_rows:
                    yield pa.RecordBatch.from_arrays([pa.array((_lift_of(matrix(batch.column(0)), at.value[0]) ** 2).sum(1))], ["size2"])

        sizes = settled(df.select("vec").mapInArrow(lengths, "size2 double"), "sizes")  # quantiles go over them again and again
        self.edges = edges = np.array(quantiles(sizes, "size2", [(i + 1) / groups for i in range(groups)]) or [0.0] * groups)

        def project(batches):
            at_, rays_ = at.value
            for batch in batches:
                if batch.num_rows:
                    f = _lift_of(matrix(batch.column(1)), at_)
                    size2 = (f**2).sum(1)
                    group = np.searchsorted(edges[:-1], size2, "left").astype(np.int32)
                    along = f @ rays_[:, :-1].T + np.sqrt(np.maximum(0, edges[group] - size2))[:, None] * rays_[:, -1]
                    along = pa.ListArray.from_arrays(pa.array(np.arange(len(along) + 1, dtype=np.int32) * along.shape[1]), pa.array(along.astype(np.float32).ravel()))
                    yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(group), along, *([batch.column(1)] if vectors else [])], ["id", "grp", "along", *(["vec"] if vectors else [])])

        kept = f", vec {df.schema['vec'].dataType.simpleString()}" if vectors else ""
        df.select("id", "vec").mapInArrow(project, f"id long, grp int, along array<float>{kept}").write.mode("overwrite").parquet(path)
        self.rows = spark.read.parquet(path)

        def merged(held: dict, g: int, n: float, mean: np.ndarray, squares: np.ndarray) -> None:
            if g in held:
                m, centre, spread = held[g]
                off = mean - centre
                n, mean, squares = m + n, centre + off * n / (m + n), spread + squares + off**2 * n * m / (m + n)
            held[g] = n, mean, squares

        def moments(batches):
            held: dict[int, tuple] = {}
            for batch in batches:
                if batch.num_rows:
                    group, x = batch.column(0).to_numpy(), matrix(batch.column(1))
                    for g in np.unique(group).tolist():
                        own = x[group == g]
                        mean = own.mean(0)
                        own -= mean
                        merged(held, g, float(len(own)), mean, np.einsum("ij,ij->j", own, own))
            for g, (n, mean, squares) in held.items():
                yield pa.RecordBatch.from_arrays([pa.array([g], pa.int32()), pa.array([n]), pa.array([mean]), pa.array([squares])], ["grp", "n", "mean", "squares"])

        self.centre, self.spread, many, held = np.zeros((groups, params.hashes)), np.zeros((groups, params.hashes)), np.zeros(groups), {}
        for r in self.rows.select("grp", "along").mapInArrow(moments, "grp int, n double, mean array<double>, squares array<double>").collect():  # a row for each group and task
            merged(held, r["grp"], r["n"], np.array(r["mean"]), np.array(r["squares"]))
        for g, (n, mean, squares) in held.items():
            many[g], self.centre[g], self.spread[g] = n, mean, squares
        self.spread = np.maximum(1e-12, np.sqrt(self.spread / np.maximum(1, many)[:, None]))
        self.borders: np.ndarray | None = None
        self.stats = {"index_s": time.perf_counter() - began}

    def bytes_on_disk(self) -> int:
        """Bytes of the folder, without raw vectors."""
        spark = self.df.sparkSession
        return folder_bytes(spark, self.path) - (column_bytes_of(spark, self.path)["vec"] if "vec" in self.rows.columns else 0)

    def windows(self, u: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """[groups, Q, hashes] projections of the lifted planes, brought to the length of each group's points (a plane has no length
        of its own, and at equal lengths distances differ most), and widths that accept ``share`` of a normal law of the points'."""
        q = _lift_of(np.column_stack([u, -b]), self.at, one=False) * (1 if self.far else -1)
        q = q / np.maximum(np.linalg.norm(q, axis=1, keepdims=True), 1e-300)
        asked = np.sqrt(self.edges)[:, None, None] * (q @ self.rays[:, :-1].T)
        off = np.abs(asked - self.centre[:, None]) / self.spread[:, None]
        return asked, _window(off, 1 - self.params.share if self.far else self.params.share) * self.spread[:, None]

    def _windows(self, u: np.ndarray, b: np.ndarray, width: float | None) -> tuple[np.ndarray, np.ndarray]:
        asked, own = self.windows(u, b)
        return asked, own if width is None else np.full_like(own, width)

    def collisions(self, planes: DataFrame, width: float | None = None) -> DataFrame:
        """query_id, id, n: how many hash functions put a point into a plane's window (nearest) or outside it (furthest).

        Windows are as wide as ``share`` asks for, or all of one given width."""
        ids, u, b = collected(planes)
        asked, width = self._windows(u, b, width)
        shared, far = self.df.sparkSession.sparkContext.broadcast((ids, asked, width)), self.far

        def kernel(batches):
            ids_, asked_, width_ = shared.value
            for batch in batches:
                if batch.num_rows:
                    own, group, along = batch.column(0), batch.column(1).to_numpy(), matrix(batch.column(2))
                    for i, n in enumerate(_collided(along, group, asked_, width_, far).astype(np.int64)):
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(n), ids_[i])), own, pa.array(n)], ["query_id", "id", "n"])

        return self.rows.mapInArrow(kernel, "query_id long, id long, n long")

    def search(self, planes: DataFrame, k: int, candidates: int | None = None, width: float | None = None) -> DataFrame:
        """The candidates with most collisions (the smaller id of equals), ``least`` of them at any rate, measured.

        Counts of points by collisions say how many a candidate needs; counts by id among those that have just as many say up to
        which range of ids these are candidates too. The last pass measures candidates where their projections lie, and hands on k a
        plane and the few of the range that the last of them is in.
        """
        ids, u, b = collected(planes)
        spark, most = self.df.sparkSession, candidates or self.params.candidates
        if not len(ids):
            return spark.createDataFrame([], TOPK)
        asked, width = self._windows(u, b, width)
        far, hashes, number = self.far, self.params.hashes, len(ids)
        shared = spark.sparkContext.broadcast((asked, width))

        def by_collisions(batches):
            count = np.zeros((number, hashes + 1), np.int64)
            for batch in batches:
                if batch.num_rows:
                    for i, n in enumerate(_collided(matrix(batch.column(1)), batch.column(0).to_numpy(), *shared.value, far)):
                        count[i] += np.bincount(n, minlength=hashes + 1)
            yield _nonzero(count)

        count = _total(self.rows.select("grp", "along").mapInArrow(by_collisions, _COUNT), (number, hashes + 1))
        count[:, : self.params.least] = 0
        up_to = np.cumsum(count[:, ::-1], axis=1)[:, ::-1]  # points with at least so many
        enough = (up_to >= most).sum(1) - 1  # the most collisions that ``most`` points have, -1: not as many points
        needed = np.where(enough >= self.params.least, enough, self.params.least - 1)
        rest = np.where(needed == enough, most - np.append(up_to, np.zeros((number, 1), np.int64), 1)[np.arange(number), needed + 1], 0)
        borders = self._borders()
        ties = spark.sparkContext.broadcast((needed.astype(np.int16), borders))

        def by_id(batches):
            needed_, borders_ = ties.value
            count = np.zeros((number, len(borders_) + 1), np.int64)
            for batch in batches:
                if batch.num_rows:
                    part = np.searchsorted(borders_, batch.column(0).to_numpy(), "left")
                    for i, n in enumerate(_collided(matrix(batch.column(2)), batch.column(1).to_numpy(), *shared.value, far)):
                        count[i] += np.bincount(part[n == needed_[i]], minlength=len(borders_) + 1)
            yield _nonzero(count)

        up_to = np.cumsum(_total(self.rows.select("id", "grp", "along").mapInArrow(by_id, _COUNT), (number, len(borders) + 1)), axis=1) if rest.any() else np.zeros((number, len(borders) + 1), np.int64)
        last = np.where(rest > 0, (up_to < rest[:, None]).sum(1), -1)  # the range of ids that the last candidate is in
        rest -= np.where(last > 0, up_to[np.arange(number), last - 1], 0)
        found = spark.sparkContext.broadcast((ids, u, b, last))
        rows_at_once = max(1, min(4096, PAIRS_AT_ONCE // number))

        def measure(batches):
            (ids_, u_, b_, last_), (needed_, borders_) = found.value, ties.value
            best = BestK(number, k)
            for batch in batches:
                for at in range(0, batch.num_rows, rows_at_once):
                    own, group, along, x = (batch.column(i).slice(at, rows_at_once) for i in range(4))
                    own, x = own.to_numpy(), matrix(x)
                    n, part = _collided(matrix(along), group.to_numpy(), *shared.value, far), np.searchsorted(borders_, own, "left")
                    equal = n == needed_[:, None]
                    hit, open_ = (n > needed_[:, None]) | (equal & (part < last_[:, None])), equal & (part == last_[:, None])
                    if 16 * (np.count_nonzero(hit) + np.count_nonzero(open_)) > hit.size:  # many pairs: one matrix product beats gathering their rows
                        dist = np.abs(u_ @ x.T - b_[:, None])
                    else:
                        dist, (q, row) = np.full(hit.shape, np.inf), np.nonzero(hit | open_)
                        dist[q, row] = np.abs((x[row] * u_[q]).sum(1) - b_[q])
                    q, row = np.nonzero(open_)
                    if len(q):
                        yield pa.RecordBatch.from_arrays([pa.array(ids_[q]), pa.array(own[row]), pa.array(dist[q, row]), pa.array(np.ones(len(q), bool))], _names(_MEASURED))
                    far_off = np.where(hit, dist, np.inf)
                    edge = np.partition(far_off, k - 1, axis=1)[:, k - 1, None] if len(own) > k else np.inf
                    q, row = np.nonzero(hit & (dist <= edge))  # ties at the edge stay in
                    best.add(q, own[row], dist[q, row])
            yield pa.RecordBatch.from_arrays([pa.array(ids_[best.query]), pa.array(best.id), pa.array(best.dist), pa.array(np.zeros(len(best.id), bool))], _names(_MEASURED))

        feed = self.rows if "vec" in self.rows.columns else self.rows.join(self.df.select("id", "vec"), "id")
        rows = feed.select("id", "grp", "along", "vec").mapInArrow(measure, _MEASURED)
        left = spark.createDataFrame(pa.table([pa.array(ids), pa.array(rest)], names=["query_id", "rest"]), "query_id long, rest long")
        rows = rows.withColumn("n", F.row_number().over(Window.partitionBy("query_id", "open").orderBy("id"))).join(F.broadcast(left), "query_id")
        return ranked(rows.where("not open or n <= rest").select("query_id", "id", "dist"), k)

    def _borders(self) -> np.ndarray:
        """Ids that part the points into ranges of about the same size."""
        if self.borders is None:
            found = self.rows.agg(F.percentile_approx("id", [(i + 1) / ID_RANGES for i in range(ID_RANGES - 1)])).first()[0]
            self.borders = np.unique(np.array(found or [], np.int64))
        return self.borders


_COUNT, _MEASURED = "q int, at int, n long", "query_id long, id long, dist double, open boolean"
#: Ranges of ids by which candidates of equal collisions are counted.
ID_RANGES = 256


def _nonzero(count: np.ndarray) -> pa.RecordBatch:
    q, at = np.nonzero(count)
    return pa.RecordBatch.from_arrays([pa.array(q.astype(np.int32)), pa.array(at.astype(np.int32)), pa.array(count[q, at])], _names(_COUNT))


def _total(counts: DataFrame, shape: tuple[int, int]) -> np.ndarray:
    """Counts of all tasks as one table."""
    out, found = np.zeros(shape, np.int64), counts.groupBy("q", "at").agg(F.sum("n").alias("n")).toArrow()
    out[found["q"].to_numpy(), found["at"].to_numpy()] = found["n"].to_numpy()
    return out


def _lift_of(x: np.ndarray, at: np.ndarray, one: bool = True) -> np.ndarray:
    return lifted(np.column_stack([x, np.ones(len(x))]) if one else x, at)


def _collided(along: np.ndarray, group: np.ndarray, asked: np.ndarray, width: np.ndarray, far: bool) -> np.ndarray:
    """[Q, n] hash functions that put each point into each plane's window, or outside it; a few points at once, so that gaps stay in the cache."""
    out = np.zeros((asked.shape[1], len(along)), np.int16)
    for g in np.unique(group).tolist():
        own = np.flatnonzero(group == g)
        for at in range(0, len(own), 1024):
            rows = own[at : at + 1024]
            x = np.ascontiguousarray(along[rows].T)
            gap = np.empty_like(x)
            for i in range(len(out)):
                np.abs(np.subtract(x, asked[g, i][:, None], out=gap), out=gap)
                hit = gap >= width[g, i][:, None] if far else gap <= width[g, i][:, None]
                out[i, rows] = hit.view(np.int8).sum(0, dtype=np.int16)
    return out


def _window(off: np.ndarray, share: float) -> np.ndarray:
    """Half-width around a place ``off`` standard deviations from the mean that holds this share of a normal law."""
    from math import erf

    law = np.vectorize(lambda x: 0.5 * (1 + erf(x / 2**0.5)))
    low, high = np.zeros_like(off), off + 10
    for _ in range(40):
        mid = (low + high) / 2
        less = law(off + mid) - law(off - mid) < share
        low, high = np.where(less, mid, low), np.where(less, high, mid)
    return high


def nn_lift_hash(df: DataFrame, planes: DataFrame, k: int, params: LiftParams = LiftParams()) -> DataFrame:
    """Lift, complete to one length, and look for the nearest neighbours of the negated lifted plane by counting collisions."""
    return LiftIndex(df, scratch(df.sparkSession, "nn-lift"), params).search(planes, k)


def fn_lift_hash(df: DataFrame, planes: DataFrame, k: int, params: LiftParams = LiftParams()) -> DataFrame:
    """Lift, split by length, and look for the furthest from the lifted plane by counting collisions."""
    return LiftIndex(df, scratch(df.sparkSession, "fn-lift"), params, far=True).search(planes, k)


# ------------------------------------------------------------------------------------------------ quantizers only
def flat_code_rerank(index: LadderIndex, planes: DataFrame, k: int, candidates: int = 1000) -> DataFrame:
    """Rank by the first rung's codes alone and measure the best ``candidates``. No hash, no promise."""
    ids, u, b = collected(planes)
    if not len(ids):
        return index.rows.sparkSession.createDataFrame([], TOPK)
    prep = kernels.prepare(index.model, ids, u, b)
    _, rows = _seed(index, prep, SearchParams(k=k, seed_size=min(candidates, max(1, index.rows.count())), seed_rung=1), index.rows)
    return ranked(rows, k)


def fixed_rung_hash(index: LadderIndex, planes: DataFrame, k: int, rung: int, **options) -> SearchResult:
    """Every point goes to the same rung and is tested there."""
    return ladder_search(index, planes, k, stop="fixed", stop_rung=rung, **options)


def plain_residual_hash(df: DataFrame, planes: DataFrame, k: int, params=None, **options) -> SearchResult:
    """The scheme of one rung only."""
    from hyperladder.operators.params import IndexParams

    return ladder_search(LadderIndex.build(df, replace(params or IndexParams.small(), levels=1)), planes, k, **options)


__all__ = ["LiftIndex", "LiftParams", "bilinear_hash", "fixed_rung_hash", "flat_code_rerank", "fn_lift_hash", "lifted", "linear_scan", "measured", "multilinear_hash", "nn_lift_hash", "plain_residual_hash", "product_collision", "product_hash", "product_keys"]

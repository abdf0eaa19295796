"""Ladder search: seeds give a cut, the ladder drops most points on its first rungs, the few left are measured."""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hyperladder.functions import kernels
from hyperladder.functions.kernels import COUNTERS, EDGES, BestK
from hyperladder.operators.index import LadderIndex, arrays, rung_columns
from hyperladder.operators.params import CellProbe, SearchParams
from hyperladder.operators.scan import TOPK, matrix, ranked
from hyperladder.sources.planes import collected
from hyperladder.sources.scratch import settled, settled_counted

#: Bytes of lookup tables that go to a task at once; more planes are searched in blocks.
TABLE_BYTES = 64 << 20
_COUNTED = "rung int, " + ", ".join([*(f"{c} long" for c in COUNTERS), *(f"{c} double" for c in EDGES)])
_CLIMB = f"kind string, query_id long, id long, dist double, {_COUNTED}"
_FOUND = f"q long, id long, asked array<long>, {_COUNTED}"
#: Candidate pairs (sixteen bytes each) that are sent to every task to find their raw vectors; more of them meet by a shuffle.
BROADCAST_PAIRS = 2_000_000


def _counts(totals: dict, q: int) -> list[list[pa.Array]]:
    """Columns of ``_COUNTED`` for each rung, one row a plane."""
    return [[pa.array(np.full(q, rung, np.int32)), *(pa.array(count[:, i]) for i in range(len(COUNTERS))), *(pa.array(edges[:, i]) for i in range(len(EDGES)))] for rung, (count, edges) in totals.items()]


def _no_counts(n: int) -> list[pa.Array]:
    return [pa.nulls(n, pa.int32()), *(pa.nulls(n, pa.int64()) for _ in COUNTERS), *(pa.nulls(n, pa.float64()) for _ in EDGES)]


def _add(totals: dict, counters: dict, edges: dict) -> None:
    for rung, count in counters.items():
        before = totals.get(rung)
        totals[rung] = (count, edges[rung]) if before is None else (before[0] + count, kernels.wider(before[1], edges[rung]))


@dataclass
class SearchResult:
    topk: DataFrame
    counters: DataFrame
    guarantee: dict
    cut: dict[int, float]

    def promised_ratios(self, k: int) -> DataFrame:
        """query_id, kth, ratio, ratio_by_slack: what approx mode promises for the k-th distance returned.

        ``ratio`` comes from the least distance that a point dropped over the cap can have, ``ratio_by_slack`` from slacks alone;
        null where nothing can be promised, 1 where nothing was dropped.
        """
        edge = self.counters.groupBy("query_id").agg(F.min("floor").alias("floor"), F.max("loss").alias("loss"))
        kth = self.topk.where(F.col("rank") == k).select("query_id", F.col("dist").alias("kth"))
        by = lambda bound: F.when(F.col("kth") <= bound, 1.0).when(bound > 0, F.col("kth") / bound)
        cuts = self.topk.sparkSession.createDataFrame([(int(i), float(w)) for i, w in self.cut.items()], "query_id long, w double")
        rows = kth.join(edge, "query_id").join(F.broadcast(cuts), "query_id")
        slack = F.when(F.col("loss") == 0, 1.0).when(F.col("loss") < F.col("w"), F.col("w") / (F.col("w") - F.col("loss")))
        return rows.select("query_id", "kth", by(F.col("floor")).alias("ratio"), slack.alias("ratio_by_slack"))

    def ratios(self, n: int, levels: int) -> DataFrame:
        """Shares of all (point, plane) pairs that entered each rung, were tested, passed, were measured."""
        return self.counters.groupBy("rung").agg(*[F.sum(c).alias(c) for c in COUNTERS], F.count_distinct("query_id").alias("queries")).select(
            "rung", *[(F.col(c) / (F.col("queries") * n)).alias(f"{c}_share") for c in COUNTERS], ((F.col("slack_exact") + F.col("passed")) / (F.col("queries") * n)).alias("measured_share")
        )


_ARROW = {"long": pa.int64(), "int": pa.int32(), "double": pa.float64()}


def _local(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A few rows of the driver as a relation in the plan, which no Python worker has to unpack."""
    kinds = [_ARROW[x.split()[1]] for x in schema.split(", ")]
    columns = zip(*rows, strict=True) if rows else [[]] * len(kinds)
    return spark.createDataFrame(pa.table([pa.array(list(c), t) for c, t in zip(columns, kinds, strict=True)], names=_names(schema)), schema)


def _listed_seeds(index: LadderIndex, prep: kernels.Prepared, size: int, feed: DataFrame, allowed: np.ndarray | None) -> DataFrame:
    """Pairs (q, id): the first points, by id, of the lists nearest to each plane. Each task hands on ``size`` ids a list at most."""
    spark, n = index.rows.sparkSession, np.zeros(len(prep.dots), np.int64)
    for r in index.cell_table():
        n[r["cell"]] = r["n"]
    takes = []
    for q in range(len(prep.b)):
        left = size
        for c in np.argsort(np.abs(prep.dots[:, q] - prep.b[q]), kind="stable").tolist():
            take = 0 if allowed is not None and not allowed[c, q] else min(left, int(n[c]))
            if take:
                takes.append((q, c, take))
            left -= take
            if not left:
                break
    most = np.zeros(len(n), np.int64)
    for _, c, take in takes:
        most[c] = max(most[c], take)

    def kernel(batches):
        held: dict[int, np.ndarray] = {}
        for batch in batches:
            ids, cells = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            for c in np.unique(cells).tolist():
                held[c] = np.sort(np.concatenate([held.get(c, ids[:0]), ids[cells == c]]))[: most[c]]
        for c, ids in held.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ids), c, np.int32)), pa.array(ids)], ["cell", "id"])

    rows = feed.select("id", "cell").where(F.col("cell").isin([int(c) for c in np.flatnonzero(most)])).mapInArrow(kernel, "cell int, id long")
    rows = rows.withColumn("n", F.row_number().over(Window.partitionBy("cell").orderBy("id")))
    wanted = _local(spark, takes, "q long, cell int, take long")
    return rows.join(F.broadcast(wanted), "cell").where("n <= take").select("q", "id")


def _coded_seeds(index: LadderIndex, prep: kernels.Prepared, size: int, feed: DataFrame) -> DataFrame:
    """Pairs (q, id): the points whose codes of the first rung lie nearest to each plane."""
    shared = index.rows.sparkSession.sparkContext.broadcast((index.params, prep))

    def kernel(batches):
        params, prep_ = shared.value
        q = len(prep_.b)
        best = BestK(q, size)
        for batch in batches:
            for at in range(0, batch.num_rows, 8192):
                columns = arrays(batch.slice(at, 8192), params)
                n, total = len(columns["id"]), 0.0
                for j in range(columns["q1"].shape[1]):
                    total = total + prep_.luts[0][j][columns["q1"][:, j]]
                gap = np.abs(prep_.dots[columns["cell"]] + columns["gain1"].astype(np.float64)[:, None] * total - prep_.b)
                edge = np.partition(gap, size - 1, axis=0)[size - 1] if n > size else np.full(q, np.inf)
                rows, queries = np.nonzero(gap <= edge)  # ties at the edge stay in
                best.add(queries, columns["id"][rows], gap[rows, queries])
        yield pa.RecordBatch.from_arrays([pa.array(best.query), pa.array(best.id), pa.array(best.dist)], ["q", "id", "gap"])

    found = feed.select("id", "cell", "q1", "gain1").mapInArrow(kernel, "q long, id long, gap double")
    return found.withColumn("n", F.row_number().over(Window.partitionBy("q").orderBy("gap", "id"))).where(F.col("n") <= size).select("q", "id")


def _seed(index: LadderIndex, prep: kernels.Prepared, search: SearchParams, feed: DataFrame, allowed: np.ndarray | None = None) -> tuple[np.ndarray, DataFrame]:
    """The k nearest of each plane's promising points, and the k-th of them as the cut. Raw vectors are read for the seeds alone."""
    spark, k = index.rows.sparkSession, search.k
    pairs = _coded_seeds(index, prep, search.seed_size, feed) if search.seed_rung else _listed_seeds(index, prep, search.seed_size, feed, allowed)
    near = _measured(index, prep, _asked(pairs), search.seed_size * len(prep.b), k).withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("dist", "id"))).where(F.col("rank") <= k)
    rows = near.select("query_id", "id", "dist", "rank").collect()  # k rows a plane
    w, place = np.full(len(prep.b), np.inf), {int(x): i for i, x in enumerate(prep.ids)}
    for r in rows:
        if r["rank"] == k:
            w[place[r["query_id"]]] = r["dist"]
    return w, _local(spark, [(r["query_id"], r["id"], r["dist"]) for r in rows], "query_id long, id long, dist double")


def _allowed(index: LadderIndex, prep: kernels.Prepared, search: SearchParams, w: np.ndarray | None) -> np.ndarray | None:
    """[cells, Q]: which lists each plane is fed; None for all."""
    if search.probe == "all":
        return None
    table = index.cell_table()
    gap = np.abs(prep.dots - prep.b)
    radius, n = np.zeros(len(gap)), np.zeros(len(gap))
    for r in table:
        radius[r["cell"]], n[r["cell"]] = r["radius"], r["n"]
    if isinstance(search.probe, CellProbe):
        order = np.argsort(gap, axis=0, kind="stable")
        share = np.cumsum(n[order], 0) - n[order]
        out = np.zeros(gap.shape, bool)
        np.put_along_axis(out, order, share < search.probe.fraction * n.sum(), 0)
        return out
    if search.probe != "safe":
        raise ValueError(f"unknown probe {search.probe!r}")
    guard = 1e-6 * (np.abs(prep.b) + radius[:, None] + 1)
    return np.ones(gap.shape, bool) if w is None else gap - radius[:, None] <= w + guard


def _fed(rows: DataFrame, allowed: np.ndarray | None) -> DataFrame:
    """Lists that no plane needs are left out by a filter on the clustered column."""
    if allowed is None or allowed.all(1).all():
        return rows
    return rows.where(F.col("cell").isin([int(c) for c in np.flatnonzero(allowed.any(1))]))


def _climbed(index: LadderIndex, prep: kernels.Prepared, search: SearchParams, w: np.ndarray, feed: DataFrame, allowed: np.ndarray | None) -> DataFrame:
    """One narrow pass: k measured candidates a plane and counters from each task."""
    spark = index.rows.sparkSession
    shared = spark.sparkContext.broadcast((_without_books(index), prep, w, allowed))
    local = search.cut == "task_local"

    def kernel(batches):
        model_, prep_, w_, allowed_ = shared.value
        q = len(prep_.b)
        best, totals, cut = BestK(q, search.k), {}, w_.copy()
        for batch in batches:
            for at in range(0, batch.num_rows, 4096):
                columns = arrays(batch.slice(at, 4096), model_.params)
                rows, queries, _, counters = kernels.climb(model_, prep_, search, columns, cut, allowed_, edges := {})
                _add(totals, counters, edges)
                if 16 * len(rows) > len(columns["id"]) * q:  # many candidates: one matrix product beats gathering their rows
                    dist = np.abs(columns["vec"] @ prep_.u.T - prep_.b)[rows, queries]
                else:
                    dist = np.abs((columns["vec"][rows] * prep_.u[queries]).sum(1) - prep_.b[queries])
                best.add(queries, columns["id"][rows], dist)
                if local:
                    cut = np.minimum(cut, best.cut())
        n = len(best.query)
        yield pa.RecordBatch.from_arrays([pa.array(["r"] * n, pa.string()), pa.array(prep_.ids[best.query]), pa.array(best.id), pa.array(best.dist), *_no_counts(n)], _names(_CLIMB))
        for columns in _counts(totals, q):
            yield pa.RecordBatch.from_arrays([pa.array(["c"] * q), pa.array(prep_.ids), pa.nulls(q, pa.int64()), pa.nulls(q, pa.float64()), *columns], _names(_CLIMB))

    return _fed(feed, allowed).select(*_wanted(index, search), "vec").mapInArrow(kernel, _CLIMB)


def _names(schema: str) -> list[str]:
    return [x.split()[0] for x in schema.split(", ")]


def _wanted(index: LadderIndex, search: SearchParams) -> list[str]:
    """Columns that a mode reads: approx needs the sign words of the last rung only."""
    last = min(search.stop_rung or index.params.levels, index.params.levels)
    hashes = range(last, last + 1) if search.mode in ("approx", "exact") and search.policy == "terminal" else range(1, last + 1)
    return rung_columns(range(1, last + 1), hashes)


def ladder_search(index: LadderIndex, planes: DataFrame, k: int = 10, **options) -> SearchResult:
    """The k nearest points of each plane, with counters of every rung and what the parameters promise.

    Options are those of ``SearchParams``. Every cut in use is the k-th distance of points really measured, hence never below
    the true one.
    """
    search = SearchParams(k=k, **options)
    spark = index.rows.sparkSession
    ids, u, b = collected(planes)
    promise = kernels.guarantee(index.model, search)
    if not len(ids):
        return SearchResult(spark.createDataFrame([], TOPK), spark.createDataFrame([], f"query_id long, {_COUNTED}"), promise, {})
    if len(u) and u.shape[1] != index.model.d:
        raise ValueError(f"planes of {u.shape[1]} dimensions for points of {index.model.d}")
    each = max(1, int(TABLE_BYTES // (8 * sum(book.shape[0] * book.shape[1] for book in index.model.books))))
    parts = [_block(index, kernels.prepare(index.model, ids[a : a + each], u[a : a + each], b[a : a + each]), search) for a in range(0, len(ids), each)]
    topk, counters, cut = parts[0]
    for t, c, more in parts[1:]:
        topk, counters, cut = topk.unionByName(t), counters.unionByName(c), cut | more
    return SearchResult(topk, counters, promise, cut)


def _block(index: LadderIndex, prep: kernels.Prepared, search: SearchParams):
    before = _allowed(index, prep, search, None)
    w, seeds = _seed(index, prep, search, _fed(index.rows, before), before)
    allowed = _allowed(index, prep, search, w)
    if search.form in ("staged", "refine"):
        found, counted = (_staged if search.form == "staged" else _refined)(index, prep, search, w, allowed)
    elif search.cut == "waves":
        found, counted = _waves(index, prep, search, w, allowed)
    else:
        climbed = settled(_climbed(index, prep, search, w, index.rows, allowed), "climbed")
        found = climbed.where("kind = 'r'").select("query_id", "id", "dist")
        counted = climbed.where("kind = 'c'")
    counters = counted.groupBy("query_id", "rung").agg(*[F.sum(c).alias(c) for c in COUNTERS], F.min("floor").alias("floor"), F.max("loss").alias("loss"))
    more = found.join(F.broadcast(seeds.select("query_id", "id")), ["query_id", "id"], "left_anti")  # k rows a plane at most
    return ranked(more.unionByName(seeds), search.k), counters, dict(zip(prep.ids.tolist(), w.tolist(), strict=True))


def _waves(index: LadderIndex, prep: kernels.Prepared, search: SearchParams, w: np.ndarray, allowed: np.ndarray | None):
    """Lists in groups, nearest to any plane first; the cut is tightened between the groups."""
    order = np.argsort(np.abs(prep.dots - prep.b).min(1), kind="stable")
    spark, rows, counted, cut = index.rows.sparkSession, [], None, w.copy()
    place = {int(i): n for n, i in enumerate(prep.ids)}
    best = BestK(len(prep.b), search.k)
    for group in np.array_split(order, min(search.waves, len(order))):
        feed = index.rows.where(F.col("cell").isin([int(c) for c in group]))
        out = _climbed(index, prep, search, cut, feed, allowed).toArrow()  # k rows a plane and task, and counters
        found = out.filter(pa.compute.equal(out["kind"], "r"))
        queries = np.array([place[i] for i in found["query_id"].to_pylist()], np.int64)
        best.add(queries, found["id"].to_numpy().astype(np.int64), found["dist"].to_numpy().astype(float))
        cut = np.minimum(cut, best.cut())
        rows += [r for r in out.filter(pa.compute.equal(out["kind"], "c")).select(["query_id", *_names(_COUNTED)]).to_pylist()]
    counted = spark.createDataFrame([tuple(r.values()) for r in rows], f"query_id long, {_COUNTED}")
    found = spark.createDataFrame([(int(prep.ids[q]), int(i), float(d)) for q, i, d in zip(best.query, best.id, best.dist, strict=True)], "query_id long, id long, dist double")
    return found, counted


def _measured(index: LadderIndex, prep: kernels.Prepared, asked: DataFrame, number: int, k: int) -> DataFrame:
    """Exact distances of points (id, asked: planes by place), ``number`` pairs at most; a task hands on k a plane.

    A vector is read once and goes once with all planes that ask for it; few pairs go to where vectors are, many meet by a shuffle."""
    shared = index.rows.sparkSession.sparkContext.broadcast(prep)

    def measure(batches):
        prep_ = shared.value
        best = BestK(len(prep_.b), k)
        for batch in batches:
            for at in range(0, batch.num_rows, 4096):
                own, lists, x = (batch.column(i).slice(at, 4096) for i in range(3))
                own, q, x = own.to_numpy(), lists.flatten().to_numpy(), matrix(x)
                rows = np.repeat(np.arange(len(own)), np.diff(lists.offsets.to_numpy()))
                if 16 * len(q) > len(own) * len(prep_.b):  # many planes a point: one matrix product beats gathering rows
                    dist = np.abs(x @ prep_.u.T - prep_.b)[rows, q]
                else:
                    dist = np.abs((x[rows] * prep_.u[q]).sum(1) - prep_.b[q])
                best.add(q, own[rows], dist)
        yield pa.RecordBatch.from_arrays([pa.array(prep_.ids[best.query]), pa.array(best.id), pa.array(best.dist)], ["query_id", "id", "dist"])

    asked = asked.select("id", "asked")
    asked = F.broadcast(asked) if number <= BROADCAST_PAIRS else asked.hint("shuffle_hash")
    return index.rows.select("id", "vec").join(asked, "id").select("id", "asked", "vec").mapInArrow(measure, "query_id long, id long, dist double")


def _asked(pairs: DataFrame) -> DataFrame:
    """Pairs (q, id) by point: as many as there are planes at most."""
    return pairs.groupBy("id").agg(F.collect_list("q").alias("asked"))


def _named(index: LadderIndex, prep: kernels.Prepared, rows: DataFrame) -> DataFrame:
    """Counter rows with the planes' ids."""
    names = _local(index.rows.sparkSession, [(i, int(x)) for i, x in enumerate(prep.ids)], "q long, query_id long")
    return rows.join(F.broadcast(names), "q").drop("q", "id")


def _without_books(index: LadderIndex) -> kernels.Model:
    """What climbing needs of the model: its parameters."""
    return replace(index.model, books=[], centroids=index.model.centroids[:1], planes=index.model.planes[:, :, :0])


def _refined(index: LadderIndex, prep: kernels.Prepared, search: SearchParams, w: np.ndarray, allowed: np.ndarray | None):
    """All rungs in one pass over the codes, without raw vectors, written once; these are joined for the candidates alone."""
    shared = index.rows.sparkSession.sparkContext.broadcast((_without_books(index), prep, w, allowed))

    def kernel(batches):
        model_, prep_, w_, allowed_ = shared.value
        q, totals = len(prep_.b), {}
        for batch in batches:
            for at in range(0, batch.num_rows, 4096):
                columns = arrays(batch.slice(at, 4096), model_.params)
                rows, queries, _, counters = kernels.climb(model_, prep_, search, columns, w_, allowed_, edges := {})
                _add(totals, counters, edges)
                if len(rows):
                    order = np.argsort(rows, kind="stable")
                    points, first = np.unique(rows[order], return_index=True)
                    lists = pa.ListArray.from_arrays(pa.array(np.append(first, len(rows)), pa.int32()), pa.array(queries[order]))
                    yield pa.RecordBatch.from_arrays([pa.nulls(len(points), pa.int64()), pa.array(columns["id"][points]), lists, *_no_counts(len(points))], _names(_FOUND))
        for columns in _counts(totals, q):
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(q)), pa.nulls(q, pa.int64()), pa.nulls(q, pa.list_(pa.int64())), *columns], _names(_FOUND))

    out, number = settled_counted(_fed(index.rows, allowed).select(*_wanted(index, search)).mapInArrow(kernel, _FOUND), "climbed", F.when(F.col("asked").isNull(), 0).otherwise(F.size("asked")))
    return _measured(index, prep, out.where("rung is null"), number, search.k), _named(index, prep, out.where("rung is not null").drop("asked"))


def _staged(index: LadderIndex, prep: kernels.Prepared, search: SearchParams, w: np.ndarray, allowed: np.ndarray | None):
    """One Spark stage for each rung, which reads that rung's columns only; pairs still alive are the join's other side.

    Meant for sets whose later rungs are read for few points: the pairs alive shrink from rung to rung. Each stage is written
    once: the next one, the candidates and the counters read it.
    """
    levels = min(search.stop_rung or index.params.levels, index.params.levels)
    shared = index.rows.sparkSession.sparkContext.broadcast((_without_books(index), prep, w, allowed))
    out_schema = f"kind string, q long, id long, a double, {_COUNTED}"
    alive, number, found, counted = None, 0, [], []
    for level in range(1, levels + 1):
        hashes = [f"h{level}"] if search.mode == "recall" or search.policy == "every_rung" or level == levels else []
        rows = _fed(index.rows, allowed).select("id", "cell", "rho0", f"q{level}", f"gain{level}", f"rho{level}", *hashes)
        if alive is not None:
            rows = rows.join(F.broadcast(alive) if number <= BROADCAST_PAIRS else alive, "id")

        def kernel(batches, level=level, final=level == levels):
            model_, prep_, w_, allowed_ = shared.value
            q, totals = len(prep_.b), {}
            for batch in batches:
                for at in range(0, batch.num_rows, 8192):
                    part = arrays(batch.slice(at, 8192), model_.params)
                    r, qs, a, keep, count, edges = kernels.climb_rung(model_, prep_, search, part, w_, allowed_, level, final)
                    _add(totals, {level: count}, {level: edges})
                    yield pa.RecordBatch.from_arrays([pa.array(np.where(keep, "n", "r"), pa.string()), pa.array(qs), pa.array(part["id"][r]), pa.array(a), *_no_counts(len(r))], _names(out_schema))
            for columns in _counts(totals, q):
                yield pa.RecordBatch.from_arrays([pa.array(["c"] * q), pa.array(np.arange(q)), pa.nulls(q, pa.int64()), pa.nulls(q, pa.float64()), *columns], _names(out_schema))

        out, number = settled_counted(rows.mapInArrow(kernel, out_schema), f"rung{level}", F.when(F.col("kind") == "n", 1).otherwise(0))
        counted.append(out.where("kind = 'c'").drop("kind", "a"))
        found.append(out.where("kind = 'r'").select("q", "id"))
        alive = out.where("kind = 'n'").select("id", "q", "a")

    hits, counts = found[0], counted[0]
    for more, count in zip(found[1:], counted[1:], strict=True):
        hits, counts = hits.unionByName(more), counts.unionByName(count)
    return _measured(index, prep, _asked(hits), hits.count(), search.k), _named(index, prep, counts)


def explain(index: LadderIndex, planes: DataFrame, **options) -> dict:
    """Before running: lists that would be fed, predicted pass probability, bytes to read, and the promise."""
    from hyperladder.functions.theory import pass_prob

    search = SearchParams(**options)
    ids, u, b = collected(planes)
    prep = kernels.prepare(index.model, ids, u, b)
    allowed = _allowed(index, prep, search, None)
    l0 = kernels.tolerances(index.model, search)
    return {
        "planes": len(ids), "lists_fed": int(allowed.any(1).sum()) if allowed is not None else len(index.model.centroids), "columns": _wanted(index, search),
        "predicted_pass": pass_prob(index.model.d, index.params.bits, min(l0, index.params.bits), search.delta) if index.model.d > 2 else None, "guarantee": kernels.guarantee(index.model, search),
    }

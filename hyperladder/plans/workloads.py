"""The experiments, re-expressed on the given tables. Each returns one row per set, method and setting.

Vector sets stand in for the published ones and are far smaller, so trends count here, not absolute times. 100 planes are asked at
once; indexes are built outside the clock; the first setting of each method runs once before it is timed. ``SHORT`` grids keep a
query below a minute or so on small tables; ``PUBLISHED`` has all settings that the reference names:
``python -m hyperladder.plans.workloads FOLDER NAME`` runs one experiment with them. Sets of seeds and of reranked candidates are
given as shares of the points, as they hold thousandths of a set there, and literally where a set has as many points.
"""

from __future__ import annotations

import sys
import time
from dataclasses import asdict, dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hyperladder.functions import theory
from hyperladder.operators import baselines, metrics
from hyperladder.operators.baselines import LiftIndex, LiftParams
from hyperladder.operators.index import LadderIndex
from hyperladder.operators.params import CellProbe, IndexParams
from hyperladder.operators.scan import linear_scan, matrix
from hyperladder.operators.search import ladder_search
from hyperladder.plans.queries import built, vector_set
from hyperladder.sources import planes
from hyperladder.sources.scratch import scratch

RUN = "set string, method string, setting string, k int, recall double, ms_per_plane double"
#: From this number of points on the published index parameters are in place.
LARGE = 100_000


@dataclass(frozen=True)
class Grid:
    """Settings of the rivals and of the ladder, and the planes asked at once."""

    planes: int = 100
    bits: tuple = (2, 6)
    tables: tuple = (8, 64)
    factors: tuple = (4,)
    factor_bits: tuple = (4,)
    hashes: tuple = (64,)
    coordinates: tuple = (4,)
    least: tuple = (2,)
    shares: tuple = (0.05, 0.2)  # of all points that lift competitors measure
    deltas: tuple = (0.2, 0.3, 0.4, 0.5)
    unit_sets: tuple = ("emb", "doc_hash_unit")
    raw_sets: tuple = ("doc_hash", "cust_taste")
    sets: tuple = ("emb", "doc_hash")
    growth: tuple = (1, 5, 50)
    seeds: tuple = (0.05, 0.1, 0.25)


SHORT = Grid()
PUBLISHED = Grid(sets=("emb", "doc_hash_unit", "doc_hash", "cust_taste"), unit_sets=("emb", "doc_hash_unit", "cust_taste_unit"), bits=(2, 4, 6, 8, 10), tables=(8, 16, 32, 64, 128, 256), factors=(4, 8, 16), factor_bits=(2, 4, 6, 8, 10), hashes=(8, 16, 32, 64, 128, 256), coordinates=(1, 2, 4, 8), least=(2, 4, 6, 8, 10), shares=(0.05, 0.1, 0.2, 0.4), growth=(1, 5, 50, 500), raw_sets=("doc_hash", "cust_taste", "line_num"))


class Bench:
    """A vector set with its planes, its true neighbours, and how to run and rate a method on it."""

    def __init__(self, spark: SparkSession, sf_dir: str, kind: str = "emb", k: int = 10, queries: int = 100, params: IndexParams | None = None, df: DataFrame | None = None):
        self.spark, self.sf_dir, self.kind, self.k, self.queries = spark, sf_dir, kind, k, queries
        path = scratch(spark, f"set-{kind}")
        (vector_set(spark, sf_dir, kind) if df is None else df).write.parquet(path)
        self.df = spark.read.parquet(path)
        self.n = self.df.count()
        self.d = self.df.select(F.size("vec")).first()[0]
        self.params = params or (IndexParams.paper() if self.n >= LARGE else IndexParams.small())
        self.planes = planes.random_planes(self.df, self.d, queries)
        self.warm: set[str] = set()
        self.lifts: dict[tuple, LiftIndex] = {}
        self.ask(k)

    def ask(self, k: int) -> Bench:
        """The same set and planes, for ``k`` neighbours."""
        self.k, truth = k, scratch(self.spark, "truth")
        linear_scan(self.df, self.planes, k).write.parquet(truth)
        self.truth = self.spark.read.parquet(truth)
        return self

    @property
    def seeds(self) -> int:
        return max(3 * self.k, self.n // 100)

    def index(self, **changes) -> LadderIndex:
        return built(self.spark, self.sf_dir, replace(self.params, **changes), self.kind, self.df)

    def lift(self, far: bool, vectors: bool = True, **changes) -> LiftIndex:
        """An index of a lift competitor, built once for a set and its parameters."""
        key = (far, vectors, LiftParams(**changes))
        if key not in self.lifts:
            self.lifts[key] = LiftIndex(self.df, scratch(self.spark, "lift"), LiftParams(**changes), far, vectors)
        return self.lifts[key]

    def rate(self, method: str, setting: str, run) -> tuple:
        """One row of RUN; the result is written, so that it runs once."""
        path = scratch(self.spark, "run")
        _, seconds = metrics.timed(lambda: run().write.mode("overwrite").parquet(path), warm=int(method not in self.warm))
        self.warm.add(method)
        return self.kind, method, setting, self.k, float(metrics.recall(self.spark.read.parquet(path), self.truth).first()["recall"]), 1000 * seconds / self.queries

    def ladder(self, index: LadderIndex | None = None, **options):
        index = index or self.index()
        return lambda: ladder_search(index, self.planes, self.k, **{"seed_size": self.seeds, **options}).topk

    def rows(self, rows: list[tuple]) -> DataFrame:
        return self.spark.createDataFrame(rows, RUN)


def index_cost(spark, sf_dir, grid: Grid = SHORT):
    """Size and time of the index, and of the lift competitors' with as many hash functions: bytes of the files, seconds of the builds."""
    rows = []
    for kind in ("emb", "emb_mix", "doc_hash", "cust_taste"):
        b = Bench(spark, sf_dir, kind, queries=2)
        index = LadderIndex.build(b.df, b.params).materialized(scratch(spark, "index"))
        held = index.bytes_on_disk()
        rows.append((kind, "ladder", b.n, float(index.stats["train_s"]), float(index.stats["encode_s"]), held["total"], held["total"] - held["vec"]))
        for name, far in (("nn_lift_hash", False), ("fn_lift_hash", True)):
            lift = b.lift(far, vectors=False, hashes=256)
            rows.append((kind, name, b.n, 0.0, float(lift.stats["index_s"]), lift.bytes_on_disk() + held["vec"], lift.bytes_on_disk()))
    return spark.createDataFrame(rows, "set string, method string, points long, train_s double, index_s double, bytes long, bytes_without_vectors long")


def _ladder_runs(b: Bench, grid: Grid) -> list[tuple]:
    index = b.index()
    return [b.rate("ladder", f"delta={d}", b.ladder(index, mode="approx", delta=d)) for d in grid.deltas]


def _product_runs(b: Bench, grid: Grid) -> list[tuple]:
    rows = [b.rate("bilinear_hash", f"bits={k},tables={t}", lambda k=k, t=t: baselines.bilinear_hash(b.df, b.planes, b.k, k, t)) for k in grid.bits for t in grid.tables]
    return rows + [b.rate("multilinear_hash", f"factors={f},bits={k},tables={t}", lambda f=f, k=k, t=t: baselines.multilinear_hash(b.df, b.planes, b.k, k, t, f)) for f in grid.factors for k in grid.factor_bits for t in grid.tables]


def _lift_runs(b: Bench, grid: Grid, far: bool) -> list[tuple]:
    """Each index is built once; the number of collisions asked for and of candidates measured are settings of a search."""
    name, rows = "fn_lift_hash" if far else "nn_lift_hash", []
    for h in grid.hashes:
        for c in grid.coordinates:
            lift = b.lift(far, hashes=h, coordinates=c)
            for t in grid.least if far else (1,):
                for share in grid.shares:
                    lift.params = replace(lift.params, least=t)
                    setting = f"hashes={h},coordinates={c}d,least={t},measured={share}"
                    rows.append(b.rate(name, setting, lambda lift=lift, share=share: lift.search(b.planes, b.k, max(b.k, int(share * b.n)))))
    return rows


def approx_on_unit_norms(spark, sf_dir, grid: Grid = SHORT):
    """Approximate mode against all four hash competitors on points of one norm."""
    rows = []
    for kind in grid.unit_sets:
        b = Bench(spark, sf_dir, kind, queries=grid.planes)
        rows += _ladder_runs(b, grid) + _product_runs(b, grid) + _lift_runs(b, grid, True) + _lift_runs(b, grid, False)
    b.ask(100)
    return b.rows(rows + _ladder_runs(b, grid))


def approx_on_raw_norms(spark, sf_dir, grid: Grid = SHORT):
    """The same on points of very different norms, where the product hashes do not apply."""
    rows = []
    for kind in grid.raw_sets:
        b = Bench(spark, sf_dir, kind, queries=grid.planes)
        rows += _lift_runs(b, grid, False)
        for k in (10, 100):
            b.ask(k)
            rows += _ladder_runs(b, grid) + _lift_runs(b, grid, True)
    return b.rows(rows)


def recall_mode(spark, sf_dir, grid: Grid = SHORT):
    """Recall mode against the furthest-lift hash, k = 10 and 100, on unit and raw norms."""
    rows = []
    for kind in grid.sets:
        b = Bench(spark, sf_dir, kind, queries=grid.planes)
        lift, index = b.lift(True, hashes=64), b.index()
        for k in (10, 100):
            b.ask(k)
            rows.append(b.rate("ladder", "delta=0.5,l0=3", b.ladder(index, mode="recall", delta=0.5, l0=3)))
            rows += [b.rate("fn_lift_hash", f"hashes=64,measured={x}", lambda x=x: lift.search(b.planes, b.k, max(b.k, int(x * b.n)))) for x in grid.shares]
    return b.rows(rows)


def levels_effect(spark, sf_dir, grid: Grid = SHORT):
    """Shares of points that enter and pass on each number of rungs, k = 100, with all lists fed and with the nearest sixth alone; recall and the two coefficients."""
    rows = []
    for kind in grid.sets:
        b = Bench(spark, sf_dir, kind, k=100, queries=grid.planes)
        for levels in (1, 2, 3, 4):
            index = b.index().truncated(levels)
            for fed, probe in (("all", "all"), ("0.16", CellProbe(0.16))):
                found = ladder_search(index, b.planes, b.k, mode="approx", delta=0.4, seed_size=b.seeds, probe=probe)
                found.counters = spark.createDataFrame(found.counters.collect(), found.counters.schema)  # a row for each plane and rung
                share = found.ratios(b.n, levels).orderBy(F.desc("rung")).first()
                a = metrics.alpha(found.counters, b.n, levels, b.queries).first()[0]
                be = metrics.beta(found.counters, b.n, b.queries).first()
                rows.append((kind, fed, levels, float(share["enter_share"] * 100), float(share["passed_share"] * 100), float(metrics.recall(found.topk, b.truth).first()["recall"]), float(a), float(be["passed"]), float(be["measured"])))
    return spark.createDataFrame(rows, "set string, fed string, levels int, processing_ratio double, passing_ratio double, recall double, alpha double, beta_passed double, beta_measured double")


def against_flat_codes(spark, sf_dir, grid: Grid = SHORT):
    """The ladder against quantizers of 16 and 32 sub-codebooks with reranking of a share of the points and of a thousand, k = 100."""
    rows = []
    for kind in ("emb", "doc_hash_unit"):
        b = Bench(spark, sf_dir, kind, k=100, queries=grid.planes)
        counts = sorted({max(2 * b.k, b.n // 10), min(1000, b.n)})
        rows.append(b.rate("ladder", "delta=0.4", b.ladder(mode="approx", delta=0.4)))
        for m in (16, 32):
            flat = b.index(levels=1, sub=m)
            rows += [b.rate(f"flat_code_{m}", f"rerank={c}", lambda c=c, flat=flat: baselines.flat_code_rerank(flat, b.planes, b.k, c)) for c in counts]
    return b.rows(rows)


def against_fixed_rung(spark, sf_dir, grid: Grid = SHORT):
    """The ladder against one terminal rung for all points, over ratio caps."""
    rows = []
    for kind in grid.sets:
        b = Bench(spark, sf_dir, kind, queries=grid.planes)
        index = b.index()
        for delta in (0.2, 0.4):
            rows.append(b.rate("ladder", f"delta={delta}", b.ladder(index, mode="approx", delta=delta)))
            rows += [b.rate(f"fixed_rung_{r}", f"delta={delta}", lambda r=r, delta=delta: baselines.fixed_rung_hash(index, b.planes, b.k, r, delta=delta, seed_size=b.seeds).topk) for r in (1, 2, 3, 4)]
    return b.rows(rows)


def plain_scheme(spark, sf_dir, grid: Grid = SHORT):
    """One rung only, as in the theory."""
    b = Bench(spark, sf_dir, "emb", queries=grid.planes)
    return b.rows([b.rate("plain_residual_hash", f"epsilon={e}", b.ladder(b.index().truncated(1), mode="recall", epsilon=e)) for e in (0.1, 0.5)])


def delta_approx(spark, sf_dir, grid: Grid = SHORT):
    """Observed share of tests passed against the predicted one, by ratio cap; dimensions and tolerances vary."""
    rows = []
    for kind, l0 in (("emb", 3), ("emb", 5), ("doc_hash_unit", 3)):
        b = Bench(spark, sf_dir, kind, queries=grid.planes)
        for delta in (0.1, 0.2, 0.3, 0.4, 0.5, 0.7):
            found = ladder_search(b.index(), b.planes, b.k, mode="approx", delta=delta, l0=l0, seed_size=b.seeds)
            total = found.counters.agg(F.sum("tested").alias("t"), F.sum("passed").alias("p")).first()
            rows.append((kind, b.d, l0, delta, float(metrics.recall(found.topk, b.truth).first()["recall"]), float(total["p"] / max(1, total["t"])), theory.pass_prob(b.d, 64, l0, delta), theory.pass_prob(b.d, 64, l0, delta, limit=True)))
    return spark.createDataFrame(rows, "set string, d int, l0 int, delta double, recall double, observed double, predicted double, predicted_limit double")


def delta_recall(spark, sf_dir, grid: Grid = SHORT):
    rows = []
    for kind in grid.sets:
        b = Bench(spark, sf_dir, kind, k=100, queries=grid.planes)
        index = b.index()
        rows += [b.rate("ladder", f"delta={d},l0={l0}", b.ladder(index, mode="recall", delta=d, l0=l0)) for l0 in (3, 5) for d in (0.1, 0.3, 0.5, 0.7, 0.9)]
    return b.rows(rows)


def tolerance_effect(spark, sf_dir, grid: Grid = SHORT):
    rows = []
    for kind in grid.sets:
        b = Bench(spark, sf_dir, kind, k=100, queries=grid.planes)
        index = b.index()
        rows += [b.rate("ladder", f"l0={x}", b.ladder(index, mode="recall", delta=0.5, l0=x)) for x in (1, 3, 5, 7)]
    return b.rows(rows)


def seed_effect(spark, sf_dir, grid: Grid = SHORT):
    """Sizes of the seed set, as shares of the points and literally where there are as many; from the lists and from codes."""
    rows = []
    for kind in grid.sets:
        b = Bench(spark, sf_dir, kind, k=100, queries=grid.planes)
        index, sizes = b.index(), sorted({max(b.k, int(x * b.n)) for x in grid.seeds} | {x for x in (1000, 2000, 5000) if x < b.n})
        rows += [b.rate("ladder", f"seeds={x},rung={r}", b.ladder(index, mode="approx", delta=0.4, l0=3, seed_size=x, seed_rung=r)) for r in (0, 1) for x in sizes]
    return b.rows(rows)


def cell_probe_effect(spark, sf_dir, grid: Grid = SHORT):
    """Feeding only the nearest lists: recall by the share of points fed."""
    rows = []
    for kind in ("emb", "cust_taste"):
        b = Bench(spark, sf_dir, kind, queries=grid.planes)
        index = b.index()
        rows += [b.rate("ladder", f"fed={x}", b.ladder(index, mode="approx", delta=0.4, probe=CellProbe(x))) for x in (0.05, 0.16, 0.5, 1.0)]
    return b.rows(rows)


def growth(spark, sf_dir, grid: Grid = SHORT):
    """Bytes on disk, training, encoding and query time as the set grows."""
    from hyperladder.sources import vectors

    rows = []
    for times in grid.growth:
        b = Bench(spark, sf_dir, f"emb_mix_{times}", queries=grid.planes, df=vectors.emb_mix(spark, sf_dir, times), params=IndexParams.paper(levels=2) if grid is PUBLISHED else IndexParams.small(levels=2, words=32))
        index = LadderIndex.build(b.df, b.params).materialized(scratch(spark, "index"))
        held = index.bytes_on_disk()
        run = b.rate("ladder", "", b.ladder(index, mode="approx", delta=0.4))
        scan = b.rate("linear_scan", "", lambda b=b: linear_scan(b.df, b.planes, b.k))
        rows.append((times, b.n, held["total"] - held["vec"], held["total"], float(index.stats["train_s"]), float(index.stats["encode_s"]), run[4], run[5], scan[5]))
    return spark.createDataFrame(rows, "times int, points long, code_bytes long, total_bytes long, train_s double, encode_s double, recall double, ladder_ms double, scan_ms double")


def speedup_at_equal_recall(spark, sf_dir, grid: Grid = SHORT):
    """Times of the rivals over that of the ladder at a recall of 50, 80 and 90 %, where a setting of both reaches it."""
    runs = approx_on_unit_norms(spark, sf_dir, replace(grid, unit_sets=("emb",))).where("k = 10").select("method", F.col("ms_per_plane").alias("time"), "recall")
    path = scratch(spark, "runs")
    runs.write.parquet(path)
    runs, out = spark.read.parquet(path), None
    for target in (50.0, 80.0, 90.0):
        for rival in ("bilinear_hash", "multilinear_hash", "nn_lift_hash", "fn_lift_hash"):
            row = metrics.speedup(runs, "ladder", rival, target).select(F.lit(rival).alias("rival"), F.lit(target).alias("recall"), "speedup")
            out = row if out is None else out.unionByName(row)
    return out


def parameters(spark, sf_dir, grid: Grid = SHORT):
    """The published parameters of an index, by name, beside those that the size of the embeddings asks for here."""
    n, d = vector_set(spark, sf_dir, "emb").agg(F.count(F.lit(1)), F.max(F.size("vec"))).first()
    used = asdict(IndexParams.paper() if n >= LARGE else IndexParams.small()) | {"points": n, "dimensions": d}
    published = asdict(IndexParams.paper())
    return spark.createDataFrame([(k, str(published[k]) if k in published else None, str(v)) for k, v in used.items()], "parameter string, value string, used string")


def miss_by_rank(spark, sf_dir, grid: Grid = SHORT):
    """Share of true neighbours missed in recall mode at a real error of 0.1, by rank: at most that, up to chance."""
    b = Bench(spark, sf_dir, "emb", queries=grid.planes)
    return metrics.miss_rate(ladder_search(b.index(), b.planes, b.k, mode="recall", epsilon=0.1, delta=0.5, seed_size=b.seeds).topk, b.truth).withColumn("promised", F.lit(0.1))


def ratio_by_rank(spark, sf_dir, grid: Grid = SHORT):
    b = Bench(spark, sf_dir, "emb")
    found = metrics.ratio(ladder_search(b.index(), b.planes, b.k, mode="approx", delta=0.3, seed_size=b.seeds).topk, b.truth)
    return found.groupBy("rank").agg(F.avg("ratio").alias("mean_ratio"), F.max("ratio").alias("worst_ratio"))


def frontier(spark, sf_dir, grid: Grid = SHORT):
    """Best recall for the time spent, by method."""
    runs = approx_on_unit_norms(spark, sf_dir, replace(grid, unit_sets=("emb",))).where("k = 10")
    return metrics.frontier(runs.select("method", F.col("ms_per_plane").alias("time"), "recall"))


def guarantees(spark, sf_dir, grid: Grid = SHORT):
    """What tolerances in use promise, in both readings, and the share of the embeddings whose sign bits fall short by more, against one plane."""
    df, m, tolerances = vector_set(spark, sf_dir, "emb"), 64, (1, 3, 5, 7, 8.5839)
    d = df.agg(F.max(F.size("vec"))).first()[0] or m
    bits, u = planes.random_normals(d, m, 11), planes.random_normals(d, 1, 12)[0]

    def kernel(batches):
        for batch in batches:
            x = matrix(batch.column(0))
            if len(x):
                cosine = np.clip(x @ u / np.maximum(np.linalg.norm(x, axis=1), 1e-300), -1, 1)
                short = m * (1 - np.arccos(cosine) / np.pi) - ((x @ bits.T >= 0) == (bits @ u >= 0)).sum(1)
                yield pa.RecordBatch.from_arrays([pa.array([float(t) for t in tolerances]), pa.array([int((short > t).sum()) for t in tolerances]), pa.array([len(x)] * len(tolerances))], ["l0", "failed", "points"])

    seen = df.select("vec").mapInArrow(kernel, "l0 double, failed long, points long").groupBy("l0").agg((F.sum("failed") / F.sum("points")).alias("share")).collect()
    observed = {r["l0"]: r["share"] for r in seen}
    rows = [(m, float(t), theory.epsilon(m, t), min(1.0, theory.epsilon(m, t, True)), theory.suggest_delta(d, m, t), observed.get(float(t))) for t in tolerances]
    return spark.createDataFrame(rows, "bits int, l0 double, one_sided double, two_sided double, suggested_delta double, observed double")


def active_learning(spark, sf_dir, grid: Grid = SHORT):
    """Three rounds: a plane between the class means of the labelled documents, the documents nearest to it get their labels next."""
    from hyperladder.sources.tables import load
    from hyperladder.sources.vectors import doc_hash, normalized

    path = scratch(spark, "documents")
    normalized(doc_hash(spark, sf_dir, 64)).write.parquet(path)
    docs = spark.read.parquet(path)
    labels = load(spark, sf_dir, "labels").select(F.col("doc_id").alias("id"), F.col("quality").alias("label"))
    pool = docs.join(labels, "id")
    known, out = pool.where("id % 5 = 0"), None
    for turn in range(3):
        plane = planes.class_mean_planes(known, [1])
        asked = linear_scan(pool.join(known.select("id"), "id", "left_anti"), plane, 10).select("id", "dist").withColumn("round", F.lit(turn))
        folder = scratch(spark, "asked")
        asked.write.parquet(folder)
        asked = spark.read.parquet(folder)
        out = asked if out is None else out.unionByName(asked)
        known = known.unionByName(pool.join(asked.select("id"), "id", "left_semi"))
    return out.select("round", "id", F.round("dist", 6).alias("dist"))


def lineitem_ladder(spark, sf_dir, grid: Grid = SHORT):
    """The low-dimensional control: five numbers of each line item, with the exact skip of lists."""
    b = Bench(spark, sf_dir, "line_num", queries=3, params=IndexParams.small(cells=64, levels=2, sub=4))
    return b.rows([b.rate("ladder", "exact,safe", b.ladder(mode="exact", probe="safe")), b.rate("linear_scan", "", lambda: linear_scan(b.df, b.planes, b.k))])


def updates_cost(spark, sf_dir, grid: Grid = SHORT):
    """Microseconds a record to put in half of a set, and the number of points after deleting a twentieth."""
    from hyperladder.streaming.updates import delete, upsert

    b = Bench(spark, sf_dir, "emb", queries=2)
    half = LadderIndex.build(b.df.where("id % 2 = 0"), model=b.index().model)
    began = time.perf_counter()
    whole = upsert(half, b.df.where("id % 2 = 1")).materialized(scratch(spark, "updated"))
    seconds = time.perf_counter() - began
    left = delete(whole, b.df.where("id % 20 = 0").select("id")).rows.count()
    return spark.createDataFrame([(b.n, seconds * 1e6 / max(1, b.n // 2), left)], "points long, microseconds double, left long")


EXPERIMENTS = (
    index_cost, approx_on_unit_norms, approx_on_raw_norms, recall_mode, levels_effect, against_flat_codes, against_fixed_rung, plain_scheme, delta_approx, delta_recall, tolerance_effect, seed_effect, cell_probe_effect, growth,
    miss_by_rank, ratio_by_rank, frontier, speedup_at_equal_recall, parameters, guarantees, active_learning, lineitem_ladder, updates_cost,
)
QUERIES = {f"workload_{f.__name__}": f for f in EXPERIMENTS}

if __name__ == "__main__":
    session = SparkSession.builder.appName("experiments").getOrCreate()
    QUERIES[f"workload_{sys.argv[2]}"](session, sys.argv[1], PUBLISHED).show(1000, truncate=False)

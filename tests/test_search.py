from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from hyperladder.operators import baselines, metrics
from hyperladder.operators.index import LadderIndex, validate
from hyperladder.operators.params import CellProbe, IndexParams
from hyperladder.operators.scan import linear_scan, linear_scan_sql
from hyperladder.operators.search import explain, ladder_search
from hyperladder.sources import planes, vectors


@pytest.fixture(scope="module")
def emb(spark, sf):
    return vectors.emb(spark, sf).cache()


@pytest.fixture(scope="module")
def index(spark, emb, tmp_path_factory):
    return LadderIndex.build(emb, IndexParams.small(levels=3, sub=8)).materialized(str(tmp_path_factory.mktemp("ix") / "a"))


@pytest.fixture(scope="module")
def asked(emb):
    return planes.random_planes(emb, 64, 6)


@pytest.fixture(scope="module")
def truth(emb, asked):
    return linear_scan(emb, asked, 10).cache()


def dists(df):
    return sorted((r["query_id"], r["rank"], round(r["dist"], 9)) for r in df.collect())


@pytest.mark.parametrize("options", [{}, {"probe": "safe"}, {"cut": "waves"}, {"cut": "task_local"}, {"form": "staged"}, {"form": "refine"}, {"seed_rung": 0}])
def test_lossless_equals_scan(index, asked, truth, options):
    assert dists(ladder_search(index, asked, 10, mode="exact", seed_size=30, **options).topk) == dists(truth)


def test_scan_forms_agree(emb, asked, truth):
    assert dists(linear_scan_sql(emb, asked, 10)) == dists(truth)
    assert dists(linear_scan(emb.repartition(5), asked, 10)) == dists(truth)


def test_modes_and_counters(index, asked, truth, emb):
    n = emb.count()
    packed = ladder_search(index, asked, 10, mode="approx", delta=0.5, seed_size=30)
    for form in ("staged", "refine"):
        other = ladder_search(index, asked, 10, mode="approx", delta=0.5, seed_size=30, form=form)
        assert sorted(map(tuple, packed.counters.collect())) == sorted(map(tuple, other.counters.collect()))
        assert dists(packed.topk) == dists(other.topk)
    first = packed.counters.where("rung = 1").agg(F.sum("enter")).first()[0]
    assert first == 6 * n
    assert metrics.recall(packed.topk, truth).first()["recall"] > 60
    fed = ladder_search(index, asked, 10, probe=CellProbe(0.3), seed_size=30)
    assert fed.counters.where("rung = 1").agg(F.sum("enter")).first()[0] < first and fed.guarantee["holds_for"] != "all points"
    assert explain(index, asked, probe="safe")["planes"] == 6


def test_small_cases(spark, emb, index):
    few = spark.createDataFrame([(i, [float(i), 1.0]) for i in range(4)], "id long, vec array<double>")
    own = LadderIndex.build(few, IndexParams(cells=2, levels=2, sub=2, words=4, bits=16))
    p = planes.of_arrays(spark, [[1.0, 0.0]], [1.2])
    got = [(r["rank"], r["id"]) for r in ladder_search(own, p, 10).topk.orderBy("rank").collect()]
    assert got == [(1, 1), (2, 2), (3, 0), (4, 3)]
    none = spark.createDataFrame([], planes.SCHEMA)
    assert ladder_search(index, none, 5).topk.count() == 0 and linear_scan(emb, none, 5).count() == 0
    with pytest.raises(ValueError):
        ladder_search(own, planes.of_arrays(spark, [[1.0, 0.0, 0.0]], [0.0]), 5)
    with pytest.raises(ValueError):
        planes.collected(planes.of_arrays(spark, [[0.0, 0.0]], [0.0]))


def test_flip_and_bisector(spark, emb, index, asked, truth):
    flipped = asked.select("query_id", F.transform("u", lambda x: -x).alias("u"), (-F.col("b")).alias("b"))
    assert dists(ladder_search(index, flipped, 10, mode="exact", seed_size=30).topk) == dists(truth)
    both = linear_scan(emb.where("id in (3, 8)"), planes.bisectors(emb, [(3, 8)]), 2).collect()
    assert both[0]["dist"] == pytest.approx(both[1]["dist"])


def test_validation_and_rejects(spark, index):
    row = validate(index).first()
    assert row["grew"] == 0 and row["wrong_length"] == 0 and row["repeated_ids"] == 0
    df = spark.createDataFrame([(1, [1.0, 2.0]), (2, None), (3, [1.0]), (4, [float("nan"), 0.0])], "id long, vec array<double>")
    good, bad = vectors.validated(df, 2)
    assert [r["id"] for r in good.collect()] == [1] and {r["id"]: r["reason"] for r in bad.collect()} == {2: "null", 3: "wrong_d", 4: "nan"}


def test_baselines_return_what_they_measure(emb, asked, truth, index):
    for run in (lambda: baselines.bilinear_hash(emb, asked, 10, 2, 16), lambda: baselines.multilinear_hash(emb, asked, 10, 2, 16), lambda: baselines.nn_lift_hash(emb, asked, 10), lambda: baselines.fn_lift_hash(emb, asked, 10), lambda: baselines.flat_code_rerank(index, asked, 10, 100)):
        got = run()
        assert got.count() == 60
        assert metrics.ratio(got, truth).agg(F.min("ratio")).first()[0] >= 1 - 1e-9
    assert metrics.recall(baselines.flat_code_rerank(index, asked, 10, 10_000), truth).first()["recall"] == 100
    with pytest.raises(ValueError):
        baselines.multilinear_hash(emb, asked, 10, factors=3)


def test_lift_identity_and_product_collisions():
    rng = np.random.default_rng(0)
    z, q = rng.standard_normal((5, 9)), rng.standard_normal((1, 9))
    assert np.allclose((baselines.lifted(z) @ baselines.lifted(q).T)[:, 0], (z @ q.T)[:, 0] ** 2)
    normals = rng.standard_normal((1, 8, 2, 9))
    pts = rng.standard_normal((200, 9))
    hits, alpha = [], []
    for seed in range(200):
        normals = np.random.default_rng(seed).standard_normal((1, 1, 2, 9))
        hits.append((baselines.product_keys(pts, normals) == baselines.product_keys(q, normals, plane=True)).mean())
    alpha = np.abs(np.arccos((pts @ q[0]) / np.linalg.norm(pts, axis=1) / np.linalg.norm(q)) - np.pi / 2)
    assert np.mean(hits) == pytest.approx(np.mean([baselines.product_collision(a) for a in alpha]), abs=0.03)


def test_plan_has_no_product_and_prunes_columns(index, asked):
    text = ladder_search(index, asked, 5, mode="approx", seed_size=30).topk._jdf.queryExecution().toString()
    assert "CartesianProduct" not in text and "h1" not in text.split("ReadSchema")[-1] and "h3" in text


def test_climb_reads_codes_alone_by_default(index, asked):
    """Raw vectors meet candidates in a join of their own: the pass over all points has no such column."""
    from hyperladder.operators import search as module

    seen = []
    real = module.settled_counted

    def watched(df, name, which):
        seen.append(df._jdf.queryExecution().executedPlan().toString())
        return real(df, name, which)

    module.settled_counted = watched
    try:
        ladder_search(index, asked, 5, mode="approx", seed_size=30)
    finally:
        module.settled_counted = real
    schemas = [line for text in seen for line in text.splitlines() if "ReadSchema" in line]
    assert schemas and not any("vec" in line or "h1" in line for line in schemas) and all("h3" in line for line in schemas)


def test_promised_ratios_hold(index, asked, truth):
    found = ladder_search(index, asked, 10, mode="approx", delta=0.97, seed_size=60)
    kth = {r["query_id"]: r["dist"] for r in truth.where("rank = 10").collect()}
    rows = found.promised_ratios(10).collect()
    assert len(rows) == 6 and any(r["ratio"] is not None for r in rows)
    assert all(r["ratio"] is None or r["kth"] <= r["ratio"] * kth[r["query_id"]] * (1 + 1e-9) for r in rows)


def test_truncated_index_and_frozen_model(index, asked, truth):
    import numpy as np

    from hyperladder.operators.index import frozen, thawed

    assert dists(ladder_search(index.truncated(1), asked, 10, mode="exact", seed_size=30).topk) == dists(truth)
    again = thawed(frozen(index.model), index.params)
    assert all(np.array_equal(a, b) for a, b in zip(again.books, index.model.books, strict=True)) and np.array_equal(again.centroids, index.model.centroids)


def test_sample_by_a_cut_on_the_hash(spark):
    from hyperladder.operators.index import hash_ordered

    df = spark.range(20_000).selectExpr("id", "array(cast(id as double)) AS vec")
    whole = hash_ordered(df, 200, total=200)  # without the cut
    assert (hash_ordered(df.repartition(7), 200) == whole).all() and len(whole) == 200


@pytest.mark.parametrize("codes", ["rademacher", "sphere", "gauss"])
def test_kinds_of_hash_planes_and_product_lists(emb, asked, truth, codes):
    own = LadderIndex.build(emb, IndexParams(cells=9, levels=2, sub=4, words=16, planes=codes, coarse="product2", rounds=3))
    assert dists(ladder_search(own, asked, 10, mode="exact", seed_size=30).topk) == dists(truth)
    assert metrics.recall(ladder_search(own, asked, 10, mode="recall", epsilon=0.1, seed_size=30).topk, truth).first()["recall"] >= 90


def test_lift_edges_are_exact(spark):
    """Norm groups end at exact quantiles of the lifted lengths, also beyond the accuracy of approximate percentiles."""
    from hyperladder.operators.baselines import LiftIndex, LiftParams, lifted, quantiles
    from hyperladder.sources.scratch import scratch

    x = np.random.default_rng(5).standard_normal((12_007, 3))
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, vec array<double>")
    index = LiftIndex(df, scratch(spark, "lift"), LiftParams(hashes=2, coordinates=0, groups=2), far=True)
    size2 = np.sort((lifted(np.column_stack([x, np.ones(len(x))])) ** 2).sum(1))
    assert np.allclose(index.edges, size2[[-(-len(x) // 2) - 1, -1]], rtol=1e-12, atol=0)
    values = np.concatenate([np.repeat([1.0, 2.0], 400), x[:500, 0]])
    rows = spark.createDataFrame([(float(v),) for v in values], "v double")
    shares = [0.0001, 0.1, 0.25, 0.5, 0.9, 1.0]
    want = [float(np.sort(values)[max(1, int(np.ceil(s * len(values)))) - 1]) for s in shares]
    assert quantiles(rows, "v", shares, most=10) == want and quantiles(rows.limit(0), "v", shares) == []


def test_competitors_measure_where_points_are(spark, emb, asked):
    """Bucket search and measuring against brute force over the same candidates; a vector goes through a shuffle once, not once for each plane."""
    ids, u, b = planes.collected(asked)
    rows = sorted((r["id"], r["vec"]) for r in emb.collect())
    own, x = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
    dist = np.abs(x @ u.T - b)
    normals = np.random.default_rng(3).standard_normal((4, 3, 2, 65))
    point, plane = baselines.product_keys(np.column_stack([x, np.ones(len(x))]), normals), baselines.product_keys(np.column_stack([u, -b]), normals, plane=True)
    hit = (point[:, None] == plane[None]).any(2)
    top = lambda hit: {(int(q), int(own[i])) for n, q in enumerate(ids) for i in sorted(np.flatnonzero(hit[:, n]), key=lambda i: (dist[i, n], own[i]))[:10]}
    found = baselines.bilinear_hash(emb, asked, 10, 3, 4)
    assert {(r["query_id"], r["id"]) for r in found.collect()} == top(hit)
    pairs = [(int(q), int(i)) for n, q in enumerate(ids) for i in own[hit[:, n]]]
    measured = baselines.measured(emb, asked, spark.createDataFrame(pairs, "query_id long, id long"), 10)
    assert {(r["query_id"], r["id"]) for r in measured.collect()} == top(hit)
    assert "collect_list" in measured._jdf.queryExecution().toString()


def test_a_vector_meets_its_planes_once(index, asked):
    """The pass over the codes hands on a row for each point, with the planes that ask for it, not one for each pair."""
    from hyperladder.operators import search as module

    seen, real = [], module.settled_counted

    def watched(df, name, number):
        seen.append(real(df, name, number))
        return seen[-1]

    module.settled_counted = watched
    try:
        ladder_search(index, asked, 5, mode="recall", delta=1.0, l0=64, probe="all").topk.collect()
    finally:
        module.settled_counted = real
    out, pairs = seen[0]
    points = out.where("rung is null")
    assert points.count() == points.select("id").distinct().count() < pairs == points.selectExpr("sum(size(asked))").first()[0]


def test_collisions_of_all_planes_at_once():
    rng = np.random.default_rng(2)
    along, group = rng.standard_normal((1_500, 9)), rng.integers(0, 3, 1_500)
    asked, width = rng.standard_normal((3, 4, 9)), rng.random((3, 4, 9))
    for far in (False, True):
        gap = np.abs(along[:, None] - asked[group])
        want = ((gap >= width[group]) if far else (gap <= width[group])).sum(2).T
        assert (baselines._collided(along, group, asked, width, far) == want).all()


def test_points_are_encoded_once_by_a_write(spark, emb, tmp_path):
    """Finding the ranges of the files reads codes that are written, and does not encode all points again."""
    folder, model = tmp_path / "calls", LadderIndex.build(emb, IndexParams.short(levels=1)).model
    folder.mkdir()

    def counted(batches):
        import uuid

        for batch in batches:
            (folder / uuid.uuid4().hex).write_text(str(batch.num_rows))
            yield batch

    watched = emb.select("id", "vec").mapInArrow(counted, emb.select("id", "vec").schema)
    index = LadderIndex.build(watched, model=model)
    index.stats["points"] = emb.count()
    index.write(str(tmp_path / "index"))
    assert sum(int(f.read_text()) for f in folder.iterdir()) == emb.count()


def test_a_lift_index_goes_over_the_vectors_twice(spark, emb, asked, tmp_path):
    """Quantiles read lengths that are written, not the vectors over and over; moments come as a row for each group and task."""
    from hyperladder.operators.baselines import LiftIndex, LiftParams
    from hyperladder.sources.scratch import scratch

    folder = tmp_path / "calls"
    folder.mkdir()

    def counted(batches):
        import uuid

        for batch in batches:
            (folder / uuid.uuid4().hex).write_text(str(batch.num_rows))
            yield batch

    watched = emb.select("id", "vec").mapInArrow(counted, emb.select("id", "vec").schema)
    index = LiftIndex(watched, scratch(spark, "lift"), LiftParams(hashes=8), far=True, vectors=False)
    assert sum(int(f.read_text()) for f in folder.iterdir()) <= 2 * emb.count() + 1_000  # and the first row, for the dimensions
    rows = index.rows.collect()
    for g in range(4):
        along = np.array([r["along"] for r in rows if r["grp"] == g])
        assert np.allclose(index.centre[g], along.mean(0)) and np.allclose(index.spread[g], along.std(0))


@pytest.mark.parametrize("far", [False, True])
@pytest.mark.parametrize("vectors", [False, True])
def test_lift_candidates_are_measured_where_they_are(spark, emb, asked, far, vectors, monkeypatch):
    """Candidates are those with most collisions, the smaller id of equals, and only the nearest of them and few others are handed on."""
    from hyperladder.operators.baselines import LiftIndex, LiftParams
    from hyperladder.sources.scratch import scratch

    index = LiftIndex(emb.repartition(7), scratch(spark, "lift"), LiftParams(hashes=6, coordinates=2, groups=2), far, vectors)
    ids, u, b = planes.collected(asked)
    vecs = {r["id"]: np.array(r["vec"]) for r in emb.collect()}
    found = {int(q): [] for q in ids}
    for r in index.collisions(asked).collect():
        found[r["query_id"]].append((-r["n"], r["id"]))
    handed, real = [], baselines.ranked
    monkeypatch.setattr(baselines, "ranked", lambda rows, k: (handed.append(rows), real(rows, k))[1])
    for most, least in ((5, 1), (60, 2), (120, 5), (10 * len(vecs), 3)):
        index.params = replace(index.params, least=least)
        got = {}
        for r in index.search(asked, 5, most).collect():
            got.setdefault(r["query_id"], []).append((round(r["dist"], 9), r["id"]))
        for place, q in enumerate(ids.tolist()):
            own = [i for n, i in sorted(found[q])[:most] if -n >= least]
            want = sorted((round(abs(float(vecs[i] @ u[place] - b[place])), 9), i) for i in own)[:5]
            assert sorted(got.get(q, [])) == want
        assert len(handed) == 1 and handed.pop().count() <= len(ids) * 5 * 8

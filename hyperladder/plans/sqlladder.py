"""The whole ladder as one DuckDB query over a model of constants: encoding, seeds, climbing and counters, for any mode.

A third form of the method, which shares no code with the kernels: it is what the driver checks searches against. The model is the
fixture of ``sqlform``, its quantizer and gain may be replaced.
"""

from __future__ import annotations

from dataclasses import replace

import numpy as np

from hyperladder.functions import kernels
from hyperladder.functions.theory import tolerance
from hyperladder.operators.params import CellProbe, IndexParams, SearchParams
from hyperladder.plans.sqlform import BITS, CELLS, D, LEVELS, SUB, WORDS, coarse_sql, fixture_model, sql_dot, sql_list


def model_of(quantizer: str = "norm_explicit", gain: str = "projection") -> kernels.Model:
    """The fixture model with another quantizer; sub-codebooks of a product are zero outside their slice."""
    model = fixture_model()
    params = replace(model.params, quantizer=quantizer, gain=gain)
    books = [b.copy() for b in model.books]
    if quantizer == "product":
        for book in books:
            for j, part in enumerate(kernels._slices(D, SUB)):
                outside = np.ones(D, bool)
                outside[part] = False
                book[j][:, outside] = 0
    return replace(model, params=params, books=books)


def product_cells(seed: int = 5) -> kernels.Model:
    """A model whose centroids are all pairs of two halves."""
    rng = np.random.default_rng(seed)
    halves = [np.round(rng.standard_normal((n, D // 2)) / 8, 4).astype(np.float32) for n in (2, 3)]
    centroids = np.concatenate([np.repeat(halves[0], 3, 0), np.tile(halves[1], (2, 1))], 1)
    params = IndexParams(cells=6, levels=LEVELS, sub=SUB, words=WORDS, bits=BITS, coarse="product2")
    return replace(fixture_model(), params=params, centroids=centroids)


def _up(x: str) -> str:
    return f"(CASE WHEN ({x})::FLOAT::DOUBLE < ({x}) THEN nextafter(({x})::FLOAT, 'inf'::FLOAT)::DOUBLE ELSE ({x})::FLOAT::DOUBLE END)"


def _minus(a: str, b: str, times: str = "1") -> str:
    return f"list_transform(list_zip({a}, {b}), lambda x: x[1] - {times} * x[2])"


def _word(vector: str, planes: np.ndarray) -> str:
    return " + ".join(f"(CASE WHEN {sql_dot(vector, sql_list(p))} >= 0 THEN {1 << j}::BIGINT ELSE 0::BIGINT END)" for j, p in enumerate(planes))


def encoded_sql(model: kernels.Model) -> str:
    """CTEs up to ``e``: id, vec, cell, centroid, rho0 and for each rung codes c.., vector t.. (sum of words), gain, rho, h."""
    p = model.params
    explicit = p.quantizer == "norm_explicit" and p.gain != "none"
    out = [coarse_sql(model), f"e0 AS (SELECT id, vec, cell, centroid, r, {_up('sqrt(list_dot_product(r, r))')} AS rho0 FROM k)"]
    parts = kernels._slices(D, p.sub) if p.quantizer == "product" else [slice(0, D)] * p.sub
    kept = ["id", "vec", "cell", "centroid", "rho0"]
    for level in range(1, p.levels + 1):
        direction = "CASE WHEN list_dot_product(r, r) > 0 THEN list_transform(r, lambda x: x / sqrt(list_dot_product(r, r))) ELSE r END" if explicit else "r"
        out.append(f"x{level}_0 AS (SELECT *, {direction} AS left0 FROM e{level - 1})")
        for j in range(p.sub):
            book, part = "[" + ", ".join(sql_list(w) for w in model.books[level - 1][j]) + "]", parts[j]
            gaps = f"list_transform({book}, lambda w: list_distance(left{j}[{part.start + 1}:{part.stop}], w[{part.start + 1}:{part.stop}]))"
            gaps = gaps.replace(book, "book")
            out.append(f"k{level}_{j} AS (SELECT {book} AS book)")
            out.append(f"y{level}_{j} AS (SELECT *, {gaps} AS g FROM x{level}_{j}, k{level}_{j})")
            out.append(f"z{level}_{j} AS (SELECT * EXCLUDE (g, book), (list_position(g, list_min(g)) - 1)::INT AS c{level}_{j}, book[list_position(g, list_min(g))] AS word{j} FROM y{level}_{j})")
            word = f"word{j}"
            left = f"left{j}" if p.quantizer == "product" else _minus(f"left{j}", word)
            total = word if j == 0 else f"list_transform(list_zip(total{j - 1}, {word}), lambda x: x[1] + x[2])"
            out.append(f"x{level}_{j + 1} AS (SELECT *, {left} AS left{j + 1}, {total} AS total{j} FROM z{level}_{j})")
        t = f"total{p.sub - 1}"
        size2 = sql_dot(t, t)
        gain = {"projection": f"greatest(0.0, {sql_dot('r', t)}) / {size2}", "norm": f"sqrt({sql_dot('r', 'r')}) / sqrt({size2})"}.get(p.gain if p.gain == "projection" or explicit else "none", "1.0")
        kept_now = ", ".join(kept)
        codes = ", ".join(f"c{level}_{j}" for j in range(p.sub))
        out.append(f"w{level} AS (SELECT {kept_now}, r, {codes}, {t} AS t{level}, (CASE WHEN {size2} > 0 THEN ({gain})::FLOAT ELSE 0::FLOAT END)::DOUBLE AS gain{level} FROM x{level}_{p.sub})")
        out.append(f"v{level} AS (SELECT * REPLACE ({_minus('r', f't{level}', f'gain{level}')} AS r) FROM w{level})")
        length = "sqrt(list_dot_product(r, r))"
        out.append(f"e{level} AS (SELECT *, {_up(length)} AS rho{level}, CASE WHEN {length} = 0 THEN 0 ELSE {_word('r', model.planes[level - 1])} END AS h{level} FROM v{level})")
        kept += [f"c{level}_{j}" for j in range(p.sub)] + [f"t{level}", f"gain{level}", f"rho{level}", f"h{level}"]
    return ",\n".join(out)


def codes_sql(model: kernels.Model) -> str:
    """id, cell, and of each rung codes (hexadecimal), gain, rho, sign word."""
    p = model.params
    columns = []
    for level in range(1, p.levels + 1):
        codes = " || ".join(f"printf('%02X', c{level}_{j})" for j in range(p.sub))
        columns.append(f"{codes} AS q{level}, round(gain{level}, 5) AS gain{level}, round(rho{level}, 5) AS rho{level}, h{level}")
    return f"WITH {encoded_sql(model)} SELECT id, cell, {', '.join(columns)} FROM e{p.levels}"


def climbed_sql(planes_cte: str, search: SearchParams, model: kernels.Model | None = None, cut: float | None = None) -> str:
    """With ``cut`` that is the cut of every plane, else the seeds give it. CTEs up to ``candidates`` (query_id, id), ``counts`` (query_id, rung, counters, floor, loss) and ``topk``."""
    model = model or fixture_model()
    p, m, k = model.params, model.params.bits, search.k
    levels = min(search.stop_rung or p.levels, p.levels)
    l0 = float(m) if search.mode == "exact" else 3.0 if search.l0 is None and search.epsilon is None else search.l0 if search.epsilon is None else tolerance(m, search.epsilon / (p.levels if search.policy == "every_rung" else 1), search.buckets == "both")
    words = ", ".join(f"({_word('u', model.planes[i])}) AS hq{i + 1}" for i in range(p.levels))
    out = [planes_cte, encoded_sql(model), f"q AS (SELECT query_id::BIGINT AS query_id, u, b, {words} FROM p)"]
    columns = ", ".join(f"e.gain{i}, e.rho{i}, e.h{i}, hq{i}, {sql_dot(f'e.t{i}', 'q.u')} AS tu{i}" for i in range(1, p.levels + 1))
    out.append(f"a0 AS (SELECT query_id, b, id, cell, rho0, abs({sql_dot('vec', 'u')} - b) AS dist, {sql_dot('centroid', 'u')} AS a, {columns} FROM e{p.levels} AS e, q)")
    if isinstance(search.probe, CellProbe):  # lists in order of their gap, until the share of points before one is reached
        out.append("lists AS (SELECT query_id, cell, count(*) AS n, min(abs(a - b)) AS gap FROM a0 GROUP BY query_id, cell)")
        out.append("fed AS (SELECT query_id, cell, sum(n) OVER (PARTITION BY query_id ORDER BY gap, cell) - n AS before, sum(n) OVER (PARTITION BY query_id) AS total FROM lists)")
        out.append(f"s0 AS (SELECT * FROM a0 SEMI JOIN (SELECT * FROM fed WHERE before < {search.probe.fraction} * total) AS f USING (query_id, cell))")
    else:
        out.append("s0 AS (SELECT * FROM a0)")
    at = "a - b" if not search.seed_rung else "a + gain1 * tu1 - b"
    out.append(f"seeds AS (SELECT * FROM (SELECT query_id, id, dist, row_number() OVER (PARTITION BY query_id ORDER BY abs({at}), id) AS n FROM s0) WHERE n <= {search.seed_size})")
    out.append(f"near AS (SELECT * FROM (SELECT query_id, id, dist, row_number() OVER (PARTITION BY query_id ORDER BY dist, id) AS n FROM seeds) WHERE n <= {k})")
    out.append(f"cuts AS (SELECT query_id, {cut!r}::DOUBLE AS w FROM q)" if cut is not None else f"cuts AS (SELECT q.query_id, coalesce(max(near.dist) FILTER (WHERE near.n = {k}), 'inf'::DOUBLE) AS w FROM q LEFT JOIN near USING (query_id) GROUP BY q.query_id)")
    out.append("g0 AS (SELECT s0.*, w FROM s0 JOIN cuts USING (query_id))")
    hits, counted = [], []
    for i in range(1, levels + 1):
        final = i == levels
        out.append(f"b{i} AS (SELECT * REPLACE (a + gain{i} * tu{i} AS a) FROM g{i - 1})")
        out.append(f"d{i} AS (SELECT *, b - a AS gap, abs(b - a) - w AS slack, 1e-6 * (abs(b) + rho0 + 1) AS guard FROM b{i})")
        out.append(f"f{i} AS (SELECT *, CASE WHEN rho{i} > 0 THEN slack / rho{i} ELSE 'inf'::DOUBLE END AS tau, CASE WHEN gap > 0 THEN bit_count(xor(h{i}, hq{i})) ELSE {m} - bit_count(xor(h{i}, hq{i})) END AS miss FROM d{i})")
        if search.stop == "fixed" and not final:
            out.append(f"j{i} AS (SELECT *, false AS exact, false AS norm, false AS ratio, false AS test, false AS went FROM f{i})")
        else:
            ratio = f"tau > {search.delta}" if search.mode == "approx" else "false"
            test = "true" if search.policy == "every_rung" else f"(tau > {search.delta} OR {str(final).lower()})" if search.mode == "recall" else str(final).lower()
            passed = f"(miss <= {l0} OR least(tau, 1.0) <= cos(pi() * least(miss - {l0}, {m}) / {m}))"
            if search.buckets == "both" and search.mode != "exact":
                passed += f" AND ({m} - miss) <= {m} * (1 - acos(greatest(-1.0, least(1.0, tau + 2 * w / rho{i}))) / pi()) + {l0}"
            out.append(f"i{i} AS (SELECT *, slack <= 0 AS exact, slack > 0 AND slack > rho{i} + guard AS norm FROM f{i})")
            out.append(f"i{i}r AS (SELECT *, NOT exact AND NOT norm AND {ratio} AS ratio FROM i{i})")
            out.append(f"i{i}t AS (SELECT *, NOT exact AND NOT norm AND NOT ratio AND {test} AS test FROM i{i}r)")
            out.append(f"j{i} AS (SELECT *, test AND {passed} AS went FROM i{i}t)")
        every = search.policy == "every_rung" and not final
        hit, keep = ("exact", "went") if every else ("exact OR went", "NOT exact AND NOT norm AND NOT ratio AND NOT test")
        hits.append(f"SELECT query_id, id, dist FROM j{i} WHERE {hit}")
        edges = f"min(CASE WHEN ratio THEN abs(gap) - rho{i} ELSE 'inf'::DOUBLE END) AS floor, max(CASE WHEN ratio THEN {1 / search.delta - 1} * slack ELSE 0 END) AS loss"
        sums = ", ".join(f"count(*) FILTER (WHERE {c}) AS {n}" for c, n in (("true", "enter"), ("exact", "slack_exact"), ("norm", "pruned_norm"), ("ratio", "pruned_ratio"), ("test", "tested"), ("went", "passed")))
        counted.append(f"SELECT query_id, {i}::INT AS rung, {sums}, {edges} FROM j{i} GROUP BY query_id")
        out.append(f"g{i} AS (SELECT * EXCLUDE (gap, slack, guard, tau, miss, {'norm, ratio, test, went, exact'}) FROM j{i} WHERE {keep})")
    out.append(f"hits AS ({' UNION ALL '.join(hits)})")
    out.append(f"candidates AS (SELECT DISTINCT * FROM ({' UNION ALL '.join(hits)} UNION ALL SELECT query_id, id, dist FROM near))")
    out.append(f"reached AS ({' UNION ALL '.join(counted)})")
    # a rung that no pair of a plane reaches has a row of zeros
    zeros = ", ".join(f"coalesce({c}, 0) AS {c}" for c in kernels.COUNTERS)
    every_rung = f"(SELECT query_id, unnest(range(1, {levels + 1}))::INT AS rung FROM q)"
    out.append(f"counts AS (SELECT query_id, rung, {zeros}, coalesce(floor, 'inf'::DOUBLE) AS floor, coalesce(loss, 0) AS loss FROM {every_rung} LEFT JOIN reached USING (query_id, rung))")
    out.append(f"topk AS (SELECT query_id, n::INT AS rank, id, dist FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, id) AS n FROM candidates) WHERE n <= {k})")
    return "WITH " + ",\n".join(out)


def topk_sql(planes_cte: str, search: SearchParams, model: kernels.Model | None = None) -> str:
    return f"{climbed_sql(planes_cte, search, model)} SELECT query_id, rank, id, round(dist, 6) AS dist FROM topk"


def counters_sql(planes_cte: str, search: SearchParams) -> str:
    return f"{climbed_sql(planes_cte, search)} SELECT query_id, rung, {', '.join(kernels.COUNTERS)} FROM counts"


def promises_sql(planes_cte: str, search: SearchParams) -> str:
    return f"""{climbed_sql(planes_cte, search)}, o AS (SELECT query_id, min(floor) AS floor, max(loss) AS loss FROM counts GROUP BY query_id)
        SELECT query_id, round(dist, 6) AS kth, round(CASE WHEN dist <= floor THEN 1.0 WHEN floor > 0 THEN dist / floor END, 5) AS ratio,
               round(CASE WHEN loss = 0 THEN 1.0 WHEN loss < w THEN w / (w - loss) END, 5) AS ratio_by_slack
        FROM topk JOIN o USING (query_id) JOIN cuts USING (query_id) WHERE rank = {search.k}"""


def seeds_sql(planes_cte: str, search: SearchParams) -> str:
    """Reranked codes: the nearest of the points that codes say are nearest."""
    return f"{climbed_sql(planes_cte, search)} SELECT query_id, n::INT AS rank, id, round(dist, 6) AS dist FROM near"


def shrinks_sql(planes_cte: str, model: kernels.Model | None = None, w: float = 0.0) -> str:
    """Pairs by rung that are still undecided there, and how many of them have the next bucket inside this one."""
    model = model or fixture_model()
    rows, a = [], "a"
    for i in range(1, model.params.levels):
        a = f"{a} + gain{i} * tu{i}"
        t0 = f"(abs(b - ({a})) - {w}) / rho{i}"
        size = f"size{i + 1}"
        rows.append(f"SELECT {i}::INT AS rung, count(*) AS pairs, count(*) FILTER (WHERE (CASE WHEN {size} > 0 THEN sign(b - ({a})) * tu{i + 1} / {size} ELSE 0 END) <= (rho{i} - rho{i + 1}) / rho{i} * {t0}) AS shrinks FROM s WHERE rho{i} > 0 AND {t0} > 0 AND {t0} <= 1")
    columns = ", ".join(f"e.gain{i}, e.rho{i}, {sql_dot(f'e.t{i}', 'p.u')} AS tu{i}, sqrt({sql_dot(f'e.t{i}', f'e.t{i}')}) AS size{i}" for i in range(1, model.params.levels + 1))
    return f"WITH {planes_cte}, {encoded_sql(model)}, s AS (SELECT b, {sql_dot('centroid', 'u')} AS a, {columns} FROM e{model.params.levels} AS e, p) {' UNION ALL '.join(rows)}"


__all__ = ["CELLS", "climbed_sql", "codes_sql", "counters_sql", "encoded_sql", "model_of", "product_cells", "promises_sql", "seeds_sql", "shrinks_sql", "topk_sql"]

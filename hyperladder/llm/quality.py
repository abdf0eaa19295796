"""Quality classifier: a sparse rule ensemble over text statistics.

Statistics of each text come from an Arrow UDF that works on whole columns. From a bounded sample of labelled rows (``sample_rows``, by order
of hash) boosted shallow trees are grown on the driver; every path from a root to a node is a conjunctive rule. A lasso
logistic fit over the rules gives most of them no weight, and the rest are compiled into one Spark column expression.

Edge cases: null text counts as empty and gets a score like any other; labels without a document, null labels, and labels
of one document that contradict each other are not learnt from; with no labelled rows or one class only, every score is the (smoothed) base rate; repeated rows are scored
each; columns of the input other than text are never read by the score.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hyperladder.llm.common import crc_bucket, fresh, settle, text_or_empty
from hyperladder.llm.textarrays import column_bytes, distinct_in_rows, spans_of, sums, words

#: Labelled rows that the trees and the lasso see at most.
SAMPLE_ROWS = 20_000

SYMBOLS = {"bang": "!", "star": "*", "dollar": "$", "percent": "%", "amp": "&", "hash": "#", "bar": "|", "comma": ",", "stop": ".", "line": "\n", "at": "@", "quote": '"', "brace": "{", "less": "<", "equal": "=", "slash": "/"}
NAMES = (*SYMBOLS, "upper", "digit", "log_words", "word_length", "distinct", "not_ascii")
_BLOCK = 4_000_000


def _class_sums(raw: np.ndarray, at: np.ndarray, member: np.ndarray) -> np.ndarray:
    return sums(member[raw].view(np.int8), at)


def statistics(column: pa.Array) -> dict[str, np.ndarray]:
    """Statistics of each text of a column, none of them NaN; shares are per byte or per word."""
    raw, at = column_bytes(column)
    size = np.maximum(np.diff(at), 1).astype(float)
    out = {}
    kinds = np.zeros((len(NAMES), 256), bool)
    for j, symbol in enumerate(SYMBOLS.values()):
        kinds[j, ord(symbol)] = True
    odd = ~((np.arange(256) >= 0x61) & (np.arange(256) <= 0x7A)) & (np.arange(256) != 0x20) & (np.arange(256) < 0x80)
    some = np.flatnonzero(odd[raw])  # symbols, capitals and digits are few: they alone are counted by kind
    bounds, few = np.searchsorted(some, at), raw[some]
    for j, name in enumerate(SYMBOLS):
        out[name] = _class_sums(few, bounds, kinds[j]) / size
    code = np.arange(256)
    out["upper"] = _class_sums(few, bounds, (code >= 0x41) & (code <= 0x5A)) / size
    out["digit"] = _class_sums(few, bounds, (code >= 0x30) & (code <= 0x39)) / size
    w = words(raw, at)
    count = np.diff(w.bounds)
    _, distinct = distinct_in_rows(w.hashes, w.bounds)
    out["log_words"] = np.log1p(count)
    out["word_length"] = sums(w.lengths, w.bounds) / np.maximum(count, 1)
    out["distinct"] = np.diff(distinct) / np.maximum(count, 1)
    out["not_ascii"] = _class_sums(raw, at, code >= 0x80) / size
    return out


@F.arrow_udf(T.StructType([T.StructField(n, T.DoubleType()) for n in NAMES]))
def statistics_of(column: pa.Array) -> pa.Array:
    parts = [statistics(column.slice(a, b - a)) for a, b in spans_of(column, _BLOCK)]
    return pa.StructArray.from_arrays([pa.array(np.concatenate([p[n] for p in parts]) if parts else [], pa.float64()) for n in NAMES], list(NAMES))


@dataclass
class Rule:
    """A conjunction of (statistic, below, cut): the statistic is <= cut if ``below``, else > cut."""

    terms: tuple[tuple[str, bool, float], ...]
    weight: float = 0.0

    def holds(self, rows: dict[str, np.ndarray]) -> np.ndarray:
        out = np.ones(len(next(iter(rows.values()))), bool)
        for name, below, cut in self.terms:
            out &= (rows[name] <= cut) if below else (rows[name] > cut)
        return out

    def column(self, struct: str | None = None) -> Column:
        out = F.lit(True)
        for name, below, cut in self.terms:
            value = F.col(f"{struct}.{name}" if struct else name)
            out = out & ((value <= F.lit(cut)) if below else (value > F.lit(cut)))
        return out


@dataclass
class RuleEnsemble:
    intercept: float
    rules: list[Rule] = field(default_factory=list)

    def column(self, struct: str | None = None) -> Column:
        """The score, 0 to 1, over columns named as the statistics are, or the fields of one struct column."""
        total = F.lit(float(self.intercept))
        for rule in self.rules:
            total = total + F.when(rule.column(struct), F.lit(float(rule.weight))).otherwise(F.lit(0.0))
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-total))

    def predict(self, rows: dict[str, np.ndarray]) -> np.ndarray:
        total = np.full(len(next(iter(rows.values()))), self.intercept)
        for rule in self.rules:
            total += rule.weight * rule.holds(rows)
        return 1 / (1 + np.exp(-total))


def _grow(x: np.ndarray, names: list[str], cuts: list[np.ndarray], bins: np.ndarray, grad: np.ndarray, hess: np.ndarray, rows: np.ndarray, depth: int, path: tuple, rules: list, leaf: np.ndarray, least: int) -> None:
    g, h = grad[rows].sum(), hess[rows].sum()
    leaf[rows] = -g / (h + 1.0)
    if path:
        rules.append(path)
    if depth == 0 or len(rows) < 2 * least:
        return
    best = (1e-6, None, None)
    for j in range(x.shape[1]):
        n = len(cuts[j]) + 1
        gs, hs, cs = (np.cumsum(np.bincount(bins[rows, j], w, n))[:-1] for w in (grad[rows], hess[rows], None))
        gain = gs**2 / (hs + 1) + (g - gs) ** 2 / (h - hs + 1) - g**2 / (h + 1)
        gain[(cs < least) | (len(rows) - cs < least)] = -1
        if len(gain) and gain.max() > best[0]:
            best = (float(gain.max()), j, int(gain.argmax()))
    if best[1] is None:
        return
    _, j, at = best
    low = bins[rows, j] <= at
    for side, below in ((rows[low], True), (rows[~low], False)):
        _grow(x, names, cuts, bins, grad, hess, side, depth - 1, (*path, (names[j], below, float(cuts[j][at]))), rules, leaf, least)


def _lasso(z: np.ndarray, y: np.ndarray, penalty: float, steps: int = 400) -> tuple[float, np.ndarray]:
    """Logistic loss with an L1 penalty on the weights of standardised rules, by accelerated proximal steps."""
    mean, dev = z.mean(0), z.std(0)
    dev[dev == 0] = 1
    s = (z - mean) / dev
    n, p = s.shape
    w, b = np.zeros(p), np.log((y.mean() + 1e-9) / (1 - y.mean() + 1e-9))
    v, vb, t = w.copy(), b, 1.0
    v0 = np.ones(p) / np.sqrt(p)
    for _ in range(20):
        v0 = s.T @ (s @ v0)
        top = np.linalg.norm(v0)
        v0 /= max(top, 1e-12)
    step = 1 / (0.25 * (top / n + 1) + 1e-9)
    for _ in range(steps):
        err = 1 / (1 + np.exp(-(s @ v + vb))) - y
        nw = v - step * (s.T @ err / n)
        nw = np.sign(nw) * np.maximum(np.abs(nw) - step * penalty, 0)
        nb = vb - step * err.mean()
        nt = (1 + np.sqrt(1 + 4 * t * t)) / 2
        v, vb, w, b, t = nw + (t - 1) / nt * (nw - w), nb + (t - 1) / nt * (nb - b), nw, nb, nt
    w = w / dev
    return float(b - w @ mean), w


def fit_arrays(x: np.ndarray, y: np.ndarray, names: list[str], trees: int = 25, depth: int = 3, rate: float = 0.3, penalty: float = 0.002, least: int = 10, seed: int = 7) -> RuleEnsemble:
    """Fit on plain arrays: one row of ``x`` per document, ``y`` 0 or 1. Deterministic for a given seed."""
    y = np.asarray(y, float)
    prior = (y.sum() + 1) / (len(y) + 2)
    base = float(np.log(prior / (1 - prior)))
    if len(y) == 0 or y.min() == y.max():
        return RuleEnsemble(base)
    least = min(least, max(1, len(y) // 10))
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, 65)[1:-1])) for j in range(x.shape[1])]
    cuts = [c[c < x[:, j].max()] for j, c in enumerate(cuts)]
    bins = np.stack([np.searchsorted(c, x[:, j], "left") for j, c in enumerate(cuts)], 1)
    rng, margin, paths = np.random.default_rng(seed), np.full(len(y), base), []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-margin))
        leaf = np.zeros(len(y))
        rows = np.sort(rng.permutation(len(y))[: max(1, int(0.7 * len(y)))])
        found: list = []
        _grow(x, names, cuts, bins, p - y, p * (1 - p), rows, depth, (), found, leaf, least)
        paths += found
        margin += rate * leaf
    table = {n: x[:, j] for j, n in enumerate(names)}
    rules, seen = [], set()
    for path in paths:
        rule = Rule(path)
        mark = (held := rule.holds(table)).tobytes()
        if 0 < held.sum() < len(y) and mark not in seen:
            seen.add(mark)
            rules.append((rule, held))
    if not rules:
        return RuleEnsemble(base)
    intercept, weights = _lasso(np.stack([h for _, h in rules], 1).astype(float), y, penalty)
    return RuleEnsemble(intercept, [Rule(r.terms, float(w)) for (r, _), w in zip(rules, weights, strict=True) if abs(w) > 1e-9])


def measured(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and the statistics of each text, written once: learning and scoring read the same small table."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), statistics_of(text_or_empty(text_col)).alias("s"))
    return settle(rows.select("doc_id", "s.*"), "statistics")


def fit(stats: DataFrame, labels: DataFrame, label_col: str = "quality", where: Column | None = None, sample_rows: int = SAMPLE_ROWS, **params) -> RuleEnsemble:
    """Learn from labels (doc_id, label) whose rows satisfy ``where``, at most ``sample_rows`` of them by order of hash."""
    names = [c for c in stats.columns if c != "doc_id"]
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label_col).cast("int").alias("_label")).where("_label in (0, 1) and doc_id is not null")
    known = known.where(where) if where is not None else known
    # labels that contradict each other teach nothing; of several texts of one id the one with the least statistics counts
    known = known.groupBy("doc_id").agg(F.min("_label").alias("_label"), F.max("_label").alias("_top")).where("_label = _top").drop("_top")
    known = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample_rows)
    rows = stats.join(known, "doc_id").groupBy("doc_id").agg(F.min(F.struct(*names, "_label")).alias("_row")).select("doc_id", "_row.*").toPandas().sort_values("doc_id")
    return fit_arrays(rows[names].to_numpy(dtype=float), rows["_label"].to_numpy(), names, **params)


def train_mask(modulus: int = 4, held: int = 2) -> Column:
    return crc_bucket("doc_id", modulus) != held


def score(docs: DataFrame, labels: DataFrame, threshold: float = 0.7, id_col: str = "doc_id", text_col: str = "text", **params) -> DataFrame:
    """doc_id, held_out, score, predicted for every document; held-out rows are not learnt from."""
    stats = measured(docs, id_col, text_col)
    model = fit(stats, labels, where=train_mask(), **params)
    return stats.select("doc_id", (~train_mask()).alias("held_out"), model.column().alias("score")).withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = 0.7, id_col: str = "doc_id", text_col: str = "text", **params) -> DataFrame:
    """The rows of ``docs`` that score at least ``threshold``, with their own columns; the score is part of the scan, no join."""
    stats = measured(docs, id_col, text_col)
    model = fit(stats, labels, where=train_mask(), **params)
    held = fresh(docs.columns, "_stats")
    rows = docs.withColumn(held, statistics_of(text_or_empty(text_col)))
    return rows.where(model.column(held) >= threshold).select(*[F.col(f"`{c}`") for c in docs.columns])

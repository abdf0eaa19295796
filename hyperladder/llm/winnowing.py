"""Document fingerprints by winnowing.

Every run of ``k`` code points is hashed by a polynomial built up by doubling; of each window of ``w`` such hashes the
smallest is chosen, the rightmost of equal ones, and chosen positions are kept. Two texts that share ``w + k - 1``
code points in a row share at least one chosen hash at that place. All documents of an Arrow batch go through one set of
NumPy arrays; windows never cross documents.

Edge cases: null counts as empty, whose fingerprint is empty; a text shorter than ``k`` is one hash of the whole text at
position 0; one with fewer than ``w`` hashes is one window; two empty fingerprints are alike (1.0), an empty one and
another are not (0.0); repeated rows and ids are fingerprinted each, equal ids in order of text; null ids come first, in order
of text; an empty table gives an empty result; texts of any length are fingerprinted whole.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperladder.llm.common import LEAST_ID, partitions_for, range_of, size_weighted_sample, text_or_empty, weighted_splitters

K, W = 12, 20
_BASE = np.uint64(0x9E3779B97F4A7C15)
_TOP = np.uint64(32)


def _mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(31))
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(29)
    return h


def _gram_hashes(points: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all runs of ``k`` points, in as many steps as ``k`` has binary digits."""
    have, done, power, n = None, 0, int(_BASE), len(points) - k + 1
    block, length = points.astype(np.uint64) + np.uint64(1), 1
    while True:
        factor = np.uint64(power)
        if k & length:
            part = block[done : done + n]
            have = part.copy() if have is None else have * factor + part
            done += length
        if done == k:
            return _mix(have)
        block = block[:-length] * factor + block[length:]
        power, length = power * power % 2**64, 2 * length


def _window_least(values: np.ndarray, w: int) -> np.ndarray:
    """The least of each ``w`` values in a row."""
    length, block = 1, values
    while 2 * length <= w:
        block, length = np.minimum(block[:-length], block[length:]), 2 * length
    return np.minimum(block[: len(values) - w + 1], block[w - length :]) if length < w else block


def fingerprints(texts: list[np.ndarray], k: int = K, w: int = W) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each array of code points: chosen hashes (uint32) and their positions, in order of position."""
    empty = (np.zeros(0, np.uint32), np.zeros(0, np.int64))
    out: list = [empty] * len(texts)
    long = []
    for i, t in enumerate(texts):
        if len(t) >= k + w - 1:
            long.append(i)
        elif len(t):
            hashes = _gram_hashes(t, min(k, len(t))) >> _TOP
            at = len(hashes) - 1 - int(np.argmin(hashes[::-1]))
            out[i] = (hashes[at : at + 1].astype(np.uint32), np.array([at]))
    if not long:
        return out
    sizes = np.array([len(texts[i]) for i in long])
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    keyed = _gram_hashes(np.concatenate([texts[i] for i in long]), k)
    keyed &= np.uint64(0xFFFFFFFF00000000)
    keyed |= np.uint64(0xFFFFFFFF) - np.arange(len(keyed), dtype=np.uint64)  # of equal hashes the rightmost is the least
    least = _window_least(keyed, w)
    inside = np.zeros(len(least) + 1, np.int8)
    np.add.at(inside, starts, 1)
    np.add.at(inside, np.minimum(starts + sizes - k - w + 2, len(least)), -1)
    windows = np.flatnonzero(np.cumsum(inside[:-1], dtype=np.int8))
    chosen = least[windows]
    first = np.ones(len(chosen), bool)
    first[1:] = chosen[1:] != chosen[:-1]
    chosen = chosen[first]
    at = (np.uint64(0xFFFFFFFF) - (chosen & np.uint64(0xFFFFFFFF))).astype(np.int64)
    hashes = (chosen >> _TOP).astype(np.uint32)
    bounds = np.searchsorted(at, np.append(starts, starts[-1] + sizes[-1]))
    for n, i in enumerate(long):
        part = slice(bounds[n], bounds[n + 1])
        out[i] = (hashes[part], at[part] - starts[n])
    return out


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    """Jaccard likeness of two arrays of sorted distinct hashes."""
    if not len(a) or not len(b):
        return float(len(a) == len(b))
    both = np.sort(np.concatenate([a, b]))
    shared = int((both[1:] == both[:-1]).sum())
    return shared / (len(both) - shared)


def written(hashes: np.ndarray) -> str:
    return hashes.astype(">u4").tobytes().hex()


def points_of(text: bytes) -> np.ndarray:
    return np.frombuffer(text.decode("utf-8").encode("utf-32-le"), np.uint32)


def fingerprint(docs: DataFrame, k: int = K, w: int = W, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, hashes array<long>, positions array<int>: the operator's general output, without a shuffle."""

    def kernel(batches):
        for batch in batches:
            for part in _blocks(batch):
                found = fingerprints([points_of(t) for t in part.column(1).cast(pa.binary()).to_pylist()], k, w)
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array([h.astype(np.int64) for h, _ in found], pa.list_(pa.int64())), pa.array([p.astype(np.int32) for _, p in found], pa.list_(pa.int32()))],
                    ["doc_id", "hashes", "positions"],
                )

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    return rows.mapInArrow(kernel, "doc_id long, hashes array<long>, positions array<int>")


def _blocks(batch: pa.RecordBatch, rows: int = 500):
    for at in range(0, batch.num_rows, rows):
        yield batch.slice(at, rows)


def with_edits(docs: DataFrame, k: int = K, w: int = W, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprint each text, its edited form (last quarter replaced by the start of the next document) and the next one.

    Documents are dealt to ranges of ids by sampled splitters, so the text moves once. The first document of each range is
    sent to the range before it as well, as that one's last neighbour; the very first closes the circle.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    sized = rows.select("doc_id", F.lit(0).cast("long").alias("tie"), (F.octet_length("text") + 64.0).alias("weight"))
    total = sized.agg(F.coalesce(F.sum("weight"), F.lit(0.0))).first()[0]
    ranges = partitions_for(total, 24e6, 12)
    cuts = weighted_splitters(size_weighted_sample(sized, "doc_id", "tie", "weight", total, 32 * ranges), ranges)["key"].drop_duplicates().to_numpy()
    in_range = range_of(cuts)
    heads = rows.select(in_range("doc_id").alias("range"), F.struct(F.coalesce("doc_id", F.lit(LEAST_ID)).alias("id")).alias("head")).groupBy("range").agg(F.min("head.id").alias("id")).orderBy("range").collect()
    before = {h["id"]: heads[i - 1]["range"] for i, h in enumerate(heads)}  # one entry for each range
    pairs = spark.createDataFrame([(i, r) for i, r in before.items()], "head long, into int")
    dealt = rows.withColumn("range", in_range("doc_id")).join(F.broadcast(pairs), F.coalesce("doc_id", F.lit(LEAST_ID)) == F.col("head"), "left")
    own, sent = F.struct(F.col("range"), F.lit(0).alias("late")), F.struct(F.col("into").alias("range"), F.lit(1).alias("late"))
    dealt = dealt.select("doc_id", "text", F.explode(F.when(F.col("into").isNull(), F.array(own)).otherwise(F.array(own, sent))).alias("to")).select("to.range", "to.late", "doc_id", "text")
    dealt = dealt.repartitionById(len(cuts) + 1, "range").sortWithinPartitions("range", "late", "doc_id", "text")

    def kernel(batches):
        last = None  # (range, id, points, print) still without its next document
        closed = None  # range whose neighbour has been seen
        for batch in batches:
            for part in _blocks(batch):
                ranges_, lates, ids = (part.column(i).to_pylist() for i in range(3))
                points = [points_of(t) for t in part.column(3).cast(pa.binary()).to_pylist()]
                prints = fingerprints(points, k, w)
                todo, edits = [], []
                for r, late, i, p, f in zip(ranges_, lates, ids, points, prints, strict=True):
                    if r == closed:  # a second copy of a repeated head
                        continue
                    if last is not None and last[0] == r:
                        cut = len(last[2]) // 4
                        edits.append(np.concatenate([last[2][: len(last[2]) - cut], p[:cut]]) if cut else last[2])
                        todo.append((last, f))
                    last = (r, i, p, f)
                    if late:
                        last, closed = None, r
                yield from _rows(todo, edits, fingerprints(edits, k, w))

    return dealt.mapInArrow(kernel, SCHEMA)


SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, positions array<int>"


def _rows(todo: list, edits: list, edited: list):
    if not todo:
        return
    out = []
    for ((_, i, points, (hashes, at)), (after, _)), edit, (changed, _) in zip(todo, edits, edited, strict=True):
        own = np.unique(hashes)
        sha = hashlib.sha256(edit.astype("<u4").tobytes().decode("utf-32-le").encode()).hexdigest()
        out.append((i, len(points), sha, written(hashes), written(changed), likeness(own, np.unique(changed)), likeness(own, np.unique(after)), at.astype(np.int32)))
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64(), pa.list_(pa.int32()))
    names = [x.split()[0] for x in SCHEMA.split(", ")]
    yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names)

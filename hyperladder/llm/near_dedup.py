"""MinHash near-dedup with an LSH forest, links confirmed on full shingle sets.

Every text gets the set of its word shingles (48-bit hashes) and one MinHash signature for each tree of the forest. Texts
with equal sets are one class, whose smallest id stands for it. In each tree the classes are sorted by signature; of each
class the next ``neighbours`` in that order are candidates as long as the common prefix has ``depth`` values, so that in a
dense region, where many share that prefix, those with the longest common prefix are tried: the depth adapts itself.
A candidate pair counts as a link only if the full sets pass the threshold.

Confirming goes in rounds. The first takes for each class its likeliest partner; then components are formed, and the later
ones confirm the candidates that still join two components. Last, in regions (classes that share ``depth`` values of a tree)
that hold several components after that, each class outside the region's largest component is compared with the whole region
in blocks, so that a link beyond the window is found too. Nothing is capped: pairs inside a component need no confirming, because they cannot change it.

What can be missed is chance alone. A pair of likeness s shares the first ``depth`` values of no tree with probability
(1 - s ** depth) ** trees: 0.0002 at 0.8 and 0.00001 at 0.85 with 16 trees and depth 4, less above. Beyond the window a pair also needs
signatures that agree to within five standard deviations of the threshold, which one in 3.5 million at the threshold does not.

Edge cases: null counts as empty; a text without words has an empty set, is linked with nothing and is its own component;
with fewer words than a shingle has, the whole sequence is the one shingle; equal sets are linked; repeated rows share an
id and so a component; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperladder.llm.common import fresh, give_back, partitions_for, range_of, release, settle, size_weighted_sample, text_or_empty, weighted_splitters
from hyperladder.llm.graph import components
from hyperladder.llm.textarrays import column_bytes, distinct_in_rows, mixed, spans_of, words

TREES, VALUES, DEPTH, NEIGHBOURS = 16, 8, 4, 5
_BLOCK = 3_000_000
_BITS = 48
_MASK = np.uint64((1 << _BITS) - 1)


def shingle_sets(column: pa.Array, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingles (48 bits) of each text, one after another, and their bounds."""
    raw, at = column_bytes(column)
    w = words(raw, at)
    counts = np.diff(w.bounds)
    n = len(w.hashes)
    rows = np.repeat(np.arange(len(counts)), counts)
    place = np.arange(n) - w.bounds[rows]
    h = w.hashes.copy()
    for k in range(1, size):
        after = np.concatenate([w.hashes[k:], np.zeros(min(k, n), np.uint64)])[:n]
        inside = place + k < counts[rows]
        h = np.where(inside, mixed(h * np.uint64(0x9E3779B97F4A7C15) + after), h)
    starts = place <= np.maximum(counts[rows] - size, 0)
    h, rows = h[starts] & _MASK, rows[starts]
    bounds = np.concatenate([[0], np.cumsum(np.bincount(rows, minlength=len(counts)))])
    return distinct_in_rows(h, bounds, _BITS)


def signatures(values: np.ndarray, bounds: np.ndarray, number: int, seed: int = 5) -> np.ndarray:
    """``number`` minimum hashes (uint32) for each row; rows without values get zeros."""
    full = np.flatnonzero(np.diff(bounds))
    out = np.zeros((len(bounds) - 1, number), np.uint32)
    if not len(full):
        return out
    base = (mixed(values) >> np.uint64(32)).astype(np.uint32)
    rng = np.random.default_rng(seed)
    for j in range(number):
        mask, odd = rng.integers(0, 1 << 32, 2, dtype=np.uint64).astype(np.uint32)
        h = base ^ mask
        h *= odd | np.uint32(1)
        h ^= h >> np.uint32(15)
        h *= np.uint32(0x2C1B3C6D)
        h ^= h >> np.uint32(13)
        out[full, j] = np.minimum.reduceat(h, bounds[:-1][full])
    return out


def described(docs: DataFrame, size: int, trees: int, values: int, id_col: str, text_col: str) -> DataFrame:
    """doc_id, n_shingles, two hashes of the set, signature (trees * values big-endian uint32)."""

    def kernel(batches):
        for batch in batches:
            for a, b in spans_of(batch.column(1), _BLOCK):
                v, bounds = shingle_sets(batch.column(1).slice(a, b - a), size)
                n = np.diff(bounds)
                one, two = mixed(v + np.uint64(7)), mixed(v ^ np.uint64(0xA5A5A5A5A5A5A5A5))
                total = [np.concatenate([[np.uint64(0)], np.cumsum(x)]) for x in (one, two)]
                sums_ = [(t[bounds[1:]] - t[bounds[:-1]]).astype(np.int64) for t in total]
                sig = signatures(v, bounds, trees * values).astype(">u4")
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, b - a), pa.array(n, pa.int64()), pa.array(sums_[0]), pa.array(sums_[1]), pa.array([s.tobytes() for s in sig], pa.binary())], ["doc_id", "n_shingles", "k1", "k2", "sig"]
                )
        give_back()

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    return rows.mapInArrow(kernel, "doc_id long, n_shingles long, k1 long, k2 long, sig binary")


def forest_rows(classes: DataFrame, trees: int, values: int) -> DataFrame:
    """(tree, key, id): the signature of each class in each tree, with its first values as sorting numbers."""
    width = 4 * values
    each = F.explode(F.sequence(F.lit(0), F.lit(trees - 1))).alias("tree")
    rows = classes.select("id", "sig", each).select("id", "tree", F.expr(f"substring(sig, tree * {width} + 1, {width})").alias("key"))
    number = lambda a, n: F.conv(F.hex(F.expr(f"substring(key, {a}, {n})")), 16, 10).cast("long")
    return rows.select("tree", "key", "id", (F.col("tree").cast("long") * F.lit(1 << 32) + number(1, 4)).alias("front"), number(5, 7).alias("next"))


def sorted_neighbours(forest: DataFrame, values: int, depth: int, neighbours: int, total: int) -> DataFrame:
    """(a, b, prefix): classes within ``neighbours`` places of each other in a tree's order that share ``depth`` values.

    Ranges are cut by sampled splitters on the first three values (nearly), so that a region never straddles a cut.
    """
    ranges = partitions_for(total, 100_000, 8)
    sample = size_weighted_sample(forest.withColumn("w", F.lit(1.0)), "front", "next", "w", float(total), 32 * ranges)
    cuts = weighted_splitters(sample, ranges)
    forest = forest.withColumn("range", range_of(cuts["key"].to_numpy(), cuts["tie"].to_numpy())("front", "next"))
    forest = forest.repartitionById(len(cuts) + 1, "range").sortWithinPartitions("tree", "key", "id").select("tree", "key", "id")

    def kernel(batches):
        left = None
        for batch in batches:
            key = np.frombuffer(b"".join(batch.column(1).to_pylist()), ">u4").reshape(-1, values).astype(np.uint32)
            tree, ids = batch.column(0).to_numpy(), batch.column(2).to_numpy()
            if left is not None:
                tree, key, ids = (np.concatenate(x) for x in zip(left, (tree, key, ids), strict=True))
            old = 0 if left is None else len(left[0])
            found = []
            for gap in range(1, min(neighbours, len(ids) - 1) + 1):
                first = np.arange(max(0, old - gap), len(ids) - gap)
                first = first[(key[first] == key[first + gap])[:, :depth].all(1) & (tree[first] == tree[first + gap])]
                prefix = np.logical_and.accumulate(key[first] == key[first + gap], 1).sum(1)
                found.append((np.minimum(ids[first], ids[first + gap]), np.maximum(ids[first], ids[first + gap]), prefix))
            left = (tree[-neighbours:], key[-neighbours:], ids[-neighbours:])
            if found:
                a, b, p = (np.concatenate(x) for x in zip(*found, strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), pa.array(p.astype(np.int32))], ["a", "b", "prefix"])

    return forest.mapInArrow(kernel, "a long, b long, prefix int")


def candidate_texts(docs: DataFrame, ids: DataFrame, id_col: str, text_col: str, bits: int = 1 << 24) -> DataFrame:
    """Rows of ``docs`` whose id may be in ``ids``: a bitmap of fixed size (2 MB) thins them out before the exact join."""
    slot = lambda c: F.pmod(F.xxhash64(c), F.lit(bits))
    maps = ids.select(slot("id").alias("s")).groupBy((F.col("s") / 32768).cast("int").alias("bucket")).agg(F.bitmap_construct_agg(F.pmod("s", F.lit(32768))).alias("bits")).toPandas()  # 512 rows of 4 KB at most
    table = np.zeros(bits // 8, np.uint8)
    for bucket, part in zip(maps["bucket"], maps["bits"], strict=True):
        table[bucket * 4096 : (bucket + 1) * 4096] = np.frombuffer(part, np.uint8)
    shared = docs.sparkSession.sparkContext.broadcast(table)

    @F.arrow_udf("boolean")
    def maybe(s: pa.Array) -> pa.Array:
        at = s.to_numpy()
        return pa.array((shared.value[at >> 3] >> (at & 7).astype(np.uint8)) & 1).cast(pa.bool_())

    rows = docs.select(F.col(id_col).cast("long").alias("id"), text_or_empty(text_col).alias("text"))
    return rows.withColumn("s", slot("id")).where(maybe("s")).select("id", "text")


def sets_of(rows: DataFrame, size: int) -> DataFrame:
    def kernel(batches):
        for batch in batches:
            for a, b in spans_of(batch.column(1), _BLOCK):
                v, bounds = shingle_sets(batch.column(1).slice(a, b - a), size)
                v = v.view(np.uint8).reshape(-1, 8)[:, : _BITS // 8]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array([v[s:e].tobytes() for s, e in zip(bounds[:-1], bounds[1:], strict=True)], pa.binary())], ["id", "set"])
        give_back()

    return rows.mapInArrow(kernel, "id long, set binary")


def unpacked(data: bytes) -> np.ndarray:
    out = np.zeros((len(data) // (_BITS // 8), 8), np.uint8)
    out[:, : _BITS // 8] = np.frombuffer(data, np.uint8).reshape(-1, _BITS // 8)
    return out.view(np.uint64).ravel()


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) with 100 * shared >= percent * union, on full sets."""

    def kernel(batches):
        for batch in batches:
            keep = []
            for one, two in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                small, large = len(one), len(two)
                if min(small, large) * 100 < percent * max(small, large):
                    keep.append(False)
                    continue
                both = np.sort(np.concatenate([unpacked(one), unpacked(two)]))
                shared = int((both[1:] == both[:-1]).sum())
                keep.append(100 * shared >= percent * (len(both) - shared))
            keep = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(keep), batch.column(1).filter(keep)], ["a", "b"])
        give_back()

    one = sets.select(F.col("id").alias("a"), F.col("set").alias("one"))
    two = sets.select(F.col("id").alias("b"), F.col("set").alias("two"))
    return pairs.select("a", "b").join(one.hint("merge"), "a").join(two.hint("merge"), "b").select("a", "b", "one", "two").mapInArrow(kernel, "a long, b long")


def crossing(pairs: DataFrame, labels: DataFrame) -> DataFrame:
    """Pairs whose ends have different labels; a node without a label is its own."""
    la, lb = labels.select(F.col("node").alias("a"), F.col("label").alias("la")), labels.select(F.col("node").alias("b"), F.col("label").alias("lb"))
    return pairs.join(la, "a", "left").join(lb, "b", "left").where(F.coalesce("la", "a") != F.coalesce("lb", "b")).drop("la", "lb")


def wide_regions(forest: DataFrame, labels: DataFrame, classes: DataFrame, sets: DataFrame, trees: int, values: int, depth: int, neighbours: int, percent: int, block_bytes: int = 6_000_000) -> DataFrame:
    """Links beyond the window: in regions (the first ``depth`` values of one tree) with more classes than the window and more
    than one component, the classes outside the largest component against the whole region.

    Regions are cut into blocks of asking and of asked classes by the size of their sets, so that a task holds little whatever
    the region. A pair is compared once, in the first tree that has it in one region. Signatures sort out pairs five standard
    deviations below the threshold, full sets decide, and only links that join two components of a block are returned.
    """
    number = trees * values
    region = forest.select("id", "tree", F.xxhash64("tree", F.expr(f"substring(key, 1, {4 * depth})")).alias("region"))
    marked = region.join(labels.withColumnRenamed("node", "id"), "id", "left").withColumn("label", F.coalesce("label", "id"))
    by_label = marked.groupBy("region", "label").agg(F.count(F.lit(1)).alias("n"))
    mixed_ = by_label.groupBy("region").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("labels"), F.max_by("label", F.struct("n", "label")).alias("main")).where(F.col("n") > neighbours + 1).where("labels > 1")
    inside = marked.join(mixed_.select("region", "main"), "region").join(classes.select("id", "n_shingles"), "id")
    inside = settle(inside.withColumn("asks", F.col("label") != F.col("main")), "regions")
    width = F.col("n_shingles") * (_BITS // 8) + 4 * number
    blocks = lambda amount: F.greatest(F.ceil(amount / block_bytes), F.lit(1)).cast("int")
    grid = inside.groupBy("region").agg(blocks(F.sum(width)).alias("rows"), blocks(F.coalesce(F.sum(F.when(F.col("asks"), width)), F.lit(0))).alias("columns"))
    inside = inside.join(grid, "region")
    own = lambda n, salt: F.pmod(F.xxhash64("id", F.lit(salt)), F.col(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    asked = inside.withColumn("row", own("rows", 1)).withColumn("column", every("columns")).withColumn("query", F.lit(False))
    asking = inside.where("asks").withColumn("column", own("columns", 2)).withColumn("row", every("rows")).withColumn("query", F.lit(True))
    rows = asked.unionByName(asking).select("tree", "region", "row", "column", "query", "asks", "label", "id").join(classes.select("id", "sig"), "id").join(sets, "id")
    share = percent / 100
    least = share - 5 * (share * (1 - share) / number) ** 0.5

    def compare(table: pa.Table) -> pa.Table:
        flag = lambda name: table.column(name).to_numpy(zero_copy_only=False)
        query, asks, tree = flag("query"), flag("asks"), table.column("tree")[0].as_py()
        ids, label = table.column("id").to_numpy(), table.column("label").to_numpy().copy()
        sig = np.frombuffer(b"".join(table.column("sig").to_pylist()), ">u4").reshape(len(ids), -1).astype(np.uint32)
        full = [unpacked(s) for s in table.column("set").to_pylist()]
        size = np.array([len(s) for s in full])
        names, flat = np.unique(np.concatenate(full), return_inverse=True)  # shingles of the block, numbered
        full = np.split(flat.astype(np.int32), np.cumsum(size)[:-1])
        has = np.zeros(len(names), np.int32)
        found, there = [], np.flatnonzero(~query)
        for q in np.flatnonzero(query):
            # of two classes that both ask, the smaller id does
            other = there[(label[there] != label[q]) & (~asks[there] | (ids[there] > ids[q]))]
            other = other[100 * np.minimum(size[other], size[q]) >= percent * np.maximum(size[other], size[q])]
            same = sig[other] == sig[q]
            earlier = same.reshape(len(other), trees, values)[:, :tree, :depth].all(2).any(1)
            other = other[(same.mean(1) >= least) & ~earlier]
            if not len(other):
                continue
            has[full[q]] = 1
            shared = np.add.reduceat(has[np.concatenate([full[o] for o in other])], np.cumsum(size[other]) - size[other])
            has[full[q]] = 0
            for o in other[100 * shared >= percent * (size[other] + size[q] - shared)]:
                if label[o] != label[q]:
                    label[label == label[o]] = label[q]
                    found.append((min(ids[o], ids[q]), max(ids[o], ids[q])))
        a, b = zip(*found, strict=True) if found else ((), ())
        return pa.Table.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    return rows.groupBy("region", "row", "column").applyInArrow(compare, "a long, b long").distinct()


def classes_and_links(docs: DataFrame, size: int = 5, percent: int = 80, trees: int = TREES, values: int = VALUES, depth: int = DEPTH, neighbours: int = NEIGHBOURS, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """(doc_id, n_shingles, class id or null) of every row, and the labels (node, label) of classes that have a link."""
    known = docs.where(F.col(id_col).isNotNull())
    meta = settle(described(known, size, trees, values, id_col, text_col), "described")
    classes = settle(meta.where("n_shingles > 0").groupBy("k1", "k2", "n_shingles").agg(F.min("doc_id").alias("id"), F.first("sig").alias("sig")), "classes")
    total = classes.count() * trees
    forest = forest_rows(classes.select("id", "sig"), trees, values)
    pairs = sorted_neighbours(forest, values, depth, neighbours, total)
    pairs = settle(pairs.groupBy("a", "b").agg(F.count(F.lit(1)).alias("trees"), F.max("prefix").alias("prefix")), "pairs")
    ids = settle(pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id"))).distinct(), "ids")
    sets = settle(sets_of(candidate_texts(known, ids, id_col, text_col).join(ids, "id", "left_semi").dropDuplicates(["id"]), size), "sets")
    best = pairs.groupBy(F.col("b").alias("node")).agg(F.max_by("a", F.struct("trees", "prefix", "a")).alias("a")).select("a", F.col("node").alias("b"))
    first = settle(confirmed(best, sets, percent), "links")
    labels = settle(components(first), "labels")
    rest = crossing(pairs.join(best, ["a", "b"], "left_anti"), labels)
    second = settle(confirmed(rest, sets, percent), "links")
    release(labels, pairs, ids)
    links = first.unionByName(second)
    labels = settle(components(links), "labels")
    wide = settle(wide_regions(forest, labels, classes, sets, trees, values, depth, neighbours, percent), "wide")
    if not wide.isEmpty():
        old, labels = labels, settle(components(links.unionByName(wide)), "labels")
        release(old)
    release(sets, first, second, wide)
    rows = meta.select("doc_id", "n_shingles", "k1", "k2").join(classes.select("k1", "k2", "n_shingles", F.col("id").alias("class_id")), ["k1", "k2", "n_shingles"], "left")
    return rows.select("doc_id", "n_shingles", "class_id"), labels


def near_duplicates(docs: DataFrame, size: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text", **forest) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest id that links reach), kept (it is that id). A null id has no component and stays."""
    rows, labels = classes_and_links(docs, size, percent, id_col=id_col, text_col=text_col, **forest)
    rows = rows.join(labels.select(F.col("node").alias("class_id"), "label"), "class_id", "left")
    rows = rows.select("doc_id", "n_shingles", F.coalesce("label", "class_id", "doc_id").alias("component_id"))
    nameless = docs.where(F.col(id_col).isNull()).select(F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("long").alias("n_shingles"), F.lit(None).cast("long").alias("component_id"))
    return rows.unionByName(nameless).withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def keep_one_each(docs: DataFrame, size: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text", **forest) -> DataFrame:
    """The rows of ``docs`` that stay, with their own columns."""
    key = fresh(docs.columns, "_kept_id")
    kept = near_duplicates(docs, size, percent, id_col, text_col, **forest).where("kept and doc_id is not null").select(F.col("doc_id").alias(key)).distinct()
    rows = docs.withColumn(key, F.col(id_col).cast("long"))
    stay = rows.join(kept, key, "left_semi").unionByName(rows.where(F.col(key).isNull()))
    return stay.select(*[F.col(f"`{c}`") for c in docs.columns])

"""Language-model scoring by prediction by partial matching over bytes.

A byte-context trie of depth ``order`` holds the counts of all training documents. A byte is coded from the longest
context seen in training; a byte not seen there escapes to the next shorter context, whose symbols seen before are
excluded, down to a uniform choice among the bytes left. The escape weight is ``DISCOUNT`` counts for each distinct symbol, taken from their own counts.
Every text has ``order`` start marks before it and one end mark after it, so the scores are log10 probabilities of texts.

The trie is never held in one place. Texts are written once in compressed blocks; a block deals its distinct grams (context and
next byte) with their training counts to ``LANES`` lanes, one row for each lane, so rows grow with the corpus alone. A lane owns all
contexts that end in the same three bytes and so has everything that orders 3 and up need; orders 0 to 2 (at most 244**3
counters, whatever the corpus) are sent to every task. In a lane the rows of up to ``FAN`` blocks are merged, then those of as many
merged ones, until so few are left that one task can build the lane's part of the trie; the answers, one number for each gram, go
back down the same tree to the blocks, which add them up along their texts. No task holds more than ``FAN`` rows of one
lane. The word counts of the unigram base go the same way; a lane's number of known words travels with its first answer, so that
nothing is shuffled for it. Answers are written as distinct values and places among them.

Edge cases: null counts as empty, whose score is that of the end mark; a null id is a training row; repeated rows count each
time; without any training rows every byte is uniform; an empty table gives an empty result; texts of any length are
scored whole.
"""

from __future__ import annotations

import math
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperladder.llm.common import crc_bucket, release, settle, text_or_empty
from hyperladder.llm.textarrays import sums, words
from hyperladder.llm.textblocks import NO_ID, TextBlock, blocks, planes, unplanes

START, END = 0xFF, 0xFE
#: Bytes that can follow: those that occur in UTF-8 (0xC0, 0xC1 and 0xF5 to 0xFF never do) and the end mark.
ALPHABET = 244
#: Orders below this come from the table that every task gets.
LOW = 3
ORDER, BLOCK_BYTES, PART_BYTES = 5, 10_000_000, 1_000_000
#: Lanes that keys are dealt to, and blocks (or merged rows) that one task takes in a lane.
LANES, FAN = 256, 256
#: What a symbol seen in a context gives up to escapes.
DISCOUNT = 0.4
GRAMS, WORDS, LOW_GRAMS = 0, 1, 2


# ---------------------------------------------------------------------------------------------- one block of texts
def grams(raw: np.ndarray, at: np.ndarray, order: int) -> tuple[np.ndarray, np.ndarray]:
    """For each byte to be coded (end marks too) its context and itself in one number, and the bounds of each text's."""
    n = len(at) - 1
    sizes = np.diff(at)
    padded = np.full(len(raw) + n * (order + 1), START, np.uint8)
    opens = at[:-1] + np.arange(n) * (order + 1) + order  # place of each text's first byte
    shift = np.repeat(np.arange(n) * (order + 1) + order, sizes)
    padded[np.arange(len(raw)) + shift] = raw
    padded[opens + sizes] = END
    out = np.zeros(max(0, len(padded) - order), np.uint64)
    for k in range(order + 1):
        out <<= np.uint64(8)
        out |= padded[k : k + len(out)]
    coded = np.ones(len(padded), bool)
    for k in range(1, order + 1):
        coded[opens - k] = False
    return out[coded[order:]], np.concatenate([[0], np.cumsum(sizes + 1)])


def distinct_counts(values: np.ndarray, held: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct values (below 2**63) and how often each occurs where ``held`` is false."""
    marked = np.sort((values << np.uint64(1)) | held)
    new = np.flatnonzero(np.concatenate([[True], marked[1:] != marked[:-1]])) if len(marked) else np.zeros(0, np.int64)
    many = np.diff(np.append(new, len(marked)))
    kept = marked[new]
    value = kept >> np.uint64(1)
    first = np.flatnonzero(np.concatenate([[True], value[1:] != value[:-1]])) if len(value) else new
    trained = np.where(kept & np.uint64(1), 0, many)
    return value[first], np.add.reduceat(trained, first) if len(first) else trained


class Chunk(TextBlock):
    """What one block of texts asks of the shards: distinct grams and words. It is gone through in parts of a few MB."""

    def parts(self, order: int, most: int = PART_BYTES):
        """(first, last document, grams and their bounds, words) of runs of texts."""
        first = 0
        while first < len(self.ids):
            last = max(first + 1, int(np.searchsorted(self.at, self.at[first] + most, "right")) - 1)
            at = self.at[first : last + 1]
            raw = self.raw[at[0] : at[-1]]
            yield first, last, grams(raw, at - at[0], order), words(raw, at - at[0])
            first = last

    def asked(self, order: int) -> tuple[tuple[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]:
        """Sorted distinct grams, and words, with their training counts; flags mark held-out texts."""
        found: tuple[list, list] = ([], [])
        for first, last, (codes, bounds), w in self.parts(order):
            held = self.flags[first:last]
            found[0].append(distinct_counts(codes, np.repeat(held, np.diff(bounds))))
            keys, of = np.unique(w.hashes, return_inverse=True)
            found[1].append((keys, np.bincount(of, np.repeat(~held, np.diff(w.bounds)).astype(float), len(keys)).astype(np.int64)))
        return merged(found[0]), merged(found[1])


def merged(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    keys, of = np.unique(np.concatenate([k for k, _ in parts]), return_inverse=True)
    return keys, np.bincount(of, np.concatenate([n for _, n in parts]), len(keys)).astype(np.int64)


def lane_of(keys: np.ndarray, lanes: int, kind: int) -> np.ndarray:
    own = (keys >> np.uint64(8)) & np.uint64(0xFFFFFF) if kind == GRAMS else keys
    h = (own + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    return ((h >> np.uint64(33)) % np.uint64(lanes)).astype(np.int32)


ASKED = "lane int, block long, kind int, keys binary, counts binary"
ANSWERED = "lane int, block long, kind int, keys binary, answers binary, known long"
_KINDS = (pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.int64())


def _table(rows: list[tuple], schema: str, of=pa.RecordBatch):
    names = [x.split()[0] for x in schema.split(", ")]
    return of.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else [[]] * len(names), _KINDS[: len(names)], strict=True)], names)


def packed(values: np.ndarray) -> bytes:
    """Doubles as their distinct values and the place of each among these: grams of few counts share few answers."""
    own, of = np.unique(values, return_inverse=True)
    return len(own).to_bytes(8, "little") + planes(own) + planes(of.astype(np.uint16 if len(own) <= 1 << 16 else np.uint32))


def unpacked(data: bytes) -> np.ndarray:
    n = int.from_bytes(data[:8], "little")
    return unplanes(data[8 : 8 + 8 * n], "float64")[unplanes(data[8 + 8 * n :], "uint16" if n <= 1 << 16 else "uint32")]


def dealt(keys: np.ndarray, lanes: int, kind: int) -> tuple[np.ndarray, np.ndarray]:
    """The order of sorted keys by (lane, key) and the lanes' bounds."""
    lane = lane_of(keys, lanes, kind)
    by = np.argsort(lane, kind="stable")
    return by, np.searchsorted(lane[by], np.arange(lanes + 1))


def _ask(order: int, lanes: int):
    def of_block(name: int, data: list):
        rows, asked = [], Chunk(*data).asked(order)
        for kind, (keys, counts) in zip((GRAMS, WORDS), asked, strict=True):
            by, bounds = dealt(keys, lanes, kind)
            for i in np.flatnonzero(np.diff(bounds)).tolist():
                part = by[bounds[i] : bounds[i + 1]]
                rows.append((i, name, kind, planes(keys[part]), planes(counts[part].astype(np.uint64))))
        keys, counts = asked[0]
        low, of = np.unique(keys & np.uint64((1 << 8 * LOW) - 1), return_inverse=True)
        rows.append((-1, name, LOW_GRAMS, planes(low), planes(np.bincount(of, counts, len(low)).astype(np.uint64))))
        return _table(rows, ASKED)

    def kernel(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                name, *data = (batch.column(c)[i].as_py() for c in range(5))
                yield of_block(name, data)

    return kernel


def _opened(table: pa.Table) -> tuple[list[np.ndarray], np.ndarray, np.ndarray, np.ndarray]:
    """Keys of each row, the bounds of rows, and the distinct keys of all rows with the place of each key among them."""
    keys = [unplanes(x, "uint64") for x in table.column("keys").to_pylist()]
    own, of = np.unique(np.concatenate(keys), return_inverse=True)
    return keys, np.concatenate([[0], np.cumsum([len(k) for k in keys])]), own, of


def _summed(table: pa.Table, of: np.ndarray, n: int) -> np.ndarray:
    return np.bincount(of, np.concatenate([unplanes(x, "uint64") for x in table.column("counts").to_pylist()]), n)


def _merge(table: pa.Table) -> pa.Table:
    """Rows of one lane, kind and parent to one row of the parent."""
    _, _, own, of = _opened(table)
    total = _summed(table, of, len(own)).astype(np.uint64)
    first = lambda c: table.column(c)[0].as_py()
    return _table([(first("lane"), first("parent"), first("kind"), planes(own), planes(total))], ASKED, pa.Table)


def _hand_down(children: pa.Table, parent: pa.Table) -> pa.Table:
    """Answers of a merged row to the rows that it was merged from."""
    rows = []
    if children.num_rows:
        keys, bounds, _, of = _opened(children)
        found, known = unpacked(parent.column("answers")[0].as_py())[of], parent.column("known")[0].as_py()
        for i, k in enumerate(children.column("keys").to_pylist()):
            rows.append((children.column("lane")[i].as_py(), children.column("block")[i].as_py(), children.column("kind")[i].as_py(), k, packed(found[bounds[i] : bounds[i + 1]]), 0 if i else known))
    return _table(rows, ANSWERED, pa.Table)


# ---------------------------------------------------------------------------------------------- the trie of one shard
class Trie:
    """Contexts of all orders as sorted arrays. ``levels[k]``: grams of k + 1 bytes with counts, contexts with totals.

    ``low`` has the counts of orders below ``LOW``.
    """

    discount = DISCOUNT

    def __init__(self, order: int, low: tuple[np.ndarray, np.ndarray], keys: np.ndarray, counts: np.ndarray):
        self.order, self.levels = order, []
        for k in range(order + 1):
            source = low if k < LOW else (keys, counts)
            self.levels.append(self._level(source[0] & np.uint64((1 << 8 * (k + 1)) - 1), source[1]))
        for k in range(1, order + 1):
            level, below = self.levels[k], self.levels[k - 1]
            suffix = np.uint64((1 << 8 * k) - 1)
            at = np.searchsorted(below["grams"], level["grams"] & suffix)
            shared = np.add.reduceat(below["counts"][at], level["first"]) if len(at) else np.zeros(0)
            parent = np.searchsorted(below["contexts"], level["contexts"] & (suffix >> np.uint64(8)))
            level["rest"] = below["total"][parent] - shared if len(at) else shared  # what the shorter context has beyond the symbols seen here
            level["rest_kinds"] = below["kinds"][parent] - level["kinds"] if len(at) else shared

    @staticmethod
    def _level(values: np.ndarray, counts: np.ndarray) -> dict[str, np.ndarray]:
        values, counts = values[counts > 0], counts[counts > 0]
        grams_, of = np.unique(values, return_inverse=True)
        total = np.bincount(of, counts, len(grams_))
        contexts, first = np.unique(grams_ >> np.uint64(8), return_index=True)
        return {"grams": grams_, "counts": total, "contexts": contexts, "first": first, "total": np.add.reduceat(total, first) if len(first) else total, "kinds": np.diff(np.append(first, len(grams_))).astype(float)}

    def log10(self, keys: np.ndarray) -> np.ndarray:
        """log10 probability of the last byte of each gram after the bytes before it."""
        out, open_ = np.zeros(len(keys)), np.arange(len(keys))
        rest = np.full(len(keys), np.nan)  # total and kinds left by exclusion; NaN: no longer context was seen
        kinds = np.full(len(keys), np.nan)
        for k in range(self.order, -1, -1):
            level = self.levels[k]
            if not len(level["contexts"]) or not len(open_):
                continue
            gram = keys[open_] & np.uint64((1 << 8 * (k + 1)) - 1)
            at = np.minimum(np.searchsorted(level["contexts"], gram >> np.uint64(8)), len(level["contexts"]) - 1)
            seen = np.flatnonzero(level["contexts"][at] == gram >> np.uint64(8))
            rows, at, gram = open_[seen], at[seen], gram[seen]
            total = np.where(np.isnan(rest[rows]), level["total"][at], rest[rows])
            several = np.where(np.isnan(kinds[rows]), level["kinds"][at], kinds[rows])
            edge = np.minimum(np.searchsorted(level["grams"], gram), len(level["grams"]) - 1)
            hit = level["grams"][edge] == gram
            out[rows[hit]] += np.log10((level["counts"][edge[hit]] - self.discount) / total[hit])
            miss = np.flatnonzero(~hit)
            paid = miss[total[miss] > 0]
            out[rows[paid]] += np.log10(self.discount * several[paid] / total[paid])
            if k:
                rest[rows[miss]], kinds[rows[miss]] = level["rest"][at[miss]], level["rest_kinds"][at[miss]]
            closed = np.zeros(len(keys), bool)
            closed[rows[hit]] = True
            open_ = open_[~closed[open_]]
        known = self.levels[0]["kinds"]
        out[open_] -= math.log10(ALPHABET - (float(known[0]) if len(known) else 0))
        return out


def _answer(order: int, low):
    """All rows of one lane and kind to their answers: log10 probability of a gram, training count of a word."""

    def kernel(table: pa.Table) -> pa.Table:
        keys, bounds, own, of = _opened(table)
        total, kind = _summed(table, of, len(own)), table.column("kind")[0].as_py()
        found = (Trie(order, low.value, own, total).log10(own) if kind == GRAMS else total)[of]
        lane, blocks_, raw = table.column("lane")[0].as_py(), table.column("block").to_pylist(), table.column("keys").to_pylist()
        known = int((total > 0).sum()) if kind == WORDS else 0
        return _table([(lane, blocks_[i], kind, raw[i], packed(found[bounds[i] : bounds[i + 1]]), 0 if i else known) for i in range(len(keys))], ANSWERED, pa.Table)

    return kernel


def answered(asked: DataFrame, groups: int, order: int, low, fan: int = FAN) -> tuple[DataFrame, list[DataFrame]]:
    """Answers of all rows (ANSWERED), by merging lanes upwards and handing answers down, and what was settled on the way. One row of
    each lane has the number of its known words."""
    if groups <= fan:
        return asked.groupBy("lane", "kind").applyInArrow(_answer(order, low), ANSWERED), []
    parents = -(-groups // fan)
    dealt = asked.withColumn("parent", F.pmod(F.xxhash64("block", F.lit(groups)), F.lit(parents)))
    merged_ = settle(dealt.groupBy("lane", "kind", "parent").applyInArrow(_merge, ASKED), "merged")
    above, more = answered(merged_, parents, order, low, fan)
    above = above.withColumnRenamed("block", "parent")
    return dealt.groupBy("lane", "kind", "parent").cogroup(above.groupBy("lane", "kind", "parent")).applyInArrow(_hand_down, ANSWERED), [merged_, *more]


def lookup(keys: np.ndarray, values: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Values of sorted distinct ``keys`` at ``wanted`` (all of them present): one probe of a hash table, a search for the few that collide."""
    bits = max(4, int(len(keys)).bit_length() + 3)
    mult, down = np.uint64(0x9E3779B97F4A7C15), np.uint64(64 - bits)
    place = np.zeros(1 << bits, np.int32)
    place[((keys * mult) >> down).astype(np.int64)] = np.arange(len(keys), dtype=np.int32)
    at = place[((wanted * mult) >> down).astype(np.int64)]
    wrong = np.flatnonzero(keys[at] != wanted)
    at[wrong] = np.searchsorted(keys, wanted[wrong])
    return values[at]


def _add_up(order: int, lanes: int):
    kinds = (pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.int64())

    def kernel(texts: pa.Table, answers: pa.Table) -> pa.Table:
        out: list[tuple] = []
        if texts.num_rows:
            block = Chunk(*(texts.column(c)[0].as_py() for c in ("ids", "sizes", "texts", "flags")))
            by = {(k, i): data for k, i, data in zip(*(answers.column(c).to_pylist() for c in ("kind", "lane", "answers")), strict=True)}
            table, vocabulary = [], sum(answers.column("known").to_pylist())
            for kind, (keys, _) in zip((GRAMS, WORDS), block.asked(order), strict=True):
                ask, bounds = dealt(keys, lanes, kind)
                found = np.zeros(len(keys))
                for i in np.flatnonzero(np.diff(bounds)).tolist():
                    found[ask[bounds[i] : bounds[i + 1]]] = unpacked(by.pop((kind, i)))
                table.append((keys, found))
            for first, last, (codes, bounds), w in block.parts(order):
                score = np.add.reduceat(lookup(*table[0], codes), bounds[:-1])
                known = lookup(*table[1], w.hashes) if len(w.hashes) else np.zeros(0)
                out.append((block.ids[first:last], block.flags[first:last], np.diff(w.bounds) + 1, sums((known > 0).astype(np.int64), w.bounds), sums(np.log10(known + 1.0), w.bounds), score, np.zeros(last - first, np.int64)))
            out[0][-1][0] = vocabulary  # of the lanes that answer this block first, on its first row
        columns = [np.concatenate(c) for c in zip(*out, strict=True)] if out else [[]] * len(SCORED)
        ids = pa.array(columns[0], kinds[0], mask=columns[0] == NO_ID) if out else pa.array([], kinds[0])
        return pa.Table.from_arrays([ids, *[pa.array(c, t) for c, t in zip(columns[1:], kinds[1:], strict=True)]], SCORED)

    return kernel


SCORED = ["doc_id", "held_out", "n_tokens", "n_known", "log_counts", "score", "vocabulary"]


def score(docs: DataFrame, order: int = ORDER, block_bytes: int = BLOCK_BYTES, train=None, lanes: int = LANES, fan: int = FAN, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score; ``train`` is a column over doc_id, true for rows to learn from."""
    if not LOW <= order <= 6:
        raise ValueError("order must be 3 to 6")
    spark = docs.sparkSession
    train = crc_bucket("doc_id", 7) != 2 if train is None else train
    rows = blocks(docs, block_bytes, id_col, text_col, flag=~F.coalesce(train, F.lit(True)))
    asked, number = settle(rows.mapInArrow(_ask(order, lanes), ASKED), "grams", "zstd"), rows.count()

    def opened(batches):
        for batch in batches:
            for keys, counts in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                yield pa.RecordBatch.from_arrays([pa.array(unplanes(keys, "uint64").astype(np.int64)), pa.array(unplanes(counts, "uint64").astype(np.int64))], ["gram", "n"])

    low = asked.where(F.col("kind") == LOW_GRAMS).select("keys", "counts").mapInArrow(opened, "gram long, n long")
    low = low.groupBy("gram").agg(F.sum("n").alias("n")).where("n > 0").toPandas().sort_values("gram")  # at most ALPHABET ** 3 rows
    shared = spark.sparkContext.broadcast((low["gram"].to_numpy(dtype=np.uint64), low["n"].to_numpy(dtype=float)))
    answers, used = answered(asked.where(F.col("kind") != LOW_GRAMS), number, order, shared, fan)
    answers = answers.select("lane", "block", "kind", "answers", "known")  # a block knows its keys
    pairs = rows.repartition(max(1, number), "block").groupBy("block").cogroup(answers.repartition(max(1, number), "block").groupBy("block"))
    scored = settle(pairs.applyInArrow(_add_up(order, lanes), "doc_id long, held_out boolean, n_tokens long, n_known long, log_counts double, score double, vocabulary long"), "scored")
    for table in (asked, rows, *used):
        release(table)
    learnt = ~F.col("held_out")
    tokens, ends, vocabulary = scored.agg(F.coalesce(F.sum(F.when(learnt, F.col("n_tokens"))), F.lit(0)), F.count_if(learnt), F.coalesce(F.sum("vocabulary"), F.lit(0))).first()
    vocabulary += ends > 0  # the end of a text is a token too
    base = F.col("log_counts") + F.lit(math.log10(ends + 1)) - F.col("n_tokens") * F.lit(math.log10(tokens + vocabulary + 1))
    return scored.select("doc_id", "held_out", "n_tokens", (F.col("n_known") + F.lit(int(ends > 0))).alias("n_known"), F.lit(int(tokens)).cast("long").alias("train_tokens"), base.alias("base_score"), "score")


# ---------------------------------------------------------------------------------------------- one text, byte by byte
class AdaptiveModel:
    """The same model with plain dictionaries: it can be pretrained, and it can learn each byte after coding it."""

    def __init__(self, order: int = ORDER):
        self.order, self.seen = order, defaultdict(lambda: defaultdict(int))

    def learn(self, text: bytes) -> None:
        history = bytes([START]) * self.order
        for symbol in (*text, END):
            self._count(history, symbol)
            history = (history + bytes([symbol]))[1:] if self.order else b""

    def _count(self, history: bytes, symbol: int) -> None:
        for k in range(self.order + 1):
            self.seen[history[len(history) - k :]][symbol] += 1

    def log10(self, history: bytes, symbol: int) -> float:
        out, excluded = 0.0, set()
        for k in range(self.order, -1, -1):
            here = self.seen.get(history[len(history) - k :])
            if not here:
                continue
            left = {s: n for s, n in here.items() if s not in excluded}
            if not left:
                continue
            total = sum(left.values())
            if symbol in left:
                return out + math.log10((left[symbol] - DISCOUNT) / total)
            out += math.log10(DISCOUNT * len(left) / total)
            excluded |= set(left)
        return out - math.log10(ALPHABET - len(excluded))

    def score(self, text: bytes, adapt: bool = False) -> float:
        history, out = bytes([START]) * self.order, 0.0
        for symbol in (*text, END):
            out += self.log10(history, symbol)
            if adapt:
                self._count(history, symbol)
            history = (history + bytes([symbol]))[1:] if self.order else b""
        return out


def adaptive_score(docs: DataFrame, order: int = ORDER, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, score: each text coded on its own by a model that starts empty and learns as it goes."""

    def kernel(batches):
        for batch in batches:
            found = [AdaptiveModel(order).score(t.encode(), adapt=True) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.float64())], ["doc_id", "score"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    return rows.mapInArrow(kernel, "doc_id long, score double")

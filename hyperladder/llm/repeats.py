"""Removal of long repeated passages, exact at every byte, by interval trees over sharded suffixes.

A string of ``length`` bytes that two documents share has the same anchor in both: the smallest hash among its runs of
``gram`` bytes (the rightmost of equal ones). So suffixes can be dealt by anchor: all occurrences of a string that is long
enough meet in one shard, and no pair of documents is ever compared.

1. Texts are written once in compressed blocks of a few MB. Each block lists its distinct anchors; shards answer with one bit
   for each: does another block, or another document of this one, have it?
2. Blocks send the surroundings of the anchors that others have (the stretch of starts that have this anchor, and what
   the strings from there cover). Of exact copies only the one with the smallest id takes part; the others are covered whole.
3. A shard lays the distinct surroundings of anchors end to end, builds an enhanced suffix array, scans its interval tree
   with a stack and keeps the left-diverse nodes: maximal repeat groups with all their occurrences. An occurrence in a
   document whose id is above the group's smallest is covered.
4. Covered stretches go back to the blocks, which cut them out.

Edge cases: null counts as empty; texts shorter than ``length`` lose nothing; matches never cross documents, and repeats
inside one document stay; rows with the same id do not count as each other's original; a null id counts as larger than any
other, and rows with null ids are not each other's original; an empty table gives an empty result; texts of any length are
searched whole.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperladder.llm.common import join_groups, partitions_for, settle, text_or_empty
from hyperladder.llm.suffixes import SuffixArray, intervals, maximal_repeats
from hyperladder.llm.textarrays import column_bytes, spans_of
from hyperladder.llm.textblocks import NO_ID, TextBlock, blocks, planes, unplanes
from hyperladder.llm.winnowing import _gram_hashes, _window_least

LENGTH, GRAM = 50, 20
BLOCK_BYTES = 2_500_000
_LOW = np.uint64(0xFFFFFFFF)


class Block(TextBlock):
    def digests(self) -> list[bytes]:
        return [hashlib.blake2b(self.raw[a:b].tobytes(), digest_size=16).digest() for a, b in zip(self.at[:-1], self.at[1:], strict=True)]

    def anchors(self, length: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """For each anchor: its hash, its place, and the first and last start (places in the block) of strings that have it."""
        none = np.zeros(0, np.int64)
        if len(self.raw) < length:
            return np.zeros(0, np.uint64), none, none, none
        hashes = _gram_hashes(self.raw, gram)
        keyed = (hashes & ~_LOW) | (_LOW - np.arange(len(hashes), dtype=np.uint64))
        least = _window_least(keyed, length - gram + 1)
        del keyed
        inside = np.zeros(len(least) + 1, np.int32)
        long = np.flatnonzero(self.sizes >= length)
        np.add.at(inside, self.at[:-1][long], 1)
        np.add.at(inside, self.at[1:][long] - length + 1, -1)
        starts = np.flatnonzero(np.cumsum(inside[:-1]))
        if not len(starts):
            return np.zeros(0, np.uint64), none, none, none
        chosen = least[starts]
        new = np.flatnonzero(np.concatenate([[True], (chosen[1:] != chosen[:-1]) | (np.diff(starts) > 1)]))
        place = (_LOW - (chosen[new] & _LOW)).astype(np.int64)
        return hashes[place], place, starts[new], np.append(starts[new[1:] - 1], starts[-1])

    def documents(self, places: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.at, places, "right") - 1


def _shard(hashes: np.ndarray, shards: int) -> np.ndarray:
    return ((hashes >> np.uint64(20)) % np.uint64(shards)).astype(np.int32)


def _listed(block: Block, length: int, gram: int, shards: int):
    """Distinct anchors of a block in order of (shard, hash), the shards' bounds, which of them two documents of it have, and all anchors."""
    hashes, place, first, last = block.anchors(length, gram)
    doc = block.ids[block.documents(place)] if len(place) else place
    own, of = np.unique(hashes, return_inverse=True)
    low, high = np.full(len(own), NO_ID), np.full(len(own), -(1 << 63))
    np.minimum.at(low, of, doc)
    np.maximum.at(high, of, doc)
    shard = _shard(own, shards)
    order = np.argsort(shard, kind="stable")
    return own[order], np.searchsorted(shard[order], np.arange(shards + 1)), (low != high)[order], order, of, (hashes, place, first, last)


def _ask(length: int, gram: int, shards: int):
    def kernel(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                name, *data = (batch.column(c)[i].as_py() for c in range(4))
                keys, bounds, several, *_ = _listed(Block(*data), length, gram, shards)
                used = np.flatnonzero(np.diff(bounds)).tolist()
                rows = [(s, name, planes(keys[bounds[s] : bounds[s + 1]]), np.packbits(several[bounds[s] : bounds[s + 1]]).tobytes()) for s in used]
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), pa.int64(), pa.binary(), pa.binary()), strict=True)], ["shard", "block", "keys", "several"])

    return kernel


def _answer(table: pa.Table) -> pa.Table:
    keys = [unplanes(k, "uint64") for k in table.column("keys").to_pylist()]
    several = [np.unpackbits(np.frombuffer(s, np.uint8), count=len(k)) for s, k in zip(table.column("several").to_pylist(), keys, strict=True)]
    _, of, times = np.unique(np.concatenate(keys), return_inverse=True, return_counts=True)
    within = np.bincount(of, np.concatenate(several), len(times)) > 0
    shared = ((times > 1) | within)[of]
    ends = np.cumsum([len(k) for k in keys])
    bits = [np.packbits(shared[e - len(k) : e]).tobytes() for k, e in zip(keys, ends, strict=True)]
    return pa.Table.from_arrays([table.column("block"), table.column("shard"), pa.array(bits, pa.binary())], ["block", "shard", "bits"])


# ---------------------------------------------------------------------------------------- surroundings of anchors
def _gather(data: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    ends = np.cumsum(sizes)
    return data[np.repeat(starts - (ends - sizes), sizes) + np.arange(int(ends[-1]) if len(ends) else 0)]


def _send(length: int, gram: int, shards: int):
    names = ["shard", "block", "hashes", "docs", "ids", "starts", "runs", "texts"]
    kinds = (pa.int32(), pa.int64(), *[pa.binary()] * 6)

    def kernel(texts: pa.Table, answers: pa.Table) -> pa.Table:
        rows = []
        if texts.num_rows and answers.num_rows:
            block = Block(*(texts.column(c)[0].as_py() for c in ("ids", "sizes", "texts")))
            keys, bounds, _, order, of, (hashes, place, first, last) = _listed(block, length, gram, shards)
            shared = np.zeros(len(keys), bool)
            copies = np.zeros(len(block.ids), bool)
            for s, bits in zip(answers.column("shard").to_pylist(), answers.column("bits").to_pylist(), strict=True):
                if s < 0:  # documents that are copies of another one with a smaller id
                    copies[np.frombuffer(bits, "<i4")] = True
                else:
                    shared[bounds[s] : bounds[s + 1]] = np.unpackbits(np.frombuffer(bits, np.uint8), count=int(bounds[s + 1] - bounds[s]))
            mask = np.empty(len(keys), bool)
            mask[order] = shared
            doc = block.documents(place)
            use = np.flatnonzero(mask[of] & ~copies[doc]) if len(of) else np.zeros(0, np.int64)
            hashes, first, last, doc = hashes[use], first[use], last[use], doc[use]
            shard = _shard(hashes, shards)
            by = np.argsort(shard, kind="stable")
            hashes, first, last, doc, shard = hashes[by], first[by], last[by], doc[by], shard[by]
            cuts = np.searchsorted(shard, np.arange(shards + 1))
            name, packer = texts.column("block")[0].as_py(), zstandard.ZstdCompressor(level=1)
            for s in np.flatnonzero(np.diff(cuts)).tolist():
                part = slice(cuts[s], cuts[s + 1])
                runs = last[part] - first[part] + 1
                begin = first[part] - (first[part] > block.at[doc[part]])  # one byte more in front, where there is one
                sizes = last[part] + length - begin
                known = (first[part] > begin).astype(np.uint8) << 7
                body = np.stack([begin, sizes])
                text = packer.compress(_gather(block.raw, *body).tobytes())
                rows.append((s, name, planes(hashes[part]), planes(doc[part].astype(np.uint32)), planes(block.ids[doc[part]].astype(np.uint64)), planes((first[part] - block.at[doc[part]]).astype(np.uint32)), (runs.astype(np.uint8) | known).tobytes(), text))
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else [[]] * 8, kinds, strict=True)], names)

    return kernel


class Shard:
    """All surroundings that one shard got, by class: equal surroundings of one anchor.

    ``order`` lists occurrences by class, ``first`` bounds the classes in it, ``low`` is the smallest id of each. A class of several
    documents repeats its whole surroundings. Classes of one anchor may also share parts: these come from the interval tree.
    """

    def __init__(self, table: pa.Table, length: int):
        get = lambda c, kind: np.concatenate([unplanes(x, kind) for x in table.column(c).to_pylist()])
        self.length = length
        self.row = np.repeat(np.arange(table.num_rows), [len(x) for x in table.column("runs").to_pylist()])
        self.docs, self.ids, self.starts = get("docs", "uint32"), get("ids", "uint64").astype(np.int64), get("starts", "uint32").astype(np.int64)
        runs = np.frombuffer(b"".join(table.column("runs").to_pylist()), np.uint8)
        self.known, self.runs = (runs >> 7).astype(np.int64), (runs & 127).astype(np.int64)
        sizes = self.known + self.runs + length - 1
        unpack = zstandard.ZstdDecompressor()
        self.raw = np.frombuffer(b"".join(unpack.decompress(x) for x in table.column("texts").to_pylist()), np.uint8)
        self.at, self.sizes = np.cumsum(sizes) - sizes, sizes
        hashes = self._anchors = get("hashes", "uint64")
        mark = self._marks() ^ (hashes * np.uint64(0xBF58476D1CE4E5B9)) ^ (runs.astype(np.uint64) << np.uint64(56))
        self.order = np.argsort(mark, kind="stable")
        new = np.concatenate([[True], mark[self.order[1:]] != mark[self.order[:-1]]])
        self._compare(np.flatnonzero(~new))
        self.first = np.append(np.flatnonzero(new), len(mark))
        self.which = self.order[self.first[:-1]]  # one occurrence of each class
        self.of = np.repeat(np.arange(len(self.which)), np.diff(self.first))  # class of each place in ``order``
        self.low = np.minimum.reduceat(self.ids[self.order], self.first[:-1])
        high = np.maximum.reduceat(self.ids[self.order], self.first[:-1])
        self.several = self.low != high
        anchor, of = np.unique(hashes[self.which], return_inverse=True)
        lowest, highest = np.full(len(anchor), NO_ID), np.full(len(anchor), -(1 << 63))
        np.minimum.at(lowest, of, self.low)
        np.maximum.at(highest, of, high)
        # anchors of one document only repeat nothing; those of one class are that class
        self.tree = np.flatnonzero((lowest != highest)[of] & (np.bincount(of) > 1)[of])

    def _compare(self, places: np.ndarray, step: int = 1 << 13) -> None:
        """Byte by byte, surroundings with the mark of the one before them in order must be that one."""
        for first in range(0, len(places), step):
            one, two = self.order[places[first : first + step]], self.order[places[first : first + step] - 1]
            same = (self.sizes[one] == self.sizes[two]).all() and (self._anchors[one] == self._anchors[two]).all()
            if not same or (_gather(self.raw, self.at[one], self.sizes[one]) != _gather(self.raw, self.at[two], self.sizes[two])).any():
                raise RuntimeError("two different surroundings have one 64-bit mark: run with another gram length")

    def _marks(self, step: int = 1 << 20) -> np.ndarray:
        power = np.full(int(self.sizes.max()), np.uint64(0x9E3779B97F4A7C15), np.uint64)
        power[0] = 1
        power = np.multiply.accumulate(power)
        out, first = np.empty(len(self.sizes), np.uint64), 0
        while first < len(self.sizes):
            last = max(first + 1, int(np.searchsorted(self.at, self.at[first] + step)))
            at = self.at[first:last] - self.at[first]
            raw = self.raw[self.at[first] : self.at[last - 1] + self.sizes[last - 1]].astype(np.uint64) + np.uint64(1)
            raw *= power[np.arange(len(raw)) - np.repeat(at, self.sizes[first:last])]
            out[first:last] = np.add.reduceat(raw, at)
            first = last
        return out

    def parts(self, step: int = 1 << 20):
        """Maximal repeats among classes of one anchor, some MB of surroundings at a time: sizes, and classes and offsets with bounds."""
        by = self.tree[np.argsort(self._anchor_of(self.tree), kind="stable")]
        anchors = self._anchor_of(by)
        width = self.sizes[self.which[by]]
        total, begin = np.cumsum(width), 0
        while begin < len(by):
            end = max(begin + 1, int(np.searchsorted(total, (total[begin - 1] if begin else 0) + step)))
            while end < len(by) and anchors[end] == anchors[end - 1]:  # an anchor is never cut
                end = int(np.searchsorted(anchors, anchors[end - 1], "right"))
            yield self._repeats(by[begin:end])
            begin = end

    def _anchor_of(self, classes: np.ndarray) -> np.ndarray:
        return self._anchors[self.which[classes]]

    def _repeats(self, classes: np.ndarray):
        take = self.which[classes]
        known = self.known[take]
        data = _gather(self.raw, self.at[take] + known, self.sizes[take] - known)
        bounds = np.concatenate([[0], np.cumsum(self.sizes[take] - known)])
        array = SuffixArray(data, bounds)
        found = list(intervals(array.prefix, self.length))
        if not found:
            return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(1, np.int64)
        begin, end, size = (np.array(x) for x in zip(*found, strict=True))
        # surroundings end where their anchor's do, so what stands before their first byte never joins two of them
        before = np.concatenate([[-1], data[:-1].astype(np.int64)])
        before[bounds[:-1]] = -1
        ordered = before[array.order]
        differs = np.concatenate([[0], np.cumsum((ordered[1:] != ordered[:-1]) | (ordered[1:] < 0) | (ordered[:-1] < 0))])
        keep = differs[end] != differs[begin]
        begin, end, size = begin[keep], end[keep], size[keep]
        many = end - begin + 1
        cuts = np.concatenate([[0], np.cumsum(many)])
        places = array.order[np.repeat(begin - cuts[:-1], many) + np.arange(cuts[-1])]
        own = np.searchsorted(bounds, places, "right") - 1
        return size, classes[own], places - bounds[own], cuts

    def covered(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Occurrence, first and last + 1 byte (in its document) of all that an occurrence with a smaller id repeats."""
        late = self.order[self.ids[self.order] > self.low[self.of]]  # whole, thanks to their own class
        out = [(late, self.starts[late], self.starts[late] + self.runs[late] + self.length - 1)]
        for size, classes, offsets, cuts in self.parts():
            if not len(size):
                continue
            least = np.minimum.reduceat(self.low[classes], cuts[:-1])
            many = np.diff(cuts)
            hit = np.flatnonzero(self.low[classes] > np.repeat(least, many))
            size, classes, offsets = np.repeat(size, many)[hit], classes[hit], offsets[hit]
            wide = self.first[classes + 1] - self.first[classes]  # those of the class with its smallest id; the others are covered
            who = self.order[np.repeat(self.first[classes] - (np.cumsum(wide) - wide), wide) + np.arange(int(wide.sum()))]
            lowest = self.ids[who] == np.repeat(self.low[classes], wide)
            who, begin = who[lowest], np.repeat(offsets, wide)[lowest]
            begin = begin + self.starts[who]
            out.append((who, begin, begin + np.repeat(size, wide)[lowest]))
        return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def _cover(length: int):
    names = ["block", "docs", "starts", "ends"]
    kinds = (pa.int64(), pa.binary(), pa.binary(), pa.binary())

    def kernel(table: pa.Table) -> pa.Table:
        shard = Shard(table, length)
        who, begin, end = shard.covered()
        rows = shard.row[who]
        order = np.lexsort((begin, shard.docs[who], rows))
        who, begin, end, rows = who[order], begin[order], end[order], rows[order]
        out = []
        if len(who):  # stretches that touch become one
            place = rows << 32 | shard.docs[who].astype(np.int64)
            new = np.concatenate([[True], (place[1:] != place[:-1])])
            top = _running_max(end, new)
            new[1:] |= begin[1:] > top[:-1]
            at = np.flatnonzero(new)
            end = np.maximum.reduceat(end, at)
            who, begin, rows = who[at], begin[at], rows[at]
            cuts = np.searchsorted(rows, np.arange(table.num_rows + 1))
            for r in np.flatnonzero(np.diff(cuts)).tolist():
                part = slice(cuts[r], cuts[r + 1])
                out.append((table.column("block")[r].as_py(), planes(shard.docs[who[part]]), planes(begin[part].astype(np.uint32)), planes(end[part].astype(np.uint32))))
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True) if out else [[]] * 4, kinds, strict=True)], names)

    return kernel


def _running_max(values: np.ndarray, new: np.ndarray) -> np.ndarray:
    """Running maximum that starts afresh where ``new`` is true."""
    group = np.cumsum(new)
    step = int(values.max()) + 1
    return np.maximum.accumulate(values + group * step) - group * step


# ------------------------------------------------------------------------------------------------------- cutting
RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept_text binary"


def _cut(length: int, with_text: bool):
    def kernel(texts: pa.Table, covers: pa.Table) -> pa.Table:
        rows = []
        if texts.num_rows:
            block = Block(*(texts.column(c)[0].as_py() for c in ("ids", "sizes", "texts")))
            change = np.zeros(len(block.raw) + 1, np.int32)
            for docs, starts, ends in zip(*(covers.column(c).to_pylist() for c in ("docs", "starts", "ends")), strict=True):
                if starts is None:  # whole documents
                    who = np.frombuffer(docs, "<i4")
                    who = who[block.sizes[who] >= length]
                    begin, end = block.at[who], block.at[who + 1]
                else:
                    who = unplanes(docs, "uint32").astype(np.int64)
                    begin, end = (block.at[who] + unplanes(x, "uint32").astype(np.int64) for x in (starts, ends))
                np.add.at(change, begin, 1)
                np.add.at(change, end, -1)
            gone = np.cumsum(change[:-1]) > 0
            for i, (a, b) in enumerate(zip(block.at[:-1], block.at[1:], strict=True)):
                own = gone[a:b]
                kept = block.raw[a:b][~own].tobytes()
                spans = int(own[:1].sum() + (own[1:] & ~own[:-1]).sum())
                name = int(block.ids[i])
                rows.append((None if name == NO_ID else name, int(b - a), int(own.sum()), spans, hashlib.sha256(kept).hexdigest(), kept if with_text else None))
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary())
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else [[]] * 6, kinds, strict=True)], [x.split()[0] for x in RESULT.split(", ")])

    return kernel


def _digest_rows(batches):
    for batch in batches:
        for i in range(batch.num_rows):
            name, *data = (batch.column(c)[i].as_py() for c in range(4))
            block = Block(*data)
            n = len(block.ids)
            yield pa.RecordBatch.from_arrays([pa.array([name] * n, pa.int64()), pa.array(np.arange(n, dtype=np.int32)), pa.array(block.ids), pa.array(block.digests(), pa.binary())], ["block", "number", "doc_id", "digest"])


def copies_of(texts: DataFrame) -> DataFrame:
    """(block, docs): numbers of the documents whose text a document with a smaller id has too."""
    digests = settle(texts.mapInArrow(_digest_rows, "block long, number int, doc_id long, digest binary"), "digests")
    groups = digests.groupBy("digest").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("group_size")).where("group_size > 1")
    late = join_groups(digests, settle(groups, "copies"), "digest", "group_size").where("doc_id > least")

    def packed(table: pa.Table) -> pa.Table:
        return pa.Table.from_arrays([table.column("block")[:1].combine_chunks(), pa.array([table.column("number").to_numpy().astype("<i4").tobytes()])], ["block", "docs"])

    return late.select("block", "number").groupBy("block").applyInArrow(packed, "block long, docs binary")


def shared_surroundings(docs: DataFrame, length: int, gram: int, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Blocks, copies, and the surroundings of shared anchors by shard."""
    if not gram < length <= 100 or length - gram > 100:
        raise ValueError("strings of at most 100 bytes, longer than the gram")
    texts = blocks(docs, BLOCK_BYTES, id_col, text_col)
    total = texts.agg(F.coalesce(F.sum(F.octet_length("texts")), F.lit(0))).first()[0]
    shards = partitions_for(total, 1.5e6, 8)
    copies = settle(copies_of(texts), "copies")
    asked = texts.mapInArrow(_ask(length, gram, shards), "shard int, block long, keys binary, several binary")
    answers = settle(asked.repartition(shards, "shard").groupBy("shard").applyInArrow(_answer, "block long, shard int, bits binary"), "bits")
    answers = answers.unionByName(copies.select("block", F.lit(-1).alias("shard"), F.col("docs").alias("bits")))
    sent = texts.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(_send(length, gram, shards), "shard int, block long, hashes binary, docs binary, ids binary, starts binary, runs binary, texts binary")
    return texts, copies, sent


def cut_repeats(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and kept_text, the bytes left)."""
    texts, copies, sent = shared_surroundings(docs, length, gram, id_col, text_col)
    covers = settle(sent.groupBy("shard").applyInArrow(_cover(length), "block long, docs binary, starts binary, ends binary"), "covers")
    covers = covers.unionByName(copies.select("block", "docs", F.lit(None).cast("binary").alias("starts"), F.lit(None).cast("binary").alias("ends")))
    out = texts.groupBy("block").cogroup(covers.groupBy("block")).applyInArrow(_cut(length, with_text), RESULT)
    return out if with_text else out.drop("kept_text")


# ------------------------------------------------------------------------------------------------- whole groups
def _level_anchors(level: int, gram: int):
    """(doc_id, key, hash, first, runs): anchors of all strings of ``level`` bytes of each text, with the starts that have them."""

    def kernel(batches):
        for batch in batches:
            for a, b in spans_of(batch.column(2), BLOCK_BYTES):
                part = batch.slice(a, b - a)
                block = Block.of(*column_bytes(part.column(2)))
                hashes, place, first, last = block.anchors(level, gram)
                doc = block.documents(place) if len(place) else place
                columns = [part.column(0).take(pa.array(doc)), part.column(1).take(pa.array(doc)), pa.array(hashes.view(np.int64)), pa.array(first - block.at[doc]), pa.array(last - first + 1)]
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "key", "hash", "first", "runs"])

    return kernel


def _level_groups(level: int):
    """Classes of one anchor (different surroundings, with how many places have them) to (grp, size, class, at): maximal repeats of
    ``level`` to twice as many bytes, and where in their classes they start."""

    def kernel(table: pa.Table) -> pa.Table:
        known, runs, several = (table.column(c).to_numpy() for c in ("known", "runs", "n"))
        bodies = table.column("body").to_pylist()
        # a class that stands in several places is laid down twice, so that it repeats itself
        which = np.repeat(np.arange(len(bodies)), np.minimum(several, 2))
        data = [np.frombuffer(bodies[c], np.uint8) for c in which]
        bounds = np.concatenate([[0], np.cumsum([len(d) for d in data])])
        array = SuffixArray(np.concatenate(data), bounds)
        before = np.concatenate([[-1], array.data[:-1].astype(np.int64)])
        before[bounds[:-1]] = -1  # a text's start, or the byte before the first start, which is itself no start
        # only starts that have this anchor count: others come with their own, and bodies may overlap
        own = np.searchsorted(bounds, array.order, "right") - 1
        at = array.order - bounds[own] - known[which[own]]
        kept = np.flatnonzero((at >= 0) & (at < runs[which[own]]))
        array.prefix = np.concatenate([[0], np.minimum.reduceat(array.prefix[: kept[-1] + 1], kept[:-1] + 1)]) if len(kept) > 1 else np.zeros(len(kept), np.int64)
        array.order = array.order[kept]
        rows, name, number = [], table.column("hash")[0].as_py(), 0
        classes = table.column("class").to_pylist()
        for size, places in maximal_repeats(array, level, before):
            own = np.searchsorted(bounds, places, "right") - 1
            found = sorted({(int(which[o]), int(x)) for o, x in zip(own, places - bounds[own] - known[which[own]], strict=True)})
            if size < 2 * level:
                rows += [(f"{level}:{name}:{number}", int(size), classes[c], x) for c, x in found]
                number += 1
        kinds = (pa.string(), pa.int64(), pa.binary(), pa.int64())
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else [[]] * 4, kinds, strict=True)], ["grp", "size", "class", "at"])

    return kernel


def repeat_groups(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """grp, size, doc_id, start: every maximal repeat of at least ``length`` bytes, of any size, one row for each occurrence.

    A repeat can be extended neither to the left nor to the right in all its occurrences; the start and end of a text count as
    different from everything. Exact copies take part like any text, repeats inside one text count, and rows with equal id and
    text count once. Repeats of ``length`` to twice as many bytes come first, then those of up to four times, and so on: on
    each level all occurrences share the anchor of their first bytes. Places with equal surroundings are one class, so a passage
    that stands in millions of texts is laid down twice; classes become occurrences by a join.
    """
    text = text_or_empty(text_col).cast("binary")
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text).alias("key"), text.alias("text")).distinct()
    rows, level, out = settle(rows, "texts"), length, None
    while True:
        anchors = settle(rows.where(F.octet_length("text") >= level).mapInArrow(_level_anchors(level, gram), "doc_id long, key long, hash long, first long, runs long"), "anchors")
        shared = settle(anchors.groupBy("hash").count().where("count > 1").select("hash"), "shared")
        if shared.isEmpty():
            break
        places = anchors.join(shared, "hash").join(rows, (anchors["doc_id"].eqNullSafe(rows["doc_id"])) & (anchors["key"] == rows["key"]))
        known = F.when(F.col("first") > 0, 1).otherwise(0).cast("long")
        body = F.substring("text", (F.col("first") - known + 1).cast("int"), (known + F.col("runs") - 1 + 2 * level).cast("int"))
        places = places.select(anchors["doc_id"], "hash", "first", "runs", known.alias("known"), body.alias("body"))
        # the class of a place: its anchor, its starts and every byte around them
        places = settle(places.withColumn("class", F.unhex(F.sha2(F.concat(F.concat_ws(":", "hash", "runs", "known", F.lit("")).cast("binary"), "body"), 256))), "places")
        classes = places.groupBy("class").agg(*[F.first(c).alias(c) for c in ("hash", "runs", "known", "body")], F.count(F.lit(1)).alias("n"))
        found = classes.groupBy("hash").applyInArrow(_level_groups(level), "grp string, size long, class binary, at long")
        part = found.join(places.select("class", "doc_id", "first"), "class").select("grp", "size", "doc_id", (F.col("first") + F.col("at")).alias("start"))
        out = part if out is None else out.unionByName(part)
        level *= 2
    return out if out is not None else docs.sparkSession.createDataFrame([], "grp string, size long, doc_id long, start long")

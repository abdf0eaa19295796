"""N-best SentencePiece segmentation: forward Viterbi, then backward A* with the forward scores as exact heuristic.

No path can jump a place between two characters that no piece has in a row, so the lattice of a text is a chain of small
lattices, words for short. Of a block of documents every distinct word is solved once: the forward pass is
vectorised over all words, and a backward pass shows how far each word's second best path lies behind its best. The N
best segmentations of a whole text can differ from the best only in the N - 1 words with the smallest such gaps (or their
equals), so A* is run on those words alone and the alternatives are merged by a heap, again best first.

The vocabulary is a given file and never trained; the path is a parameter. Scores of -1e9, by which a file marks pieces that it
keeps for decoding alone, count as one below the least other score, so that sums stay meaningful. The driver reads it and sends pieces and
scores along with the kernel (32,000 entries). A character without a piece falls back to the bytes of its UTF-8 form.

Edge cases: null counts as empty, which has one segmentation, of no pieces and score 0; a word mark that stands in the
text itself is written in bytes, so that decoding gives every text back; texts of one endless word are solved whole; repeated
rows are encoded each; a text with fewer than N segmentations has as many as there are.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass, field
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperladder.llm.common import give_back, text_or_empty

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
MARK, FOREIGN = 0x2581, 0x110000  # the word mark; a word mark of the text itself
_P = 0x9E3779B97F4A7C15
_UNKNOWN_PENALTY = 10.0


def _hash(points) -> int:
    h = 0
    for c in points:
        h = (h * _P + int(c) + 1) % 2**64
    return h


def _slot(h: np.ndarray, turn: int) -> np.ndarray:
    h = h ^ (h >> np.uint64(32))
    h = h * np.uint64((0xBF58476D1CE4E5B9, 0x94D049BB133111EB)[turn])
    return (h >> np.uint64(64 - 18)).astype(np.int64)


def _pair(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    h = (a.astype(np.uint64) << np.uint64(21) | b.astype(np.uint64)) * np.uint64(_P)
    return (h >> np.uint64(64 - 22)).astype(np.int64)


@dataclass
class Vocabulary:
    pieces: list[str]
    scores: np.ndarray
    bytes_: dict[int, int]  # byte -> id
    longest: int = 0
    keys: np.ndarray = field(default=None, repr=False)
    ids: np.ndarray = field(default=None, repr=False)
    lookup: dict[str, int] = field(default=None, repr=False)
    inside: np.ndarray = field(default=None, repr=False)  # by hash of two characters: false where surely no piece has them in a row

    @classmethod
    def of(cls, pieces: list[str], scores: list[float], plain: list[bool], bytes_: dict[int, int]) -> Vocabulary:
        self = cls(list(pieces), np.asarray(scores, float), dict(bytes_))
        self.lookup = {p: i for i, p in enumerate(pieces) if plain[i] and p}
        pairs = np.array([(ord(a), ord(b)) for p in self.lookup for a, b in zip(p, p[1:], strict=False)], np.uint64).reshape(-1, 2)
        self.inside = np.zeros(1 << 22, bool)
        self.inside[_pair(pairs[:, 0], pairs[:, 1])] = True
        self.longest = max(map(len, self.lookup), default=1)
        self.keys, self.ids = np.zeros(1 << 18, np.uint64), np.full(1 << 18, -1, np.int32)
        for p, i in self.lookup.items():  # two places for each key; one of two that collide moves to its other place
            h, turn = _hash(map(ord, p)), 0
            for _ in range(200):
                at = int(_slot(np.array([h], np.uint64), turn)[0])
                if self.ids[at] < 0:
                    self.keys[at], self.ids[at] = h, i
                    break
                h, i, old_h, old_i = int(self.keys[at]), int(self.ids[at]), h, i
                self.keys[at], self.ids[at] = old_h, old_i
                turn = 1 if int(_slot(np.array([h], np.uint64), 0)[0]) == at else 0
            else:
                raise ValueError("the piece table is too small")
        return self

    @classmethod
    def read(cls, path: str = MODEL) -> Vocabulary:
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        pieces = [sp.id_to_piece(i) for i in range(n)]
        odd = [sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i) for i in range(n)]
        scores = [sp.get_score(i) for i in range(n)]
        least = min(x for x in scores if x > -1e8)  # the file marks pieces it only keeps for decoding with -1e9: they rank last here
        return cls.of(pieces, [max(x, least - 1) for x in scores], [not x for x in odd], {int(pieces[i][3:5], 16): i for i in range(n) if sp.is_byte(i)})

    @cached_property
    def unknown_score(self) -> float:
        return float(min((self.scores[i] for i in self.lookup.values()), default=0.0) - _UNKNOWN_PENALTY)

    def find(self, hashes: np.ndarray) -> np.ndarray:
        at = _slot(hashes, 0)
        out = np.where(self.keys[at] == hashes, self.ids[at], -1)
        miss = np.flatnonzero(out < 0)
        at = _slot(hashes[miss], 1)
        out[miss] = np.where(self.keys[at] == hashes[miss], self.ids[at], -1)
        return out

    def fallback(self, point: int) -> list[int]:
        return [self.bytes_[b] for b in chr(MARK if point == FOREIGN else point).encode("utf-8")]

    def decode(self, ids) -> str:
        """The text that a segmentation stands for."""
        names = {i: b for b, i in self.bytes_.items()}
        raw = b"".join(bytes([names[int(i)]]) if int(i) in names else self.pieces[int(i)].replace("▁", " ").encode() for i in ids)
        return raw.decode("utf-8")[1:]  # without the mark in front of every text


def marked(text: str) -> np.ndarray:
    """Code points with word marks for spaces and one in front."""
    if not text:
        return np.zeros(0, np.uint32)
    points = np.frombuffer(text.encode("utf-32-le"), np.uint32)
    points = np.where(points == MARK, np.uint32(FOREIGN), points)
    return np.concatenate([[np.uint32(MARK)], np.where(points == 0x20, np.uint32(MARK), points)]).astype(np.uint32)


def astar(word: np.ndarray, vocab: Vocabulary, n: int) -> list[tuple[float, tuple[int, ...]]]:
    """The ``n`` best segmentations of one lattice, best first: (score, edge ids). An edge below 0 is a fallback character, -1 - its place."""
    size, unknown = len(word), vocab.unknown_score
    chars = [chr(c) if c < FOREIGN else "\ud800" for c in word.tolist()]
    into: list[list[tuple[int, int, float]]] = [[] for _ in range(size + 1)]
    ahead = [0.0] + [-np.inf] * size
    for start in range(size):
        piece, single = "", False
        for length in range(1, min(vocab.longest, size - start) + 1):
            piece += chars[start + length - 1]
            i = vocab.lookup.get(piece)
            if i is not None:
                single |= length == 1
                into[start + length].append((start, i, float(vocab.scores[i])))
        if not single:
            into[start + 1].append((start, -1 - start, unknown))
    for end in range(1, size + 1):
        ahead[end] = max(ahead[s] + w for s, _, w in into[end])
    out: list[tuple[float, tuple[int, ...]]] = []
    heap, turn = [(-ahead[size], 0, size, 0.0, ())], 0
    while heap and len(out) < n:
        _, _, at, done, path = heapq.heappop(heap)
        if at == 0:
            edges = []
            while path:
                edges.append(path[0])
                path = path[1]
            out.append((done, tuple(edges)))
            continue
        for start, i, w in into[at]:
            turn += 1
            heapq.heappush(heap, (-(ahead[start] + w + done), turn, start, done + w, (i, path)))
    return out


@dataclass
class Solved:
    """Best paths of the distinct words of a block: edges of word j are ``edges[first[j]:first[j + 1]]``."""

    best: np.ndarray
    gap: np.ndarray
    first: np.ndarray
    edges: np.ndarray


def solve(points: np.ndarray, starts: np.ndarray, sizes: np.ndarray, vocab: Vocabulary) -> Solved:
    """Forward and backward Viterbi over many words at once; words are ``points[starts[j]: starts[j] + sizes[j]]``."""
    words_, total = len(sizes), int(sizes.sum())
    base = np.cumsum(sizes) - sizes
    owner = np.repeat(np.arange(words_), sizes)
    offset = np.arange(total) - base[owner]
    chars = points[starts[owner] + offset].astype(np.uint64) + np.uint64(1)
    left = sizes[owner] - offset  # characters up to the end of the word
    hashes, at = np.zeros(total, np.uint64), np.arange(total)
    found = []  # the edges that exist: first character, length, piece
    for length in range(1, min(vocab.longest, int(sizes.max())) + 1):
        live = left[at] >= length
        at, hashes = at[live], hashes[live]
        hashes = hashes * np.uint64(_P) + chars[at + length - 1]
        ids = vocab.find(hashes)
        if length == 1:
            found.append((at, np.ones(len(at), np.int64), ids))  # without a piece: the fallback
        else:
            hit = np.flatnonzero(ids >= 0)
            found.append((at[hit], np.full(len(hit), length), ids[hit]))
    char, length, piece = (np.concatenate(x) for x in zip(*found, strict=True))
    weight = np.where(piece >= 0, vocab.scores[piece], vocab.unknown_score)
    node = char + owner[char]  # each word has one node more than characters
    after = node + length
    rows = base + np.arange(words_)
    fore, back = np.full(total + words_, -np.inf), np.full(total + words_, -np.inf)
    fore[rows], back[rows + sizes] = 0.0, 0.0
    step = np.zeros(total + words_, np.int64)  # the edge by which the best path gets to a node

    def turns(of: np.ndarray):
        order = np.argsort(of.astype(np.int16 if sizes.max() < 1 << 15 else np.int64), kind="stable")
        bounds = np.flatnonzero(np.diff(of[order])) + 1
        return np.split(order, bounds)

    for es in turns(offset[char] + length):
        value = fore[node[es]] + weight[es]
        np.maximum.at(fore, after[es], value)
        best = es[value == fore[after[es]]]
        step[after[best]] = best  # of equal paths that with the longest last piece
    for es in reversed(turns(offset[char])):
        np.maximum.at(back, node[es], weight[es] + back[after[es]])
    used = np.zeros(len(char), bool)
    at_node, taken = rows + sizes, []
    while True:
        at_node = at_node[at_node > rows]
        rows = rows[: len(at_node)]
        if not len(at_node):
            break
        e = step[at_node]
        taken.append(e)
        at_node = node[e]
        open_ = at_node > rows
        at_node, rows = at_node[open_], rows[open_]
    taken = np.concatenate(taken)
    used[taken] = True
    best = fore[base + np.arange(words_) + sizes]
    second = np.full(words_, -np.inf)
    other = np.flatnonzero(~used)
    np.maximum.at(second, owner[char[other]], fore[node[other]] + weight[other] + back[after[other]])
    taken = taken[np.argsort(char[taken], kind="stable")]
    edges = np.where(piece[taken] >= 0, piece[taken], -1 - offset[char[taken]]).astype(np.int64)
    first = np.concatenate([[0], np.cumsum(np.bincount(owner[char[taken]], minlength=words_))])
    return Solved(best, best - second, first, edges)


def encode_block(texts: list[str], vocab: Vocabulary, n: int) -> list[tuple[np.ndarray, list[float], list[list[tuple]]]]:
    """For each text: ids of the best segmentation, scores of the n best, and the edits (place, length, ids) that turn the best into each."""
    docs = [marked(t) for t in texts]
    sizes = np.array([len(d) for d in docs])
    if not sizes.sum():
        return [(np.zeros(0, np.int32), [0.0], [[]]) for _ in texts]
    points = np.concatenate(docs)
    opens = np.concatenate([[0], np.cumsum(sizes)])
    cut = np.concatenate([[True], ~vocab.inside[_pair(points[:-1], points[1:])]])
    cut[opens[:-1][sizes > 0]] = True
    starts = np.flatnonzero(cut)
    lengths = np.diff(np.append(starts, len(points)))
    power = np.empty(int(lengths.max()) + 1, np.uint64)
    power[0] = 1
    power[1:] = np.uint64(_P)
    power = np.multiply.accumulate(power)
    place = np.arange(len(points)) - np.repeat(starts, lengths)
    word_hash = np.add.reduceat((points.astype(np.uint64) + np.uint64(1)) * power[place], starts) ^ (lengths.astype(np.uint64) << np.uint64(1))
    by_hash = np.argsort(word_hash)
    new = np.concatenate([[True], word_hash[by_hash[1:]] != word_hash[by_hash[:-1]]])
    where, which = by_hash[new], np.empty(len(starts), np.int64)
    which[by_hash] = np.cumsum(new) - 1
    solved = solve(points, starts[where], lengths[where], vocab)
    # ids of the best paths, with fallback characters written out in bytes
    edges, count = solved.edges, np.diff(solved.first)
    foreign = np.flatnonzero(edges < 0)
    own = np.repeat(np.arange(len(where)), count)
    if len(foreign):
        spelled = [vocab.fallback(int(points[starts[where[own[e]]] + (-1 - edges[e])])) for e in foreign]
        wide = np.ones(len(edges), np.int64)
        wide[foreign] = [len(s) for s in spelled]
        flat = np.repeat(edges, wide)
        flat[np.repeat(edges < 0, wide)] = np.concatenate(spelled)
        width = np.add.reduceat(wide, solved.first[:-1])
    else:
        flat, width = edges, count
    begin = np.cumsum(width) - width
    out_width = width[which]
    out_at = np.concatenate([[0], np.cumsum(out_width)])
    ids = flat[np.repeat(begin[which] - out_at[:-1], out_width) + np.arange(out_at[-1])].astype(np.int32)
    doc_words = np.searchsorted(starts, opens)
    best_upto = np.concatenate([[0.0], np.cumsum(solved.best[which])])
    gaps = solved.gap[which]
    cache: dict[int, list] = {}

    def paths(j: int) -> list[tuple[float, tuple[int, ...]]]:
        """Gap and ids of the n best paths of a distinct word; the one in ``ids`` is the first, also among equals."""
        if j not in cache:
            word = points[starts[where[j]] : starts[where[j]] + lengths[where[j]]]
            found = astar(word, vocab, n)
            spelled = [(max(found[0][0] - s, 0.0), tuple(i for e in p for i in ([e] if e >= 0 else vocab.fallback(int(word[-1 - e]))))) for s, p in found]
            first = tuple(flat[begin[j] : begin[j] + width[j]].tolist())
            cache[j] = [(0.0, first), *[x for x in spelled if x[1] != first]][:n]
        return cache[j]

    out = []
    for d in range(len(texts)):
        a, b = doc_words[d], doc_words[d + 1]
        best = float(best_upto[b] - best_upto[a])
        scores, edits = [best], [[]]
        if n > 1 and b > a:
            own_gaps = gaps[a:b]
            near = np.argpartition(own_gaps, n - 2)[: n - 1] if b - a > n - 1 else np.arange(b - a)
            near = near[np.isfinite(own_gaps[near])]
            near = near[np.argsort(own_gaps[near], kind="stable")]
            lists = [paths(int(which[a + i])) for i in near]
            for gap, at in merge_best(lists, n)[1:]:
                scores.append(best - gap)
                edits.append(sorted((int(out_at[a + w] - out_at[a]), int(out_width[a + w]), lists[k][at[k]][1]) for k, w in enumerate(near) if at[k]))
        out.append((ids[out_at[a] : out_at[b]], scores, edits))
    return out


def edited(ids, edits) -> list[int]:
    """The ids of a segmentation from those of the best and its edits (place, length, ids)."""
    out, done = [], 0
    for place, length, other in edits:
        out += [*ids[done:place], *other]
        done = place + length
    return [int(i) for i in [*out, *ids[done:]]]


def merge_best(lists: list[list[tuple[float, tuple[int, ...]]]], n: int) -> list[tuple[float, tuple[int, ...]]]:
    """The n least sums of one entry of each list (sorted by gap, the first of gap 0), with the entries taken."""
    start = (0,) * len(lists)
    heap, seen, out = [(0.0, start)], {start}, []
    while heap and len(out) < n:
        gap, at = heapq.heappop(heap)
        out.append((gap, at))
        for k, (paths, i) in enumerate(zip(lists, at, strict=True)):
            if i + 1 < len(paths):
                after = (*at[:k], i + 1, *at[k + 1 :])
                if after not in seen:
                    seen.add(after)
                    heapq.heappush(heap, (gap - paths[i][0] + paths[i + 1][0], after))
    return out


def encode(docs: DataFrame, n: int = 4, model: str | Vocabulary = MODEL, block_chars: int = 200_000, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_pieces, score, ids (best segmentation), nbest_scores, nbest_pieces, nbest_edits, round_trip (decoding each gives the text).

    ``nbest_edits`` has for each of the n best the places and lengths in ``ids`` that other ids take (see ``edited``)."""
    vocab = Vocabulary.read(model) if isinstance(model, str) else model
    shared = docs.sparkSession.sparkContext.broadcast(vocab)  # one vocabulary, some 32,000 pieces

    def kernel(batches):
        vocab = shared.value
        edits_type = pa.list_(pa.list_(pa.struct([("place", pa.int32()), ("length", pa.int32()), ("ids", pa.list_(pa.int32()))])))
        names = np.full(len(vocab.pieces), -1, np.int64)
        names[list(vocab.bytes_.values())] = list(vocab.bytes_)
        raw = [bytes([b]) if b >= 0 else p.replace("▁", " ").encode() for p, b in zip(vocab.pieces, names.tolist(), strict=True)]
        for batch in batches:
            total = np.cumsum(pc.utf8_length(batch.column(1)).to_numpy(zero_copy_only=False).astype(np.int64))
            at = 0
            while at < batch.num_rows:  # whole texts, as many as fit a block, one at least
                end = max(at + 1, int(np.searchsorted(total, (total[at - 1] if at else 0) + block_chars, "right")))
                ids_, texts = (batch.column(c).slice(at, end - at).to_pylist() for c in (0, 1))
                found = encode_block(texts, vocab, n)
                whole = [b"".join(map(raw.__getitem__, ids.tolist()))[1:] == t.encode() for (ids, _, _), t in zip(found, texts, strict=True)]
                spell = lambda ids: b"".join(map(raw.__getitem__, ids))
                # an alternative gives the text if the best does and each of its edits stands for the same bytes
                whole = [w and all(spell(new) == spell(f[0][p : p + k].tolist()) for e in f[2] for p, k, new in e) for w, f in zip(whole, found, strict=True)]
                counts = [[len(f[0]) + sum(len(new) - k for _, k, new in e) for e in f[2]] for f in found]
                edits = pa.array([[[{"place": p, "length": k, "ids": list(new)} for p, k, new in e] for e in f[2]] for f in found], edits_type)
                flat = pa.array(np.concatenate([f[0] for f in found]), pa.int32())
                bounds = pa.array(np.concatenate([[0], np.cumsum([len(f[0]) for f in found])]).astype(np.int32))
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(ids_, pa.int64()), pa.array([len(f[0]) for f in found], pa.int64()), pa.array([f[1][0] for f in found], pa.float64()), pa.ListArray.from_arrays(bounds, flat),
                        pa.array([f[1] for f in found], pa.list_(pa.float64())), pa.array(counts, pa.list_(pa.int64())), edits, pa.array(whole, pa.bool_()),
                    ],
                    ["doc_id", "n_pieces", "score", "ids", "nbest_scores", "nbest_pieces", "nbest_edits", "round_trip"],
                )
                at, found, texts, edits, flat = end, None, None, None, None
                give_back()

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    return rows.mapInArrow(kernel, "doc_id long, n_pieces long, score double, ids array<int>, nbest_scores array<double>, nbest_pieces array<long>, nbest_edits array<array<struct<place:int,length:int,ids:array<int>>>>, round_trip boolean")


def decode(encoded: DataFrame, model: str | Vocabulary = MODEL) -> DataFrame:
    """doc_id and the text that ``ids`` stand for."""
    vocab = Vocabulary.read(model) if isinstance(model, str) else model
    shared = encoded.sparkSession.sparkContext.broadcast(vocab)

    def kernel(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([shared.value.decode(i or []) for i in batch.column(1).to_pylist()], pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(kernel, "doc_id long, text string")

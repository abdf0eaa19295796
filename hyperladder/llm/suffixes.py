"""Enhanced suffix arrays in NumPy and the tree of their common-prefix intervals."""

from __future__ import annotations

import numpy as np


def _ranks(first: np.ndarray, second: np.ndarray | None = None) -> np.ndarray:
    """Dense ranks of numbers, or of pairs of ranks."""
    key = first if second is None else first.astype(np.uint64) * np.uint64(int(second.max(initial=0)) + 1) + second.astype(np.uint64)
    order = np.argsort(key)
    new = np.concatenate([[False], key[order[1:]] != key[order[:-1]]])
    out = np.empty(len(key), np.int64)
    out[order] = np.cumsum(new)
    return out


class SuffixArray:
    """Suffixes of many texts laid end to end; none is compared beyond the end of its own text.

    ``order`` lists suffix starts in lexicographic order (equal ones by place); ``prefix[i]`` is the length of what suffix i of
    that order shares with the one before it. Ranks of prefixes of 8, 16, 32 ... bytes are built by doubling and also give
    the shared lengths, by descending through them.
    """

    def __init__(self, data: np.ndarray, bounds: np.ndarray):
        self.data, self.bounds, n = data, bounds, len(data)
        text = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
        self.left = bounds[1:][text] - np.arange(n) if n else np.zeros(0, np.int64)
        self.order, self.prefix = np.zeros(0, np.int64), np.zeros(0, np.int64)
        if not n:
            return
        longest = int(self.left.max())
        symbols = np.zeros(n + 8, np.uint64)
        symbols[:n] = data.astype(np.uint64) + np.uint64(1)  # 0 stands for beyond the end
        packed = np.zeros(n, np.uint64)
        for k in range(7):  # seven symbols of nine bits
            packed = (packed << np.uint64(9)) | np.where(self.left > k, symbols[k : k + n], 0)
        levels, width = [(7, _ranks(packed))], 7
        while width < longest and levels[-1][1].max() + 1 < n:
            rank = levels[-1][1] + 1
            after = np.where(self.left > width, np.concatenate([rank[width:], np.zeros(min(width, n), np.int64)])[:n], 0)
            width *= 2
            levels.append((width, _ranks(rank, after)))
        self.order = np.argsort(levels[-1][1], kind="stable")
        a, b = self.order[:-1], self.order[1:]
        shared = np.zeros(n - 1, np.int64)
        for width, rank in reversed(levels):
            for _ in range(2 if width == levels[-1][0] else 1):  # twice the widest covers what lies beyond the last doubling
                pa_, pb = a + shared, b + shared
                ok = (self.left[a] - shared >= width) & (self.left[b] - shared >= width)
                ok &= rank[np.minimum(pa_, n - 1)] == rank[np.minimum(pb, n - 1)]
                shared += width * ok
        for _ in range(8):
            live = (shared < self.left[a]) & (shared < self.left[b])
            live &= data[np.minimum(a + shared, n - 1)] == data[np.minimum(b + shared, n - 1)]
            shared += live
        self.prefix = np.concatenate([[0], shared])


def intervals(prefix: np.ndarray, least: int):
    """Nodes (first, last, length) of the common-prefix interval tree with length >= ``least``, children before parents.

    Suffixes ``first .. last`` of the order share exactly ``length`` symbols. One pass with a stack over the stretches
    whose shared lengths reach ``least``; everything else is skipped without a step.
    """
    deep = np.flatnonzero(prefix >= least)
    if not len(deep):
        return
    breaks = np.flatnonzero(np.diff(deep) > 1) + 1
    for stretch in np.split(deep, breaks):
        stack = [(int(stretch[0]) - 1, 0)]
        values = prefix[stretch].tolist()
        for at, value in zip(range(int(stretch[0]), int(stretch[-1]) + 1), values, strict=True):
            first = at - 1
            while stack and stack[-1][1] > value:
                first, length = stack.pop()
                yield first, at - 1, length
            if not stack or stack[-1][1] < value:
                stack.append((first, value))
        end = int(stretch[-1])
        while stack:
            first, length = stack.pop()
            if length >= least:
                yield first, end, length


def maximal_repeats(array: SuffixArray, least: int, before: np.ndarray | None = None):
    """(length, starts) of every repeat of at least ``least`` symbols that can be extended neither to the right nor to the left.

    Right: it is a node of the interval tree. Left: its occurrences are not all preceded by the same symbol; the start of
    a text counts as a symbol of its own. ``before`` gives the symbol before each place (-1: none known), by default from the
    texts themselves.
    """
    n = len(array.data)
    if before is None:
        before = np.concatenate([[-1], array.data[:-1].astype(np.int64)]) if n else np.zeros(0, np.int64)
        before[array.bounds[:-1][array.bounds[:-1] < n]] = -1
    ordered = before[array.order]
    differs = np.concatenate([[0], np.cumsum((ordered[1:] != ordered[:-1]) | (ordered[1:] < 0) | (ordered[:-1] < 0))]) if n else ordered
    for first, last, length in intervals(array.prefix, least):
        if differs[last] != differs[first]:
            yield length, array.order[first : last + 1]

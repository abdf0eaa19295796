"""Whole Arrow columns of text as NumPy arrays: bytes, words and their hashes, with no loop over documents."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa

SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 0x20
_P = np.uint64(0x9E3779B97F4A7C15)


def mixed(h: np.ndarray) -> np.ndarray:
    """Spread the bits of 64-bit hashes (a fresh array)."""
    h = h ^ (h >> np.uint64(30))
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


def column_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of a text or binary column, one after another, and where each row starts (with the end); nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    at = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8)[at[0] : at[-1]] if data is not None else np.zeros(0, np.uint8)
    return raw, at - at[0]


def spans_of(column: pa.Array, most_bytes: int, most_rows: int = 60_000):
    """(first, last) row numbers of consecutive blocks of at most ``most_bytes`` (a longer row is a block of its own)."""
    _, at = column_bytes(column)
    first = 0
    while first < len(column):
        last = min(first + most_rows, len(column))
        last = min(last, max(first + 1, int(np.searchsorted(at, at[first] + most_bytes, "right")) - 1))
        yield first, last
        first = last


def sums(values: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Sums of the stretches between ``at``; empty stretches give 0."""
    total = np.concatenate([[0], np.cumsum(values, dtype=np.float64 if values.dtype.kind == "f" else np.int64)])
    return total[at[1:]] - total[at[:-1]]


@dataclass
class Words:
    """Words of all rows: hashes (lower-cased when asked), first byte, length, and the bounds of each row's words."""

    hashes: np.ndarray
    starts: np.ndarray
    lengths: np.ndarray
    bounds: np.ndarray


def words(raw: np.ndarray, at: np.ndarray, lower: bool = True) -> Words:
    """Runs of bytes that are not ASCII white space; a word never crosses rows."""
    n = len(raw)
    if not n:
        none = np.zeros(0, np.int64)
        return Words(np.zeros(0, np.uint64), none, none, np.zeros(len(at), np.int64))
    solid = ~SPACE[raw]
    fresh = np.zeros(n + 1, bool)
    fresh[at] = True  # a row's first byte starts a word whatever stood before it
    starts = np.flatnonzero(solid & (fresh[:-1] | np.concatenate([[True], ~solid[:-1]])))
    ends = np.flatnonzero(solid & (fresh[1:] | np.concatenate([~solid[1:], [True]]))) + 1
    lengths = ends - starts
    bounds = np.searchsorted(starts, at)
    if not len(starts):
        return Words(np.zeros(0, np.uint64), starts, lengths, bounds)
    letters = (LOWER[raw] if lower else raw)[solid].astype(np.uint64)
    letters += np.uint64(1)
    firsts = np.cumsum(lengths) - lengths
    power = np.full(int(lengths.max()), _P, np.uint64)
    power[0] = 1
    power = np.multiply.accumulate(power)
    letters *= power[np.arange(len(letters)) - np.repeat(firsts, lengths)]
    hashes = np.add.reduceat(letters, firsts) + lengths.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)
    return Words(mixed(hashes), starts, lengths, bounds)


def distinct_in_rows(values: np.ndarray, bounds: np.ndarray, bits: int = 48) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct values of each row (their low ``bits`` bits count), one after another, and their bounds."""
    rows = len(bounds) - 1
    if rows >= 1 << (64 - bits):
        raise ValueError("too many rows in one block")
    tag = np.repeat(np.arange(rows, dtype=np.uint64) << np.uint64(bits), np.diff(bounds))
    v = np.sort(tag | (values & np.uint64((1 << bits) - 1)))
    v = v[np.concatenate([[True], v[1:] != v[:-1]])] if len(v) else v
    ends = np.searchsorted(v, np.arange(1, rows, dtype=np.uint64) << np.uint64(bits))
    return v & np.uint64((1 << bits) - 1), np.concatenate([[0], ends, [len(v)]]).astype(np.int64)

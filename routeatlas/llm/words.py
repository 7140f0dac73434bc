"""Whole-batch word splitting and hashing on UTF-8 bytes with numpy.

Words are found on the raw Arrow buffers of a string column: a byte class table
marks word bytes, boundaries come from one difference, and every word's 64-bit
hash from prefix sums of a polynomial. No Python object is made per word.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Bytes of text handled at once; a longer text is handled alone, whole.
SLICE_BYTES = 2_000_000

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

#: Word bytes: digits, a-z and everything outside ASCII (after lower-casing).
ALNUM = np.zeros(256, dtype=bool)
ALNUM[48:58] = ALNUM[97:123] = ALNUM[128:] = True

#: Word bytes: everything but space and the five ASCII control blanks.
NONBLANK = np.ones(256, dtype=bool)
NONBLANK[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = False

_P = 0x9E3779B97F4A7C15 | 1
_PINV = pow(_P, -1, 1 << 64)
_powers: dict[int, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    have = _powers.get(base)
    if have is None or len(have) < n:
        size = max(n, SLICE_BYTES + 1)
        have = np.full(size, base, dtype=np.uint64)
        have[0] = 1
        have = _powers[base] = np.cumprod(have, dtype=np.uint64)
    return have[:n]


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit moves every output bit."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> np.uint64(27))
    h = h * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def utf8(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; null texts have no bytes."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.string())
    wide = pa.types.is_large_string(column.type)
    _, where, data = column.buffers()
    n = len(column)
    if where is None or n == 0:
        return np.zeros(0, np.uint8), np.zeros(n + 1, np.int64)
    offsets = np.frombuffer(where, np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    if column.null_count:
        column = column.fill_null("")
        return utf8(column)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(offsets: np.ndarray, most: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of about `most` bytes each."""
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = int(np.searchsorted(offsets, offsets[lo] + most, "right")) - 1
        hi = min(n, max(hi, lo + 1))
        yield lo, hi
        lo = hi


class Words:
    """The words of some rows: start, end (byte positions), row, hash; first[i]:first[i+1] are row i's."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, is_word: np.ndarray):
        low = LOWER[data]
        n = len(low)
        self.low = low
        self.rows = len(offsets) - 1
        if n == 0:
            self.start = self.end = np.zeros(0, np.int64)
            self.hash = np.zeros(0, np.uint64)
        else:
            m = is_word[low]
            begins, ends = m.copy(), m.copy()
            begins[1:] &= ~m[:-1]
            ends[:-1] &= ~m[1:]
            filled = np.flatnonzero(np.diff(offsets) > 0)
            head, tail = offsets[filled], offsets[filled + 1] - 1
            begins[head] = m[head]
            ends[tail] = m[tail]
            self.start = np.flatnonzero(begins)
            self.end = np.flatnonzero(ends) + 1
            sums = np.cumsum((low.astype(np.uint64) + np.uint64(1)) * _power(_P, n), dtype=np.uint64)
            before = np.where(self.start > 0, sums[self.start - 1], np.uint64(0))
            h = (sums[self.end - 1] - before) * _power(_PINV, n)[self.start]
            self.hash = mix(h + (self.end - self.start).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
        self.first = np.searchsorted(self.start, offsets, "left").astype(np.int64)

    def count(self) -> np.ndarray:
        return np.diff(self.first)

    def texts(self, i: int, j: int) -> list[bytes]:
        return [self.low[s:e].tobytes() for s, e in zip(self.start[i:j], self.end[i:j], strict=True)]


def sequence_hash(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of every run of k consecutive entries of h (k <= len(h))."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    acc = np.zeros(n, np.uint64)
    for j in range(k):
        acc = acc * np.uint64(0xFF51AFD7ED558CCD) + h[j : j + n]
    return mix(acc + np.uint64(k))


def shingle_sets(words: Words, k: int) -> Iterator[np.ndarray]:
    """Per row its distinct k-word shingles, sorted; a shorter text is one shingle, an empty one none."""
    runs = sequence_hash(words.hash, k)
    for i in range(words.rows):
        a, b = words.first[i], words.first[i + 1]
        if b - a >= k:
            yield np.unique(runs[a : b - k + 1])
        elif b > a:
            yield sequence_hash(words.hash[a:b], int(b - a))
        else:
            yield np.zeros(0, np.uint64)

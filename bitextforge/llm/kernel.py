"""Vectorised byte-level kernels: words, word hashes and shingles of whole Arrow batches.

All work is done on the UTF-8 buffer of a batch in slices of about a megabyte, so the
memory of a task does not grow with the batch. Hashes are 64-bit and depend on the
bytes of a word alone, never on the process that computes them.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64
SLICE = 1 << 20
#: Characters that end a word: space and 0x09-0x0D.
BLANKS = (32, 9, 10, 11, 12, 13)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit values."""
    x = x.astype(U, copy=True)
    x ^= x >> U(30)
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def stream(n: int, seed: int = 0) -> np.ndarray:
    """n pseudo-random 64-bit values that depend on seed only."""
    with np.errstate(over="ignore"):
        return mix((np.arange(1, n + 1, dtype=U) + U(seed << 32)) * U(0x9E3779B97F4A7C15))


def lower_table() -> np.ndarray:
    t = np.arange(256, dtype=np.uint8)
    t[65:91] += 32
    return t


def blank_table() -> np.ndarray:
    t = np.ones(256, dtype=bool)
    t[list(BLANKS)] = False
    return t


class Hasher:
    """Hashes of byte runs; lower folds A-Z."""

    def __init__(self, lower: bool = False):
        by_byte = stream(256, 11)
        self.by_byte = by_byte[lower_table()] if lower else by_byte
        self.by_place = stream(1 << 16, 12) | U(1)
        self.by_block = stream(1 << 12, 13) | U(1)

    def __call__(self, buf: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """One hash for each run [start, end) of buf; the runs are in order and not empty."""
        if not len(starts):
            return np.zeros(0, U)
        lens = ends - starts
        first = np.cumsum(lens) - lens
        place = np.arange(int(lens.sum())) - np.repeat(first, lens)
        at = place + np.repeat(starts, lens)
        v = self.by_byte[buf[at]] * self.by_place[place & 0xFFFF]
        if lens.max() > 1 << 16:
            v *= self.by_block[(place >> 16) & 0xFFF]
        return mix(np.add.reduceat(v, first) + lens.astype(U) * U(0xD6E8FEB86659FD93))


def texts(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column and the offsets of its rows; null counts as empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    if col.null_count:
        col = col.fill_null("")
    n = len(col)
    wide = np.int64 if pa.types.is_large_string(col.type) else np.int32
    buffers = col.buffers()
    offs = np.frombuffer(buffers[1], wide)[col.offset : col.offset + n + 1].astype(np.int64) if n else np.zeros(1, np.int64)
    data = np.frombuffer(buffers[2], np.uint8) if buffers[2] is not None and buffers[2].size else np.zeros(0, np.uint8)
    return data, offs


def slices(col: pa.Array, limit: int = SLICE) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets from 0) of runs of rows of about limit bytes; a longer row comes alone."""
    data, offs = texts(col)
    n, i = len(offs) - 1, 0
    while i < n:
        j = int(np.searchsorted(offs, offs[i] + limit, "right")) - 1
        j = min(max(j, i + 1), n)
        yield i, j, data[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
        i = j


def runs(inside: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs of True, cut at the rows' bounds."""
    if not len(inside):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    before = np.empty_like(inside)
    before[0] = False
    before[1:] = inside[:-1]
    cuts = offs[(offs > 0) & (offs < len(inside))]
    before[cuts] = False
    after = np.empty_like(inside)
    after[-1] = False
    after[:-1] = inside[1:]
    after[cuts - 1] = False
    return np.flatnonzero(inside & ~before), np.flatnonzero(inside & ~after) + 1


def words(buf: np.ndarray, offs: np.ndarray, hasher: Hasher, is_word: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash of every word, number of words before each row and in all)."""
    starts, ends = runs(is_word[buf], offs)
    return hasher(buf, starts, ends), np.searchsorted(starts, offs)


def grams(w: np.ndarray, k: int, seed: int = 1) -> np.ndarray:
    """Hashes of the k-word windows of a word-hash array, for short k; windows that cross rows are the caller's to drop."""
    n = len(w) - k + 1
    if n <= 0:
        return np.zeros(0, U)
    c = stream(1, 100 + seed)[0] | U(1)
    h = np.full(n, U(seed), U)
    for j in range(k):
        h = (h + w[j : j + n]) * c
        h ^= h >> U(29)
    return mix(h)


def shingles(w: np.ndarray, bounds: np.ndarray, k: int) -> list[np.ndarray]:
    """Sorted distinct k-word shingles of each row; a row of fewer words, but not none, is one shingle."""
    g = grams(w, k)
    out = []
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        if b - a >= k:
            out.append(np.unique(g[a : b - k + 1]))
        elif b > a:
            short = w[a:b]
            out.append(grams(short, b - a, 1000 + b - a))
        else:
            out.append(np.zeros(0, U))
    return out


def rolling(w: np.ndarray, k: int, seed: int) -> np.ndarray:
    """Rabin-Karp hashes of all k-word windows, by differences of prefix sums modulo 2**64."""
    n = len(w) - k + 1
    if n <= 0:
        return np.zeros(0, U)
    base = int(stream(1, 200 + seed)[0]) | 1
    inverse = pow(base, -1, 1 << 64)
    ups, downs = powers(base, n), powers(inverse, len(w))
    sums = np.zeros(len(w) + 1, U)
    np.cumsum(w * downs, out=sums[1:])
    return mix((sums[k:] - sums[:-k]) * ups)


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, by doubling."""
    out = np.ones(max(n, 1), U)
    have, step = 1, base
    while have < n:
        more = min(have, n - have)
        out[have : have + more] = out[:more] * U(step)
        have += more
        step = step * step & (1 << 64) - 1
    return out[:n]


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def worker_cache(key, make):
    """make(), kept for later tasks of the same Python worker; only the newest value of a kind is kept."""
    import sys

    kind, exact = key
    held = sys.__dict__.setdefault("_forge_worker_cache", {})
    if kind not in held or held[kind][0] != exact:
        held[kind] = (exact, make())
    return held[kind][1]

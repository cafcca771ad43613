"""Vectorised text kernels on Arrow batches: words, shingles and their 64-bit hashes.

Hashes are polynomials over a fixed random byte table modulo 2**64 and then mixed,
so they depend on the bytes of a word alone, not on batch or process.
"""

from __future__ import annotations

import ctypes
import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
_rng = np.random.default_rng(20240611)
_TABLE = _rng.integers(1, 2**63, 256, dtype=np.uint64) * U64(2) + U64(1)
_BASE = 0x9E3779B97F4A7C15
_BASE_INV = pow(_BASE, -1, 2**64)
_STEP = _rng.integers(1, 2**63, 64, dtype=np.uint64) * U64(2) + U64(1)
_POWERS = [np.ones(1, U64), np.ones(1, U64)]

#: Bytes that separate words: space, tab, line feed, vertical tab, form feed, carriage return.
SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
#: Every ASCII byte that is neither letter nor digit separates words.
NON_ALNUM = np.array([i < 128 and not chr(i).isalnum() for i in range(256)])
_LOWER = np.array([i + 32 if 65 <= i <= 90 else i for i in range(256)], np.uint8)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers that spreads every input bit."""
    x = x ^ (x >> U64(31))
    x = x * U64(0x7FB5D329728EA185)
    x ^= x >> U64(27)
    x *= U64(0x81DADEF4BC2DD44D)
    x ^= x >> U64(33)
    return x


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS[0]) < n:
        for k, base in enumerate((_BASE, _BASE_INV)):
            p = np.full(n, base, U64)
            p[0] = 1
            _POWERS[k] = np.cumprod(p)
    return _POWERS[0], _POWERS[1]


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row offsets of a text column; null rows are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = column.buffers()[2]
    return (np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)), offsets


def parts_of(batch: pa.RecordBatch, rows: int = 256) -> Iterator[pa.RecordBatch]:
    """A batch in parts of few rows, so that what is made of it stays small."""
    for i in range(0, len(batch), rows):
        yield batch.slice(i, rows)


def release() -> None:
    """Gives memory that a task has freed back to the system: workers outlive tasks, beside the JVM."""
    pa.default_memory_pool().release_unused()
    if sys.platform.startswith("linux"):
        ctypes.CDLL(None).malloc_trim(0)


def row_slices(offsets: np.ndarray, most: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Row ranges of about ``most`` bytes each; a longer row stands alone."""
    n, i = len(offsets) - 1, 0
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + most, "right")) - 1
        j = min(max(j, i + 1), n)
        yield i, j
        i = j


def word_hashes(data: np.ndarray, offsets: np.ndarray, separators: np.ndarray = SPACE) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the words of some rows (A-Z lower-cased) and the first word's place of each row."""
    first, last = int(offsets[0]), int(offsets[-1])
    n = last - first
    if n == 0:
        return np.zeros(0, U64), np.zeros(len(offsets), np.int64)
    block, begins = data[first:last], offsets - first
    sep = separators[block]
    edge = np.zeros(n + 1, bool)
    edge[begins] = True
    before = np.empty(n, bool)
    before[0], before[1:] = True, sep[:-1]
    before |= edge[:n]
    after = np.empty(n, bool)
    after[-1], after[:-1] = True, sep[1:]
    after |= edge[1:]
    starts, ends = np.flatnonzero(~sep & before), np.flatnonzero(~sep & after) + 1
    power, inverse = _powers(n + 1)
    sums = np.zeros(n + 1, U64)
    np.cumsum(_TABLE[_LOWER[block]] * power[:n], out=sums[1:])
    hashes = mix64((sums[ends] - sums[starts]) * inverse[starts] + (ends - starts).astype(U64) * _STEP[-1])
    return hashes, np.searchsorted(starts, begins)


def shingle_hashes(words: np.ndarray, first: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of ``k`` words of each row and the rows' offsets in them.

    A row of fewer words has one run, its whole sequence; a row without words has none.
    """
    counts = np.diff(first)
    made = np.where(counts >= k, counts - k + 1, (counts > 0).astype(np.int64))
    offsets = np.concatenate([[0], np.cumsum(made)])
    total = int(offsets[-1])
    if not total:
        return np.zeros(0, U64), offsets
    row = np.repeat(np.arange(len(counts)), made)
    at = first[row] + (np.arange(total) - offsets[row])
    length = np.minimum(counts, k)[row]
    out = length.astype(U64) * _STEP[-2]
    for j in range(k):
        inside = length > j
        if inside.all():
            out += words[at + j] * _STEP[j]
        else:
            out[inside] += words[at[inside] + j] * _STEP[j]
    return mix64(out), offsets


def shingle_sets(column: pa.Array, k: int) -> Iterator[tuple[int, np.ndarray]]:
    """For every row its place and its sorted distinct shingle hashes."""
    data, offsets = utf8(column)
    for i, j in row_slices(offsets):
        words, first = word_hashes(data, offsets[i : j + 1])
        hashes, place = shingle_hashes(words, first, k)
        for r in range(j - i):
            yield i + r, np.unique(hashes[place[r] : place[r + 1]])

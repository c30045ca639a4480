"""Vectorised words, hashes and n-grams over Arrow string columns.

A word is a maximal run of bytes other than space and ``\\t\\n\\v\\f\\r``; these are
ASCII, so splitting UTF-8 bytes equals splitting code points.  Texts of a batch are
handled in chunks of about ``CHUNK`` bytes (one longer text makes a longer chunk), so
memory does not follow the batch.
"""

from __future__ import annotations

import ctypes
import functools
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK = 1_000_000

SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

_U = np.uint64
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
_TABLE = np.random.default_rng(20240229).integers(1, 1 << 63, 256, dtype=np.uint64) * _U(2) + _U(1)
_GRAM = np.random.default_rng(20240301).integers(1, 1 << 63, 64, dtype=np.uint64) * _U(2) + _U(1)
_powers = [np.ones(1, _U), np.ones(1, _U)]


_trim = getattr(ctypes.CDLL(None), "malloc_trim", None)


def release() -> None:
    """Gives memory that Arrow and the C library hold for later use back to the machine."""
    pa.default_memory_pool().release_unused()
    if _trim:
        _trim(0)


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The same function of batches, in a worker that keeps nothing when its partition ends: idle workers live beside later stages."""

    @functools.wraps(run)
    def lean_run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            release()

    return lean_run


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (xor-shift and multiply)."""
    x = x ^ (x >> _U(30))
    x *= _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers[0]) < n:
        for k, base in enumerate((_BASE, _INVERSE)):
            x = np.full(n, base, _U)
            x[0] = 1
            _powers[k] = np.multiply.accumulate(x)
    return _powers[0], _powers[1]


@dataclass
class Chunk:
    """Some texts of a batch: rows ``lo:hi``, their bytes, and where each text starts."""

    lo: int
    hi: int
    data: np.ndarray
    offsets: np.ndarray


@dataclass
class Words:
    starts: np.ndarray
    ends: np.ndarray
    #: index of the first word of each text, and the number of words at the end
    first: np.ndarray

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def owner(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), self.counts)


def string_buffers(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and offsets of a string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, "")
    column = column.cast(pa.large_binary())
    offsets = np.frombuffer(column.buffers()[1], np.int64, len(column) + 1, column.offset * 8) if len(column) else np.zeros(1, np.int64)
    buffer = column.buffers()[2]
    data = np.frombuffer(buffer, np.uint8) if buffer is not None and buffer.size else np.zeros(0, np.uint8)
    return data, offsets


def chunks(column: pa.Array | pa.ChunkedArray, size: int = CHUNK) -> Iterator[Chunk]:
    data, offsets = string_buffers(column)
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + size, "right")) - 1)
        yield Chunk(lo, hi, data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
        lo = hi


def words(chunk: Chunk) -> Words:
    space = SPACE[chunk.data]
    n = len(space)
    begins = ~space
    finishes = begins.copy()
    if n:
        edge = np.zeros(n + 1, bool)
        edge[chunk.offsets] = True
        begins[1:] &= space[:-1] | edge[1:n]
        finishes[:-1] &= space[1:] | edge[1:n]
    starts = np.flatnonzero(begins)
    return Words(starts, np.flatnonzero(finishes) + 1, np.searchsorted(starts, chunk.offsets))


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each byte span; the spans may overlap."""
    power, inverse = _power(len(data) + 1)
    sums = np.zeros(len(data) + 1, _U)
    np.cumsum(_TABLE[data] * power[: len(data)], out=sums[1:])
    h = (sums[ends] - sums[starts]) * inverse[starts]
    return mix(h + (ends - starts).astype(_U) * _U(0xD6E8FEB86659FD93))


def word_hashes(chunk: Chunk, found: Words, lower: bool = False) -> np.ndarray:
    return span_hashes(LOWER[chunk.data] if lower else chunk.data, found.starts, found.ends)


def gram_hashes(h: np.ndarray, k: int, second: bool = False) -> np.ndarray:
    """Hash of the k words from each word on, whichever texts they belong to (length n-k+1); ``second`` gives another one, apart from the first."""
    n = max(0, len(h) - k + 1)
    out = np.zeros(n, _U)
    if second:
        h = mix(h ^ _U(0xA0761D6478BD642F))
    for j in range(k):
        out += h[j : j + n] * _GRAM[j % 64]
    return mix(out + _U(k))


def gram_starts(found: Words, k: int) -> np.ndarray:
    """Words from which k words follow within the same text."""
    keep = np.zeros(len(found.starts) + 1, np.int64)
    inside = np.maximum(found.counts - k + 1, 0)
    full = inside > 0
    np.add.at(keep, found.first[:-1][full], 1)
    np.add.at(keep, (found.first[:-1] + inside)[full], -1)
    return np.flatnonzero(np.cumsum(keep[:-1]) > 0)


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def lists(values: np.ndarray, counts: np.ndarray, kind: pa.DataType) -> pa.ListArray:
    offsets = np.zeros(len(counts) + 1, np.int32)
    np.cumsum(counts, out=offsets[1:])
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(values, kind))

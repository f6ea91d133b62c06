"""Vectorised scans over the UTF-8 bytes of whole Arrow string columns.

Texts are handled in chunks of a megabyte, so the memory of a Python
worker is bounded by the chunk limit or by the longest single text.
"""

from __future__ import annotations

import ctypes
import functools
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

U64 = np.uint64
CHUNK_BYTES = 1 << 20

_BASE = 0x9E3779B97F4A7C15
_BASE_INV = pow(_BASE, -1, 1 << 64)
_TABLE = np.random.default_rng(20240607).integers(1, 1 << 63, 256, dtype=np.uint64) * U64(2) + U64(1)
_SPACE = np.zeros(256, bool)
_SPACE[[32, *range(9, 14)]] = True
_powers: list[np.ndarray] = [np.ones(1, U64), np.ones(1, U64)]


def tidy(scan: Callable) -> Callable:
    """A scan of batches after which the worker, which waits for further tasks, gives memory that it no longer uses back to the machine."""

    @functools.wraps(scan)
    def run(batches):
        try:
            yield from scan(batches)
        finally:
            pa.default_memory_pool().release_unused()
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # where the C library has it
            if trim is not None:
                trim(0)

    return run


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers[0]) < n:
        size = 1 << (n - 1).bit_length()
        for k, base in enumerate((_BASE, _BASE_INV)):
            steps = np.full(size, U64(base))
            steps[0] = U64(1)
            _powers[k] = np.cumprod(steps)
    return _powers[0], _powers[1]


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    h = h ^ (h >> U64(30))
    h = h * U64(0xBF58476D1CE4E5B9)
    h ^= h >> U64(27)
    h *= U64(0x94D049BB133111EB)
    h ^= h >> U64(31)
    return h


class RangeHash:
    """64-bit hashes of any byte ranges of one buffer after one pass over it."""

    def __init__(self, buf: np.ndarray):
        power, self.inverse = _power_tables(len(buf) + 1)
        self.sums = np.zeros(len(buf) + 1, U64)
        np.cumsum(_TABLE[buf] * power[: len(buf)], out=self.sums[1:])

    def __call__(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        h = (self.sums[end] - self.sums[start]) * self.inverse[start]
        return mix(h + (end - start).astype(U64) * U64(0xD6E8FEB86659FD93))

    def fixed(self, k: int) -> np.ndarray:
        """The hash of the k bytes from each position that has so many."""
        n = len(self.sums) - k
        if n <= 0:
            return np.empty(0, U64)
        return mix((self.sums[k:] - self.sums[:n]) * self.inverse[:n])


@dataclass
class TextChunk:
    """Rows lo..hi-1 of a batch: their bytes back to back, and where each begins (one more entry: the end)."""

    lo: int
    hi: int
    buf: np.ndarray
    offsets: np.ndarray

    def __len__(self) -> int:
        return self.hi - self.lo

    def row_of(self, positions: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.offsets, positions, side="right") - 1

    def words(self, lower: bool = False) -> "Words":
        return Words(self, lower)


def text_chunks(column: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[TextChunk]:
    """The texts of an Arrow string column, null as empty, in chunks of whole rows."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.fill_null("").cast(pa.large_string())
    rows = len(column)
    _, where, data = column.buffers()
    ends = np.frombuffer(where, np.int64)[column.offset : column.offset + rows + 1] if rows else np.zeros(1, np.int64)
    whole = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    lo = 0
    while lo < rows:
        hi = max(lo + 1, int(np.searchsorted(ends, ends[lo] + limit, side="right")) - 1)
        hi = min(hi, rows)
        yield TextChunk(lo, hi, whole[ends[lo] : ends[hi]], ends[lo : hi + 1] - ends[lo])
        lo = hi


class Words:
    """Runs of bytes other than ASCII white space; no word crosses a row."""

    def __init__(self, chunk: TextChunk, lower: bool):
        buf = chunk.buf
        solid = ~_SPACE[buf]
        first = np.zeros(len(buf) + 1, bool)
        first[chunk.offsets] = True
        before = np.empty(len(buf), bool)
        before[:1] = False
        before[1:] = solid[:-1]
        self.start = np.flatnonzero(solid & (~before | first[:-1]))
        after = np.empty(len(buf), bool)
        after[-1:] = False
        after[:-1] = solid[1:]
        self.end = np.flatnonzero(solid & (~after | first[1:])) + 1
        self.solid = solid
        self.row = chunk.row_of(self.start) if len(self.start) else np.empty(0, np.int64)
        # empty rows share an offset with the next row: searchsorted(right) gives the last of them, which holds the byte
        self.per_row = np.bincount(self.row, minlength=len(chunk)) if len(chunk) else np.empty(0, np.int64)
        self.buf = buf
        if lower:
            self.buf = np.where((buf >= 65) & (buf <= 90), buf | 32, buf).astype(np.uint8)

    def hashes(self) -> np.ndarray:
        return RangeHash(self.buf)(self.start, self.end)


def sums_by_row(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Sums of a per-byte array over each row."""
    total = np.zeros(len(values) + 1, np.int64)
    np.cumsum(values, out=total[1:])
    return total[offsets[1:]] - total[offsets[:-1]]

"""Vectorised word spans and hashes over Arrow string columns.

A word is a maximal run of bytes other than space and the control bytes 9 to 13. UTF-8 never
uses these bytes inside a character, so byte spans equal character spans.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 2 << 20
SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
U64 = np.uint64


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64-bit words (the public splitmix64 constants)."""
    x = x.astype(U64, copy=True)
    x ^= x >> U64(30)
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


def constants(n: int, seed: int) -> np.ndarray:
    """n odd 64-bit constants."""
    with np.errstate(over="ignore"):
        return mix(np.arange(1, n + 1, dtype=U64) * U64(0x9E3779B97F4A7C15) + U64(seed)) | U64(1)


class Powers:
    """Powers of an odd base modulo 2**64, grown as longer words come."""

    def __init__(self, base: int):
        self.base, self.table = U64(base), np.ones(1, U64)

    def upto(self, n: int) -> np.ndarray:
        if len(self.table) < n:
            steps = np.full(max(n, 4096), self.base, U64)
            steps[0] = 1
            self.table = np.multiply.accumulate(steps)
        return self.table


P1, P2 = Powers(0x9E3779B97F4A7C55), Powers(0xD1342543DE82EF95)


def buffers(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all rows and the n + 1 offsets; null counts as empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    if col.null_count:
        col = pc.fill_null(col, "")
    wide = pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type)
    _, offsets, data = col.buffers()
    kind = np.int64 if wide else np.int32
    off = np.frombuffer(offsets, kind, len(col) + 1, col.offset * kind().itemsize).astype(np.int64) if offsets is not None and len(col) else np.zeros(len(col) + 1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def slices(data: np.ndarray, off: np.ndarray, most: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of at most `most` bytes, or of one row."""
    lo, n = 0, len(off) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(off, off[lo] + most, "right")) - 1)
        yield lo, min(hi, n)
        lo = min(hi, n)


class Words:
    """Word spans of a run of rows: start, end (byte positions in data) and first (n + 1 indexes of each row's words)."""

    def __init__(self, data: np.ndarray, off: np.ndarray):
        self.data, self.off = data, off
        solid = ~SPACE[data]
        begin, end = solid.copy(), solid.copy()
        begin[1:] &= ~solid[:-1]
        end[:-1] &= ~solid[1:]
        edges = np.unique(off[(off > 0) & (off < len(data))])
        begin[edges] = solid[edges]
        end[edges - 1] = solid[edges - 1]
        self.start, self.end = np.flatnonzero(begin), np.flatnonzero(end) + 1
        self.first = np.searchsorted(self.start, off)

    def hashes(self, powers: Powers = P1) -> np.ndarray:
        return span_hashes(self.data, self.start, self.end, powers)


def span_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray, powers: Powers = P1) -> np.ndarray:
    """64-bit hash of each byte span (ascending, not empty)."""
    if not len(start):
        return np.zeros(0, U64)
    if len(start) > 1 << 17:
        return np.concatenate([span_hashes(data, start[i : i + (1 << 17)], end[i : i + (1 << 17)], powers) for i in range(0, len(start), 1 << 17)])
    size = end - start
    first = np.concatenate(([0], np.cumsum(size)[:-1]))
    within = np.arange(int(size.sum()), dtype=np.int64)
    within -= np.repeat(first, size)
    value = data[within + np.repeat(start, size)].astype(U64)
    value += U64(1)
    with np.errstate(over="ignore"):
        value *= powers.upto(int(size.max()))[within]
        return mix(np.add.reduceat(value, first) + size.astype(U64) * U64(0xA0761D6478BD642F))


def window_hashes(h: np.ndarray, n: int, seed: int = 7) -> np.ndarray:
    """Hash of each run of n consecutive word hashes."""
    m = len(h) - n + 1
    if m <= 0:
        return np.zeros(0, U64)
    c, out = constants(n, seed), np.zeros(m, U64)
    with np.errstate(over="ignore"):
        for j in range(n):
            out += h[j : j + m] * c[j]
    return mix(out)


def text_slices(batch: pa.RecordBatch, column: str) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets from 0) of row ranges of a batch."""
    data, off = buffers(batch.column(column))
    for lo, hi in slices(data, off):
        yield lo, hi, data[off[lo] : off[hi]], off[lo : hi + 1] - off[lo]

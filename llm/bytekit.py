"""Vectorised byte and word arithmetic shared by the text operators.

Texts arrive as Arrow string or binary columns.  A *chunk* is the concatenated UTF-8 of a few rows with
their offsets; every routine below works on a whole chunk with numpy, so that cost per byte stays at a few
nanoseconds.  Hashes are polynomial over 64-bit words (mod 2**64, random byte table, odd base) and mixed at
the end; equal strings always get equal values on every executor because the tables come from a fixed seed.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

CHUNK_BYTES = 1 << 18
_BASE = 0x9E3779B97F4A7C15 | 1
_INV = pow(_BASE, -1, 1 << 64)
_TABLE = np.random.default_rng(20240229).integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
#: ASCII white space: blank and \t \n \v \f \r.
SPACE = np.zeros(256, bool)
SPACE[[0x20, 9, 10, 11, 12, 13]] = True
_POW: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**n mod 2**64; kept and grown per process."""
    have = _POW.get(base)
    if have is None or len(have) <= n:
        size = 1 << max(20, int(n).bit_length())
        step = np.full(size, base, np.uint64)
        step[0] = 1
        _POW[base] = have = np.multiply.accumulate(step)
    return have


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every bit (splitmix64)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


class Rolling:
    """Prefix sums of a sequence of 64-bit symbols; `at(i, j)` hashes the slices [i, j)."""

    def __init__(self, symbols: np.ndarray):
        n = len(symbols)
        self.prefix = np.zeros(n + 1, np.uint64)
        np.cumsum(symbols * powers(_BASE, n)[:n], out=self.prefix[1:])

    def raw(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        inv = powers(_INV, len(self.prefix))
        return (self.prefix[end] - self.prefix[start]) * inv[start]

    def at(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix(self.raw(start, end) + np.asarray(end - start).astype(np.uint64))

    def windows(self, width: int) -> np.ndarray:
        """Hash of every slice of `width` symbols."""
        n = len(self.prefix) - 1 - width + 1
        if n <= 0:
            return np.zeros(0, np.uint64)
        inv = powers(_INV, len(self.prefix))
        return mix((self.prefix[width:] - self.prefix[:n]) * inv[:n] + np.uint64(width))


def byte_symbols(data: np.ndarray) -> np.ndarray:
    return _TABLE[data]


def chunks(column: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, last row + 1, bytes, offsets from 0) of runs of rows of about `limit` bytes; null is empty."""
    column = column.cast(pa.large_binary()) if column.type not in (pa.binary(), pa.large_binary()) else column
    wide = pa.types.is_large_binary(column.type)
    if column.null_count:
        column = column.fill_null(b"")
    n = len(column)
    if not n:
        return
    _, off, data = column.buffers()
    offsets = np.frombuffer(off, np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    row = 0
    while row < n:
        stop = int(np.searchsorted(offsets, offsets[row] + limit, side="right")) - 1
        stop = min(n, max(stop, row + 1))
        yield row, stop, raw[offsets[row] : offsets[stop]], offsets[row : stop + 1] - offsets[row]
        row = stop


def word_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words of a chunk, and the index of the first word of each row (rows + 1 entries)."""
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    inside = ~SPACE[data]
    before = np.empty_like(inside)
    before[0] = False
    before[1:] = inside[:-1]
    cuts = offsets[(offsets > 0) & (offsets < len(data))]
    before[cuts] = False  # a word never continues from the row before
    starts = np.flatnonzero(inside & ~before)
    after = np.empty_like(inside)
    after[-1] = False
    after[:-1] = inside[1:]
    after[cuts - 1] = False
    ends = np.flatnonzero(inside & ~after) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def lower_ascii(data: np.ndarray) -> np.ndarray:
    return np.where((data >= 65) & (data <= 90), data + 32, data).astype(np.uint8)


def sliding_min(keys: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every run of `width` neighbours."""
    if len(keys) < width:
        return keys[:0]
    have, cur = 1, keys
    while have * 2 <= width:
        cur = np.minimum(cur[:-have], cur[have:])
        have *= 2
    rest = width - have
    return np.minimum(cur[: len(cur) - rest], cur[rest:]) if rest else cur

"""Vectorised scanning of Arrow text columns as UTF-8 bytes.

All kernels of this subpackage read a column of texts as one byte buffer with
row bounds and never build a Python string per row or per word.  A null text
is an empty text here; callers that must tell them apart ask the column.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa

#: Bytes that separate words: tab, line feed, vertical tab, form feed, carriage return, space.
SPACES = (9, 10, 11, 12, 13, 32)

IS_SPACE = np.zeros(256, bool)
IS_SPACE[list(SPACES)] = True

_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_ONE = np.uint64(1)


def _inverse(odd: int) -> int:
    x = odd
    for _ in range(6):
        x = x * (2 - odd * x) % 2**64
    return x


_INVERSE = np.uint64(_inverse(int(_BASE)))


def mix(h: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser; spreads the bits of hashes and integer keys."""
    h = h.astype(np.uint64, copy=True)
    h ^= h >> np.uint64(30)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


_CODES = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03))
_LOWER_CODES = _CODES.copy()
_LOWER_CODES[65:91] = _CODES[97:123]


@lru_cache(maxsize=2)
def _powers_of(size: int, inverse: bool) -> np.ndarray:
    out = np.full(size, _INVERSE if inverse else _BASE, np.uint64)
    out[0] = _ONE
    return np.multiply.accumulate(out, out=out)


def _powers(size: int, inverse: bool = False) -> np.ndarray:
    return _powers_of(1 << max(16, int(size).bit_length()), inverse)[:size]


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row bounds (one more than rows) of a string column; null counts as empty."""
    if column.null_count:
        column = column.fill_null("")
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type):
        kind = np.int64
    elif pa.types.is_string(column.type) or pa.types.is_binary(column.type):
        kind = np.int32
    else:
        column, kind = column.cast(pa.string()), np.int32
    _, offsets, data = column.buffers()
    bounds = np.frombuffer(offsets, kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    return (np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)), bounds


def portions(bounds: np.ndarray, limit: int) -> Iterator[tuple[int, int]]:
    """Row ranges of at most ``limit`` bytes each; a longer row stands alone."""
    lo, n = 0, len(bounds) - 1
    while lo < n:
        hi = int(np.searchsorted(bounds, bounds[lo] + limit, "right")) - 1
        hi = min(max(hi, lo + 1), n)
        yield lo, hi
        lo = hi


def cut(data: np.ndarray, bounds: np.ndarray, lo: int, hi: int) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of rows lo..hi and their bounds from 0."""
    return data[bounds[lo] : bounds[hi]], bounds[lo : hi + 1] - bounds[lo]


def words(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and row of each maximal run of non-space bytes; bounds start at 0 and rows don't join."""
    n = len(data)
    if n == 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    solid = ~IS_SPACE[data]
    first = solid.copy()
    first[1:] &= ~solid[:-1]
    cuts = bounds[(bounds > 0) & (bounds < n)]
    first[cuts] = solid[cuts]
    last = solid.copy()
    last[:-1] &= ~solid[1:]
    last[cuts - 1] = solid[cuts - 1]
    starts = np.flatnonzero(first)
    return starts, np.flatnonzero(last) + 1, np.searchsorted(bounds, starts, "right") - 1


def lines(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and row of each piece between line feeds; an empty text is one empty line."""
    feeds = np.flatnonzero(data == 10)
    starts = np.concatenate([bounds[:-1], feeds + 1])
    ends = np.concatenate([feeds, bounds[1:]])
    row_of_feed = np.searchsorted(bounds, feeds, "right") - 1
    rows = np.arange(len(bounds) - 1)
    by_start = np.lexsort((starts, np.concatenate([rows, row_of_feed])))
    by_end = np.lexsort((ends, np.concatenate([row_of_feed, rows])))
    return starts[by_start], ends[by_end], np.concatenate([rows, row_of_feed])[by_start]


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool = False) -> np.ndarray:
    """A 64-bit hash of each span, from its bytes and length alone; ``lower`` ignores the case of A-Z."""
    if len(starts) == 0:
        return np.zeros(0, np.uint64)
    sums = np.zeros(len(data) + 1, np.uint64)
    np.multiply((_LOWER_CODES if lower else _CODES)[data], _powers(len(data)), out=sums[1:])
    np.add.accumulate(sums, out=sums)
    h = (sums[ends] - sums[starts]) * _powers(len(data) + 1, inverse=True)[starts]
    return mix(h ^ ((ends - starts).astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)))


def chain(hashes: list[np.ndarray]) -> np.ndarray:
    """One hash for each row of several aligned hash columns; order matters."""
    out = mix(hashes[0] + np.uint64(0x632BE59BD9B4E019))
    for h in hashes[1:]:
        out = mix((out ^ h) * _BASE + np.uint64(0x2545F4914F6CDD1D))
    return out


def per_row(rows: np.ndarray, n: int) -> np.ndarray:
    """Bounds of the items of each of n rows, from ascending row numbers."""
    return np.searchsorted(rows, np.arange(n + 1))


def stretch(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Concatenated ranges start..start+length, as one index array."""
    total = int(lengths.sum())
    if total == 0:
        return np.zeros(0, np.int64)
    out = np.repeat(starts - np.concatenate([[0], np.cumsum(lengths)[:-1]]), lengths)
    return out + np.arange(total)

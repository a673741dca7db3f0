"""Cells of one region's raster and their connected parts."""

from __future__ import annotations

import numpy as np

#: Cells looked at together.
AT_ONCE = 1_000_000


def _spread(first: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows, repeated for each whole number from first to last, and these numbers."""
    n = np.maximum(last - first + 1, 0)
    row = np.repeat(np.arange(len(n)), n)
    return row, np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n) + first[row]


def _floor(v: np.ndarray, size: float) -> np.ndarray:
    return np.floor(v / size).astype(np.int64)


def near_cells(x1: np.ndarray, y1: np.ndarray, x2: np.ndarray, y2: np.ndarray, delta: float, size: float) -> np.ndarray:
    """Cells (gx, gy) whose centre lies within delta of a segment."""
    row, gx = _spread(_floor(np.minimum(x1, x2) - delta, size), _floor(np.maximum(x1, x2) + delta, size))
    low, high = _floor(np.minimum(y1, y2) - delta, size), _floor(np.maximum(y1, y2) + delta, size)
    upto = np.cumsum(high[row] - low[row] + 1)
    out, lo = [np.zeros((0, 2), np.int64)], 0
    while lo < len(row):
        hi = max(lo + 1, int(np.searchsorted(upto, (upto[lo - 1] if lo else 0) + AT_ONCE, "right")))
        k, gy = _spread(low[row[lo:hi]], high[row[lo:hi]])
        s, cx = row[lo:hi][k], gx[lo:hi][k]
        qx, qy = (cx + 0.5) * size, (gy + 0.5) * size
        dx, dy = (x2[s] - x1[s]).astype(float), (y2[s] - y1[s]).astype(float)
        u = np.clip(((qx - x1[s]) * dx + (qy - y1[s]) * dy) / np.maximum(dx * dx + dy * dy, 1e-300), 0.0, 1.0)
        ex, ey = qx - x1[s] - u * dx, qy - y1[s] - u * dy
        hit = np.sqrt(ex * ex + ey * ey) <= delta
        out.append(distinct(np.stack([cx[hit], gy[hit]], axis=1)))
        lo = hi
    return distinct(np.concatenate(out))


def inner_cells(x1: np.ndarray, y1: np.ndarray, x2: np.ndarray, y2: np.ndarray, size: float) -> np.ndarray:
    """Cells (gx, gy) whose centre lies inside closed rings of segments, row by row between crossings."""
    s, gy = _spread(_floor(np.minimum(y1, y2), size), _floor(np.maximum(y1, y2), size))
    mid = (gy + 0.5) * size
    cut = (y1[s] > mid) != (y2[s] > mid)
    s, gy, mid = s[cut], gy[cut], mid[cut]
    at = x1[s] + (mid - y1[s]) * (x2[s] - x1[s]) / (y2[s] - y1[s])
    order = np.lexsort((at, gy))
    at, gy = at[order], gy[order]
    k, gx = _spread(np.ceil(at[::2] / size - 0.5).astype(np.int64), np.floor(at[1::2] / size - 0.5).astype(np.int64))
    return np.stack([gx, gy[::2][k]], axis=1)


def _keys(cells: np.ndarray) -> tuple[np.ndarray, int]:
    at = cells - cells.min(axis=0)
    side = int(at[:, 1].max()) + 2  # a free cell between columns
    return at[:, 0] * side + at[:, 1], side


def distinct(cells: np.ndarray) -> np.ndarray:
    """Each cell once."""
    return cells[np.unique(_keys(cells)[0], return_index=True)[1]] if len(cells) else cells


def parts(cells: np.ndarray) -> int:
    """Number of parts of distinct cells that hang together by their sides."""
    if not len(cells):
        return 0
    key, side = _keys(cells)
    key = np.sort(key)
    ends = []
    for step in (1, side):
        at = np.searchsorted(key, key + step)
        a = np.flatnonzero(key[np.minimum(at, len(key) - 1)] == key + step)
        ends.append((a, at[a]))
    a, b = (np.concatenate(v) for v in zip(*ends, strict=True))
    label = np.arange(len(key))
    while True:
        u, v = label[a], label[b]
        apart = u != v
        if not apart.any():
            return int((label == np.arange(len(key))).sum())
        np.minimum.at(label, np.maximum(u, v)[apart], np.minimum(u, v)[apart])
        while (label[label] != label).any():
            label = label[label]

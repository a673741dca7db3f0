"""The Gabriel graph and shortest-path edges of one region of any size, a share of its points or edges at a time.

Every share sees the whole region's coordinates, as plain arrays; what it works on is near its own points.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from . import planar, soft
from .witness import AT_ONCE, FAN, RUN, Tree, near_points

#: Points of the smallest boxes, and points around a box up to which it settles rows by itself.
LEAF, AROUND = 48, 3000
#: Witnesses that a row takes down the tree.
WITNESSES = 16


class Gabriel:
    """Gabriel edges of points, row by row: all of a row's edges are found with the row.

    Boxes of points split at their medians; a box knows all points within a margin around it.  A row takes the nearest
    point that none of its earlier ones blocks, until none is left; it is settled if these block all that lies beyond
    the margin.  What is open is tried in the next larger box, and at last against the tree of all points.
    """

    def __init__(self, x: np.ndarray, y: np.ndarray) -> None:
        side = int(max(np.ptp(x), np.ptp(y), 1)) if len(x) else 1
        kind = float if side < 1 << 25 else np.int64  # products stay exact
        self.x, self.y = (x - x.min()).astype(kind), (y - y.min()).astype(kind)
        self.most = np.array(np.inf if kind is float else np.iinfo(np.int64).max, kind)
        self.found: list[np.ndarray] = []
        self.seen: dict[int, np.ndarray] = {}
        self.tree: Tree | None = None

    def edges(self, part: int = 0, parts: int = 1) -> Iterator[np.ndarray]:
        """Edges (i < j) whose lower end is in one of ``parts`` shares of the points."""
        n = len(self.x)
        lo, hi = n * part // parts, n * (part + 1) // parts
        if n < 2 or lo == hi:
            return
        every = np.arange(n)
        todo = self._visit(every, 0, lo, hi, every, self.x, self.y, None)
        while self.found:
            yield self.found.pop()
        for k in range(0, len(todo), 500):
            yield self._far(todo[k : k + 500])

    def of_rows(self, rows: np.ndarray) -> np.ndarray:
        """Edges (i < j) with their lower end among these points, by the tree of all points."""
        return np.concatenate([np.zeros((0, 2), np.int64), *(self._far(rows[k : k + 500]) for k in range(0, len(rows), 500))])

    def _visit(self, own: np.ndarray, first: int, lo: int, hi: int, cand: np.ndarray, cx: np.ndarray, cy: np.ndarray, box: tuple | None) -> np.ndarray:
        """Settle the rows of a box as far as it goes; returns those that are open."""
        if len(own) <= LEAF:
            todo = own[max(lo - first, 0) : max(hi - first, 0)]
        else:
            x, y = self.x[own], self.y[own]
            half = len(own) // 2
            order = np.argpartition(x if np.ptp(x) >= np.ptp(y) else y, half)
            left = []
            for at, share in ((first, own[order[:half]]), (first + half, own[order[half:]])):
                if at >= hi or at + len(share) <= lo:
                    continue
                u, v = self.x[share], self.y[share]
                sides = (u.min(), u.max(), v.min(), v.max())
                margin = max(sides[1] - sides[0], sides[3] - sides[2]) / 2
                if box is not None:
                    margin = min(margin, box[4])
                near = (cx >= sides[0] - margin) & (cx <= sides[1] + margin) & (cy >= sides[2] - margin) & (cy <= sides[3] + margin)
                left.append(self._visit(share, at, lo, hi, cand[near], cx[near], cy[near], (*sides, margin)))
            todo = np.concatenate(left)
        if len(todo) and len(cand) <= AROUND:
            step = max(1, 400_000 // len(cand))
            todo = np.concatenate([self._settle(todo[k : k + step], cand, cx, cy, box) for k in range(0, len(todo), step)])
        return todo

    def _settle(self, rows: np.ndarray, cand: np.ndarray, cx: np.ndarray, cy: np.ndarray, box: tuple | None) -> np.ndarray:
        px, py = self.x[rows], self.y[rows]
        dx, dy = cx[None, :] - px[:, None], cy[None, :] - py[:, None]
        d = dx * dx + dy * dy
        own, free, picks = np.arange(len(rows)), d > 0, []
        while True:
            at = np.where(free, d, self.most).argmin(axis=1)
            got = free[own, at]
            if not got.any():
                break
            wx, wy = np.where(got, dx[own, at], 0), np.where(got, dy[own, at], 0)
            wd = np.where(got, d[own, at], 0)
            free &= wx[:, None] * dx + wy[:, None] * dy <= wd[:, None]
            free[own, at] = False
            picks.append(np.where(got, at, -1))
        pick = np.stack(picks, axis=1) if picks else np.full((len(rows), 1), -1)
        done = np.ones(len(rows), bool) if box is None else self._covered(rows, dx, dy, d, pick, box)
        for k in np.flatnonzero(~done):
            w = pick[k][pick[k] >= 0][:WITNESSES]
            self.seen[int(rows[k])] = cand[w]
        r, s = np.nonzero((pick >= 0) & done[:, None])
        j = pick[r, s]
        same, other = np.nonzero((d == 0) & done[:, None])
        up = cand[j] > rows[r]
        r, j = r[up], j[up]
        free = np.ones(len(r), bool)
        step = max(1, 400_000 // len(cand))
        for k in range(0, len(r), step):
            a, b = r[k : k + step], j[k : k + step]
            free[k : k + step] = ~((dx[a] * dx[a, b][:, None] + dy[a] * dy[a, b][:, None] > d[a]) & (d[a] > 0)).any(axis=1)
        pairs = np.concatenate([np.stack([rows[r[free]], cand[j[free]]], axis=1), np.stack([rows[same], cand[other]], axis=1)])
        self.found.append(pairs[pairs[:, 0] < pairs[:, 1]])
        return rows[~done]

    def _covered(self, rows: np.ndarray, dx: np.ndarray, dy: np.ndarray, d: np.ndarray, pick: np.ndarray, box: tuple) -> np.ndarray:
        """Rows whose picks block every point farther away than the margin that surely is known."""
        x0, x1, y0, y1, margin = box
        px, py = self.x[rows], self.y[rows]
        reach = (np.minimum(np.minimum(px - x0, x1 - px), np.minimum(py - y0, y1 - py)) + margin).astype(float)
        own = np.arange(len(rows))[:, None]
        at = np.where(pick >= 0, pick, pick[:, :1])  # a row's first pick stands in where it has no more
        far = np.sqrt(d[own, at].astype(float))
        # from a point at this distance the picks block half a right angle at most on either side
        half = np.arccos(np.minimum(1.0, far / np.maximum(reach, 1e-9)[:, None])) - 1e-7
        mid = np.arctan2(dy[own, at].astype(float), dx[own, at].astype(float))
        begin = np.concatenate([mid - half, mid - half + 2 * np.pi], axis=1)
        order = np.argsort(begin, axis=1)
        begin = begin[own, order]
        end = np.maximum.accumulate(np.concatenate([mid + half, mid + half + 2 * np.pi], axis=1)[own, order], axis=1)
        gap = (begin[:, 1:] > end[:, :-1]) & (end[:, :-1] < begin[:, :1] + 2 * np.pi)
        return ~gap.any(axis=1) & (end[:, -1] >= begin[:, 0] + 2 * np.pi) & (pick[:, 0] >= 0) & (reach > 0)

    def _far(self, rows: np.ndarray) -> np.ndarray:
        """Edges of rows that no box settles, by the tree of all points."""
        if self.tree is None:
            self.tree = Tree(self.x.astype(np.int64), self.y.astype(np.int64))
        tree, local = self.tree, np.arange(len(rows))
        wit = np.full((len(rows), WITNESSES), -1)
        for k, row in enumerate(rows.tolist()):
            own = self.seen.get(row, ())
            wit[k, : len(own)] = own
        has = wit >= 0
        wx, wy = np.where(has, tree.x[wit] - tree.x[rows][:, None], 0.0), np.where(has, tree.y[wit] - tree.y[rows][:, None], 0.0)
        wd = np.where(has, wx * wx + wy * wy, np.inf) * (1 + 1e-12)
        i, c = np.repeat(local, len(tree.levels[0][0])), np.tile(np.arange(len(tree.levels[0][0])), len(rows))
        for level in range(len(tree.levels)):
            first = tree.order[c * (RUN * FAN ** (len(tree.levels) - 1 - level))]  # a point of each box
            i, c = self._thinned(rows, i, c, first, tuple(b[c] for b in tree.levels[level]), (wx, wy, wd), 6)
            fan, most = (RUN, len(tree.order)) if level + 1 == len(tree.levels) else (FAN, len(tree.levels[level + 1][0]))
            i, c = np.repeat(i, fan), (c[:, None] * fan + np.arange(fan)[None, :]).ravel()
            i, c = i[c < most], c[c < most]
        q = tree.order[c]
        i, q = self._thinned(rows, i, q, q, (tree.x[q], tree.x[q], tree.y[q], tree.y[q]), (wx, wy, wd), 12)
        p = rows[i]
        up = p < q
        p, q = p[up], q[up]
        free = self._empty(p, q)
        return np.stack([p[free], q[free]], axis=1)

    def _thinned(self, rows: np.ndarray, i: np.ndarray, c: np.ndarray, at: np.ndarray, box: tuple, witnesses: tuple, turns: int) -> tuple[np.ndarray, np.ndarray]:
        """Rows and boxes without those that a row's witnesses, or the nearest of the points that its boxes hold, block as a whole."""
        px, py = self.tree.x[rows[i]], self.tree.y[rows[i]]
        v = [c, box[0] - px, box[1] - px, box[2] - py, box[3] - py, self.tree.x[at] - px, self.tree.y[at] - py]
        for wx, wy, wd in zip(*(w.T for w in witnesses), strict=True):
            keep = _least(v, wx[i], wy[i]) <= wd[i]
            i, v = i[keep], [w[keep] for w in v]
        d = v[5] * v[5] + v[6] * v[6]
        order = np.lexsort((np.where(d > 0, d, np.inf), i))
        i, d, v = i[order], d[order], [w[order] for w in v]
        for turn in range(turns):
            if not len(i):
                break
            near = np.minimum(np.searchsorted(i, i) + turn, len(i) - 1)
            keep = ~((i[near] == i) & (d[near] > 0) & (_least(v, v[5][near], v[6][near]) > d[near] * (1 + 1e-12)))
            i, d, v = i[keep], d[keep], [w[keep] for w in v]
        return i, v[0]

    def _empty(self, p: np.ndarray, q: np.ndarray) -> np.ndarray:
        """Pairs whose open diametral disk holds no point."""
        tree, out = self.tree, np.ones(len(p), bool)
        mx, my = (tree.x[p] + tree.x[q]) / 2, (tree.y[p] + tree.y[q]) / 2
        r = ((tree.x[p] - tree.x[q]) ** 2 + (tree.y[p] - tree.y[q]) ** 2) / 4 * (1 + 1e-12)

        def outside(level: int, k: np.ndarray, c: np.ndarray) -> np.ndarray:
            x0, x1, y0, y1 = (b[c] for b in tree.levels[level])
            gx, gy = np.maximum(np.maximum(x0 - mx[k], mx[k] - x1), 0), np.maximum(np.maximum(y0 - my[k], my[k] - y1), 0)
            return ~out[k] | (gx * gx + gy * gy > r[k])

        for lo in range(0, len(p), 500):
            for k, s in _left(tree, np.arange(lo, min(lo + 500, len(p))), outside):
                hit = (self.x[p[k]] - self.x[s]) * (self.x[q[k]] - self.x[s]) + (self.y[p[k]] - self.y[s]) * (self.y[q[k]] - self.y[s]) < 0
                out[k[hit]] = False
        return out


def _least(v: list[np.ndarray], x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Least product of a vector with the points of boxes."""
    return np.minimum(v[1] * x, v[2] * x) + np.minimum(v[3] * y, v[4] * y)


def _left(tree: Tree, rows: np.ndarray, beaten) -> Iterator[tuple[np.ndarray, np.ndarray]]:  # noqa: ANN001
    """As ``Tree.left``, for rows that are not points: every point of the boxes left."""
    top = len(tree.levels[0][0])
    todo = [(0, np.repeat(rows, top), np.tile(np.arange(top), len(rows)))]
    while todo:
        level, i, c = todo.pop()
        if len(i) > AT_ONCE:
            todo += [(level, i[k : k + AT_ONCE], c[k : k + AT_ONCE]) for k in range(0, len(i), AT_ONCE)]
            continue
        stay = ~beaten(level, i, c)
        last = level + 1 == len(tree.levels)
        fan, most = (RUN, len(tree.order)) if last else (FAN, len(tree.levels[level + 1][0]))
        i, c = np.repeat(i[stay], fan), (c[stay][:, None] * fan + np.arange(fan)[None, :]).ravel()
        i, c = i[c < most], c[c < most]
        if last:
            yield i, tree.order[c]
        elif len(i):
            todo.append((level + 1, i, c))


class Near(dict):
    """Neighbours of vertices as ``planar.neighbours`` gives them, made when they are asked for and given up when there are many."""

    def __init__(self, n: int, edges: np.ndarray, weight: np.ndarray, most: int = 200_000) -> None:
        super().__init__()
        ends = np.concatenate([edges[:, 0], edges[:, 1]])
        order = np.argsort(ends, kind="stable")
        self.begin = np.searchsorted(ends[order], np.arange(n + 1))
        self.to, self.weight = np.concatenate([edges[:, 1], edges[:, 0]])[order].astype(np.int32), np.concatenate([weight, weight])[order]
        self.most = most

    def __missing__(self, v: int) -> list[tuple[int, float]]:
        if len(self) >= self.most:
            self.clear()
        a, b = self.begin[v], self.begin[v + 1]
        self[v] = out = list(zip(self.to[a:b].tolist(), self.weight[a:b].tolist(), strict=True))
        return out


def shortest(near: Near, edges: np.ndarray, weight: np.ndarray, ties: str) -> np.ndarray:
    """Which of these edges of a graph are shortest paths there, as ``planar.shortest_path_edges``."""
    return np.array([planar.detour(near, a, b, w, ties != "keep") is None for (a, b), w in zip(edges.tolist(), weight.tolist(), strict=True)], bool)


#: Pieces of a segment that a point close by must block one by one.
PIECES = 8


def facing(x: np.ndarray, y: np.ndarray, near: np.ndarray, o: soft.Obstacles) -> np.ndarray:
    """Points that may have Gabriel edges across these segments: those whose ``near`` points leave a piece of one open.

    A point that blocks both ends of a piece blocks all that lies behind the piece, as seen from the row.
    """
    out = np.zeros(len(x), bool)
    step = 50_000
    for lo in range(0, len(x), step):
        w = near[lo : lo + step]
        px, py = x[lo : lo + step].astype(float), y[lo : lo + step].astype(float)
        vx, vy = np.where(w >= 0, x[w] - px[:, None], 0.0), np.where(w >= 0, y[w] - py[:, None], 0.0)
        vv = vx * vx + vy * vy

        def blocked(cx: float, cy: float) -> np.ndarray:
            u, v = vx * (cx - px)[:, None], vy * (cy - py)[:, None]
            return (w >= 0) & (u + v > vv + 1e-9 * (np.abs(u) + np.abs(v)))

        for x1, y1, x2, y2 in zip(o.x1.tolist(), o.y1.tolist(), o.x2.tolist(), o.y2.tolist(), strict=True):
            last = blocked(x1, y1)
            for k in range(1, PIECES + 1):
                following = blocked(x1 + (x2 - x1) * k / PIECES, y1 + (y2 - y1) * k / PIECES)
                out[lo : lo + step] |= ~(last & following).any(axis=1)
                last = following
    return np.flatnonzero(out)


def edges_across(x: np.ndarray, y: np.ndarray, o: soft.Obstacles, ties: str | None = "keep") -> np.ndarray:
    """Shortest-path edges (i < j; Gabriel edges where ties is None) that properly cross a segment, without the other edges.

    Any path over points is a witness against an edge, so paths over points close by are tried first; only an edge that
    they leave asks for the whole Gabriel graph.
    """
    near = near_points(x, y)
    found = Gabriel(x, y).of_rows(facing(x, y, near, o)) if len(x) > 1 else np.zeros((0, 2), np.int64)
    found = found[soft.crossings(x[found[:, 0]], y[found[:, 0]], x[found[:, 1]], y[found[:, 1]], o)[0] > 0]
    if ties is None or not len(found):
        return found
    p, s = np.nonzero(near >= 0)
    pairs = np.unique(np.sort(np.stack([p, near[p, s]], axis=1), axis=1), axis=0)
    found = found[shortest(Near(len(x), pairs, planar.squared(x, y, pairs)), found, planar.squared(x, y, found), ties)]
    if not len(found):
        return found
    every = np.concatenate([np.zeros((0, 2), np.int64), *Gabriel(x, y).edges()])
    return found[shortest(Near(len(x), every, planar.squared(x, y, every)), found, planar.squared(x, y, found), ties)]

"""Which pairs of one point set no third point next to the first one beats, without going through all pairs.

Points in Morton order form runs, runs form larger runs; each has a box.  Rows of points go down this tree: a box leaves
as a whole where one witness beats every pair with it, so what is left at the bottom are pairs to be looked at singly.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np

from .planar import _morton

#: Points of the lowest runs, and runs of the next larger one.
RUN, FAN = 4, 4
#: Rows and boxes looked at together.
AT_ONCE = 100_000
SECTORS = 8


def sector(dx: np.ndarray, dy: np.ndarray) -> np.ndarray:
    return (np.abs(dy) > np.abs(dx)) * 4 + (dx < 0) * 2 + (dy < 0)


class Tree:
    """Runs of points with their boxes, the largest runs first."""

    def __init__(self, x: np.ndarray, y: np.ndarray) -> None:
        self.x, self.y = x.astype(float), y.astype(float)
        self.order = np.argsort(_morton(x, y), kind="stable") if len(x) else np.zeros(0, np.int64)
        self.levels: list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = []
        size = RUN
        while len(x):
            cut = np.arange(0, len(x), size)
            u, v = self.x[self.order], self.y[self.order]
            self.levels.insert(0, tuple(f.reduceat(w, cut) for w in (u, v) for f in (np.minimum, np.maximum)))
            if len(cut) <= 2 * FAN:
                break
            size *= FAN

    def left(self, rows: np.ndarray, beaten: Callable[[int, np.ndarray, np.ndarray], np.ndarray]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Pairs (row, other point) that no box took away, some hundred thousand at a time; beaten(level, rows, boxes) says which boxes leave."""
        found: list[tuple[np.ndarray, np.ndarray]] = []
        top = len(self.levels[0][0]) if self.levels else 0
        todo = [(0, np.repeat(rows, top), np.tile(np.arange(top), len(rows)))]
        while todo:
            level, i, c = todo.pop()
            if len(i) > AT_ONCE:
                todo += [(level, i[k : k + AT_ONCE], c[k : k + AT_ONCE]) for k in range(0, len(i), AT_ONCE)]
                continue
            stay = ~beaten(level, i, c)
            last = level + 1 == len(self.levels) or not self.levels
            fan, most = (RUN, len(self.order)) if last else (FAN, len(self.levels[level + 1][0]))
            i, c = np.repeat(i[stay], fan), (c[stay][:, None] * fan + np.arange(fan)[None, :]).ravel()
            i, c = i[c < most], c[c < most]
            if not last and len(i):
                todo.append((level + 1, i, c))
            elif last:
                q = self.order[c]
                found.append((i[i != q], q[i != q]))
            if not todo or sum(len(f[0]) for f in found) > 2 * AT_ONCE:
                yield np.concatenate([f[0] for f in found] or [rows[:0]]), np.concatenate([f[1] for f in found] or [rows[:0]])
                found = []


def near_points(x: np.ndarray, y: np.ndarray, reach: int = 16) -> np.ndarray:
    """For each point one close by in each of eight sectors, shape (points, 8), -1 where the neighbours in two Morton orders have none."""
    n = len(x)
    near, least = np.full((n, SECTORS), -1), np.full((n, SECTORS), np.inf)
    if n < 2:
        return near
    side = int(max(np.ptp(x), np.ptp(y), 1))

    def offer(i: np.ndarray, q: np.ndarray) -> None:
        dx, dy = (x[q] - x[i]).astype(float), (y[q] - y[i]).astype(float)
        s, d = sector(dx, dy), dx * dx + dy * dy
        better = (d > 0) & (d < least[i, s])
        near[i[better], s[better]], least[i[better], s[better]] = q[better], d[better]

    for shift in (0, side // 3):
        corner = np.array([x.min() - shift, y.min() - shift])
        order = np.argsort(_morton(np.append(x, corner[0]), np.append(y, corner[1]))[:-1], kind="stable")
        for k in range(1, min(reach, n - 1) + 1):
            offer(order[:-k], order[k:])
            offer(order[k:], order[:-k])
    return near


def fill(x: np.ndarray, y: np.ndarray, near: np.ndarray, rows: np.ndarray) -> None:
    """The empty sectors of some points' ``near_points`` from all points; -1 stays where there is none."""
    bare = rows[(near[rows] < 0).any(axis=1)]
    step = max(1, 500_000 // max(1, len(x)))
    for lo in range(0, len(bare), step):
        i = bare[lo : lo + step]
        dx, dy = (x[None, :] - x[i, None]).astype(float), (y[None, :] - y[i, None]).astype(float)
        s, d = sector(dx, dy), dx * dx + dy * dy
        d[d == 0] = np.inf
        for k in range(SECTORS):
            missing = near[i, k] < 0
            own = np.where(s[missing] == k, d[missing], np.inf)
            q = own.argmin(axis=1)
            got = np.isfinite(own[np.arange(len(q)), q])
            near[i[missing][got], k] = q[got]


class Sight:
    """A row's witness against boxes: differences that are linear in the far point have their extremes at corners."""

    def __init__(self, tree: Tree, level: int, i: np.ndarray, r: np.ndarray, c: np.ndarray) -> None:
        self.px, self.py, self.rx, self.ry = tree.x[i], tree.y[i], tree.x[r], tree.y[r]
        self.x0, self.x1, self.y0, self.y1 = (b[c] for b in tree.levels[level])
        self.ux, self.uy = self.rx - self.px, self.ry - self.py
        self.hop = self.ux * self.ux + self.uy * self.uy

    def only(self, keep: np.ndarray) -> None:
        for name, v in vars(self).items():
            setattr(self, name, v[keep])

    def gain(self) -> np.ndarray:
        """Least |pq|^2 - |rq|^2 over a box."""
        ux, uy = self.ux, self.uy
        return 2 * (np.minimum((self.x0 - self.px) * ux, (self.x1 - self.px) * ux) + np.minimum((self.y0 - self.py) * uy, (self.y1 - self.py) * uy)) - self.hop

    def far(self, px: np.ndarray, py: np.ndarray) -> np.ndarray:
        """Largest squared distance of a point to a box."""
        return np.maximum(self.x1 - px, px - self.x0) ** 2 + np.maximum(self.y1 - py, py - self.y0) ** 2

    def turns(self, ax: np.ndarray, ay: np.ndarray, ex: float, ey: float) -> np.ndarray:
        """On which side of every line from a into a box a point e lies: 1, -1, or 0 if that isn't the same for all."""
        fx, fy = ex - ax, ey - ay
        u, v = (self.x0 - ax) * fy, (self.x1 - ax) * fy
        w, z = -(self.y0 - ay) * fx, -(self.y1 - ay) * fx
        return ((np.minimum(u, v) + np.minimum(w, z) > 0).astype(np.int8) - (np.maximum(u, v) + np.maximum(w, z) < 0)).astype(np.int8)

    def around(self, ex: float, ey: float) -> np.ndarray:
        """Least (|pe| + |eq|)^2 - |rq|^2 over a box."""
        pe = np.hypot(ex - self.px, ey - self.py)
        gap = np.hypot(np.maximum(np.maximum(self.x0 - ex, ex - self.x1), 0), np.maximum(np.maximum(self.y0 - ey, ey - self.y1), 0))
        fx, fy = ex - self.rx, ey - self.ry
        most = np.maximum((self.x0 - self.rx) * fx, (self.x1 - self.rx) * fx) + np.maximum((self.y0 - self.ry) * fy, (self.y1 - self.ry) * fy)
        return pe * pe + 2 * pe * gap + fx * fx + fy * fy - 2 * most


def tried(tree: Tree, near: np.ndarray, level: int, i: np.ndarray, c: np.ndarray, test: Callable[[np.ndarray, np.ndarray, np.ndarray], np.ndarray]) -> np.ndarray:
    """Boxes that a witness of their row beats: first the one towards the box, then all; test(rows, witnesses, boxes)."""
    x0, x1, y0, y1 = (b[c] for b in tree.levels[level])
    towards = sector((x0 + x1) / 2 - tree.x[i], (y0 + y1) / 2 - tree.y[i])
    out = np.zeros(len(i), bool)
    for s in (towards, *range(SECTORS)):
        at = np.flatnonzero(~out)
        r = near[i[at], s[at] if s is towards else s]
        at, r = at[r >= 0], r[r >= 0]
        if len(at):
            out[at] = test(i[at], r, c[at])
    return out


def unbeaten(x: np.ndarray, y: np.ndarray, t: float, slack: float = 1e-9) -> np.ndarray:
    """Pairs (a < b) that no close point beats under |pq|**t, 1 <= t <= 2: a superset of the shortest-path edges."""
    tree, near = Tree(x, y), near_points(x, y)

    def test(level: int) -> Callable[[np.ndarray, np.ndarray, np.ndarray], np.ndarray]:
        def of(i: np.ndarray, r: np.ndarray, c: np.ndarray) -> np.ndarray:
            sight = Sight(tree, level, i, r, c)
            gain, rest = np.maximum(sight.gain(), 0.0), sight.far(sight.rx, sight.ry)
            # (v^2 + gain)^(t/2) - v^t falls with v for t <= 2
            return sight.hop ** (t / 2) + rest ** (t / 2) < (rest + gain) ** (t / 2) - slack * sight.far(sight.px, sight.py) ** (t / 2)

        return of

    found = []
    step = max(1, AT_ONCE // max(1, len(tree.levels[0][0]) if tree.levels else 1))
    for lo in range(0, len(x), step):
        rows = np.arange(lo, min(lo + step, len(x)))
        fill(x, y, near, rows)
        for i, q in tree.left(rows, lambda level, i, c: tried(tree, near, level, i, c, test(level))):
            own = ((tree.x[i] - tree.x[q]) ** 2 + (tree.y[i] - tree.y[q]) ** 2) ** (t / 2)
            for s in range(SECTORS):
                r = near[i, s]
                via = np.where(r >= 0, ((tree.x[i] - tree.x[r]) ** 2 + (tree.y[i] - tree.y[r]) ** 2) ** (t / 2) + ((tree.x[r] - tree.x[q]) ** 2 + (tree.y[r] - tree.y[q]) ** 2) ** (t / 2), np.inf)
                keep = via >= own * (1 - slack)
                i, q, own = i[keep], q[keep], own[keep]
            found.append(np.stack([i, q], axis=1))
    pairs = np.concatenate(found) if found else np.zeros((0, 2), np.int64)
    # an edge is left from both of its ends
    ends, times = np.unique(np.sort(pairs, axis=1), axis=0, return_counts=True)
    return ends[times == 2]

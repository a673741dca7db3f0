"""Soft obstacles: shortest paths that may cross segments at a cost, on one region.

Free ends of obstacles may be passed at no cost.  Where two or more segments
meet, the vertex has one node for each angular gap between them, so a path
can't slip through a joint: changing to a neighbouring gap is one crossing.
A straight leg through another obstacle vertex isn't a leg (it is made of two).
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass
from functools import cached_property

import numpy as np

from . import witness


@dataclass(frozen=True)
class Obstacles:
    x1: np.ndarray
    y1: np.ndarray
    x2: np.ndarray
    y2: np.ndarray
    kappa: np.ndarray | None = None  # cost of each, in units of the common cost; None: 1

    @property
    def price(self) -> np.ndarray:
        return np.ones(len(self.x1)) if self.kappa is None else self.kappa


def _sign(ax, ay, bx, by, cx, cy):  # noqa: ANN001, ANN202
    return np.sign((bx - ax) * (cy - ay) - (by - ay) * (cx - ax))


def crossings(ax: np.ndarray, ay: np.ndarray, bx: np.ndarray, by: np.ndarray, o: Obstacles) -> tuple[np.ndarray, np.ndarray]:
    """Number and price of obstacles that each segment a-b properly crosses; the ends are broadcast."""
    shape = np.broadcast_shapes(*[np.shape(v) for v in (ax, ay, bx, by)])
    count, price = np.zeros(shape, np.int64), np.zeros(shape)
    turns: dict[tuple, np.ndarray] = {}
    for k in range(len(o.x1)):
        c = (o.x1[k], o.y1[k], o.x2[k], o.y2[k])
        for end in (c[:2], c[2:]):
            if end not in turns:
                turns[end] = _sign(ax, ay, bx, by, *end).astype(np.int8)
        hit = (turns[c[:2]] * turns[c[2:]] < 0) & (_sign(*c, ax, ay) * _sign(*c, bx, by) < 0)
        count += hit
        price += hit * o.price[k]
    return count, price


@dataclass(frozen=True)
class Nodes:
    """Wedge nodes: position, vertex number, and the gap as (from, to) directions; hops: neighbouring gaps and their price."""

    x: np.ndarray
    y: np.ndarray
    vertex: np.ndarray
    gaps: list[tuple[tuple[int, int], tuple[int, int]] | None]
    hops: list[tuple[int, int, float]]


def wedge_nodes(o: Obstacles) -> Nodes:
    arms: dict[tuple[int, int], list[tuple[float, tuple[int, int], float]]] = {}
    for k in range(len(o.x1)):
        p, q = (int(o.x1[k]), int(o.y1[k])), (int(o.x2[k]), int(o.y2[k]))
        if p == q:
            continue
        for a, b in ((p, q), (q, p)):
            d = (b[0] - a[0], b[1] - a[1])
            arms.setdefault(a, []).append((float(np.arctan2(d[1], d[0])), d, float(o.price[k])))
    xs, ys, vertex, gaps, hops = [], [], [], [], []
    for v, (p, own) in enumerate(sorted(arms.items())):
        own.sort()
        d = len(own)
        first = len(xs)
        for k in range(d):
            xs.append(p[0])
            ys.append(p[1])
            vertex.append(v)
            gaps.append(None if d == 1 else (own[k][1], own[(k + 1) % d][1]))
        if d > 1:
            for k in range(d):  # over the arm that parts gap k-1 from gap k
                hops.append((first + (k - 1) % d, first + k, own[k][2]))
    return Nodes(np.array(xs, np.int64), np.array(ys, np.int64), np.array(vertex, np.int64), gaps, hops)


def _in_gap(gap: tuple[tuple[int, int], tuple[int, int]] | None, dx: np.ndarray, dy: np.ndarray) -> np.ndarray:
    """Directions within a gap, its two arms included."""
    if gap is None:
        return np.ones(len(dx), bool)
    (ax, ay), (bx, by) = gap
    left_of_a, right_of_b = ax * dy - ay * dx >= 0, bx * dy - by * dx <= 0
    turn = ax * by - ay * bx
    along_a = (ax * dy - ay * dx == 0) & (ax * dx + ay * dy > 0)
    along_b = (bx * dy - by * dx == 0) & (bx * dx + by * dy > 0)
    if turn > 0:
        inside = left_of_a & right_of_b & ~((ax * dy - ay * dx == 0) & ~along_a) & ~((bx * dy - by * dx == 0) & ~along_b)
    elif turn < 0 or (ax * bx + ay * by) > 0:
        inside = left_of_a | right_of_b
    else:
        inside = left_of_a
    return inside | along_a | along_b | ((dx == 0) & (dy == 0))


def legs(ax: np.ndarray, ay: np.ndarray, o: Obstacles, nodes: Nodes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """From points to nodes: length (inf where there is no leg), crossings and price, shape (points, nodes)."""
    # nodes of one vertex differ in their gaps alone
    _, first, of = np.unique(nodes.vertex, return_index=True, return_inverse=True)
    lines = ax[:, None], ay[:, None], nodes.x[None, first], nodes.y[None, first]
    count, price = crossings(*lines, o)
    clear = ~_through(*lines, nodes)
    size = np.full((len(ax), len(nodes.x)), np.inf)
    for j, v in enumerate(of.tolist()):
        dx, dy = ax - nodes.x[j], ay - nodes.y[j]
        ok = _in_gap(nodes.gaps[j], dx, dy) & clear[:, v]
        size[ok, j] = np.hypot(dx[ok].astype(float), dy[ok].astype(float))
    return size, count[:, of], price[:, of]


def _through(ax: np.ndarray, ay: np.ndarray, bx, by, nodes: Nodes) -> np.ndarray:  # noqa: ANN001
    """Segments whose inside holds an obstacle vertex; the ends are broadcast."""
    out = np.zeros(np.broadcast_shapes(*[np.shape(v) for v in (ax, ay, bx, by)]), bool)
    for k in np.unique(nodes.vertex, return_index=True)[1].tolist():
        px, py = nodes.x[k], nodes.y[k]
        on = _sign(ax, ay, bx, by, px, py) == 0
        if on.any():
            out |= on & ((ax - px) * (bx - px) + (ay - py) * (by - py) < 0)
    return out


def _side_of_arm(nodes: Nodes, i: int, j: int) -> int:
    """Where node i's gap lies, seen along the arm that leads to node j: 1 to its left, -1 to its right, 0 without such an arm."""
    gap = nodes.gaps[i]
    if gap is None or gap[0] == gap[1]:
        return 0
    dx, dy = int(nodes.x[j] - nodes.x[i]), int(nodes.y[j] - nodes.y[i])
    for side, (ax, ay) in ((1, gap[0]), (-1, gap[1])):
        if ax * dy == ay * dx and ax * dx + ay * dy > 0:
            return side
    return 0


@dataclass(frozen=True)
class Frame:
    """Everything that paths over obstacle nodes need: legs of samples, and closures over the nodes by number of crossings."""

    obstacles: Obstacles
    nodes: Nodes
    leg: tuple[np.ndarray, np.ndarray, np.ndarray]
    among: tuple[np.ndarray, np.ndarray, np.ndarray]


def frame(x: np.ndarray, y: np.ndarray, o: Obstacles) -> Frame:
    nodes = wedge_nodes(o)
    own = legs(nodes.x, nodes.y, o, nodes)
    size, count, price = (a.copy() for a in own)
    for i in range(len(nodes.x)):  # a leg between nodes must leave and reach the right gap
        d = (nodes.x - nodes.x[i], nodes.y - nodes.y[i])
        size[i, ~_in_gap(nodes.gaps[i], *d)] = np.inf
    for i, j in np.argwhere(np.isfinite(size)).tolist():  # along a wall a path stays on the side of its gaps
        there, back = _side_of_arm(nodes, i, j), _side_of_arm(nodes, j, i)
        if there and back and there == back:
            size[i, j] = np.inf
    same = nodes.vertex[:, None] == nodes.vertex[None, :]
    size[same] = np.inf
    np.fill_diagonal(size, 0.0)
    for a, b, p in nodes.hops:
        for u, v in ((a, b), (b, a)):
            if size[u, v] > 0 or price[u, v] > p:
                size[u, v], count[u, v], price[u, v] = 0.0, 1, p
    return Frame(o, nodes, legs(x, y, o, nodes), (size, count, price))


def layered(f: Frame, layers: int) -> np.ndarray:
    """Shortest length between nodes with exactly k crossings or fewer, shape (layers + 1, nodes, nodes)."""
    size, count, _ = f.among
    m = len(size)
    out = np.full((layers + 1, m, m), np.inf)
    for k in range(layers + 1):
        out[k] = np.where(count <= k, size, np.inf)
    for _ in range(max(1, int(np.ceil(np.log2(max(2, 2 * m)))))):
        new = out.copy()
        for i in range(layers + 1):
            for j in range(layers + 1 - i):
                for w in range(m):
                    np.minimum(new[i + j], out[i][:, w, None] + out[j][None, w, :], out=new[i + j])
        if np.array_equal(new, out):
            break
        out = new
    return out


def finite_cost(x: np.ndarray, y: np.ndarray, kappa: float) -> float:
    """A crossing cost that stands for an infinite one: above the sum of squares of any path over the samples."""
    if np.isfinite(kappa):
        return kappa
    side = float(max(np.ptp(x), np.ptp(y), 1)) if len(x) else 1.0
    return 8.0 * side * side * (len(x) + 1)


def soft_distances(x: np.ndarray, y: np.ndarray, o: Obstacles, kappa: float) -> tuple[np.ndarray, np.ndarray]:
    """min over paths of length**2 + kappa * price of what they cross, between all pairs, and the crossings of a best path (fewest on ties).

    One common price: layers are the number of crossings, and only those up to the straight line's can win.  Prices that
    differ are searched path by path (``best_paths``).  An infinite kappa counts as ``finite_cost``: fewest crossings first.
    """
    kappa = finite_cost(x, y, kappa)
    if len(o.x1) and len(set(o.price.tolist())) > 1:
        n = len(x)
        cost, used = np.zeros((n, n)), np.zeros((n, n), np.int64)
        a, b = np.triu_indices(n, 1)
        cost[a, b], used[a, b], _ = best_paths(x, y, o, kappa, a, b)
        return cost + cost.T, used + used.T
    return _layered_distances(x, y, o, kappa * (float(o.price[0]) if len(o.x1) else 1.0))


def best_paths(x: np.ndarray, y: np.ndarray, o: Obstacles, kappa: float, a: np.ndarray, b: np.ndarray, known: Frame | None = None) -> tuple[np.ndarray, np.ndarray, list[list[tuple[int, int]]]]:
    """For the asked pairs the least length**2 + kappa * price, the crossings of such a path, and where it bends.

    From each first sample, paths over obstacle nodes are settled in order of length; one is dropped where a path no longer
    is also no dearer, so what stays at a node is its Pareto front of length and price.
    """
    kappa = finite_cost(x, y, kappa)
    straight, price = crossings(x[a], y[a], x[b], y[b], o)
    cost = (x[a] - x[b]).astype(float) ** 2 + (y[a] - y[b]).astype(float) ** 2 + kappa * price
    used, bends = straight.astype(np.int64), [[] for _ in range(len(a))]
    if not len(o.x1) or not len(a):
        return cost, used, bends
    f = known or frame(x, y, o)
    cost[_through(x[a], y[a], x[b], y[b], f.nodes)] = np.inf
    size, count, paid = f.leg
    step, steps_up, step_paid = f.among
    for p in np.unique(a).tolist():
        pairs = np.flatnonzero(a == p)
        if np.isfinite(cost[pairs]).all() and not (straight[pairs] > 0).any():
            continue
        ends = b[pairs]
        limit = float(np.sqrt(cost[pairs].max())) if np.isfinite(cost[pairs]).all() else np.inf
        queue = [(float(size[p, v]), float(paid[p, v]), int(count[p, v]), v, -1) for v in range(size.shape[1]) if np.isfinite(size[p, v]) and size[p, v] <= limit]
        heapq.heapify(queue)
        cheapest = np.full(size.shape[1], np.inf)
        settled: list[tuple[float, float, int, int, int]] = []
        while queue:
            length, dear, k, v, back = heapq.heappop(queue)
            if dear >= cheapest[v] - 1e-12:
                continue
            cheapest[v] = dear
            here = len(settled)
            settled.append((length, dear, k, v, back))
            for u in np.flatnonzero(np.isfinite(step[v])).tolist():
                more = dear + float(step_paid[v, u])
                if u != v and more < cheapest[u] - 1e-12 and length + step[v, u] <= limit:
                    heapq.heappush(queue, (length + float(step[v, u]), more, k + int(steps_up[v, u]), u, here))
        if not settled:
            continue
        at = np.array([s[3] for s in settled])
        total = np.array([s[0] for s in settled])[:, None] + size[ends][:, at].T
        own = total**2 + kappa * (np.array([s[1] for s in settled])[:, None] + paid[ends][:, at].T)
        layers = np.array([s[2] for s in settled])[:, None] + count[ends][:, at].T
        low = own.min(axis=0)
        for j in np.flatnonzero(low < cost[pairs] * (1 - 1e-12)).tolist():
            ties = np.flatnonzero(own[:, j] <= low[j] * (1 + 1e-12))
            best = int(ties[np.argmin(layers[ties, j])])
            cost[pairs[j]], used[pairs[j]] = own[best, j], layers[best, j]
            way, back = [], best
            while back >= 0:
                v = settled[back][3]
                spot = (int(f.nodes.x[v]), int(f.nodes.y[v]))
                if not way or way[-1] != spot:
                    way.append(spot)
                back = settled[back][4]
            bends[pairs[j]] = way[::-1]
    return cost, used, bends


def _layered_distances(x: np.ndarray, y: np.ndarray, o: Obstacles, kappa: float) -> tuple[np.ndarray, np.ndarray]:
    rows = Rows(x, y, o, 1.0, unit=kappa)
    cost, k = rows.costs(0, len(x), 0)
    for m in (cost, k):
        m[:] = np.triu(m, 1) + np.triu(m, 1).T
    return cost, k


class Rows:
    """Soft distances of one region by blocks of rows: what is held is a block times the region, never its square."""

    #: Pairs of a block.
    BLOCK = 250_000
    #: Samples of a region up to which a square of them is less work than boxes.
    FEW = 128

    def __init__(self, x: np.ndarray, y: np.ndarray, o: Obstacles, kappa: float, unit: float | None = None) -> None:
        self.x, self.y, self.o, self.kappa = x, y, o, finite_cost(x, y, kappa)
        self.own_prices = unit is None and len(o.x1) > 0 and len(set(o.price.tolist())) > 1
        self.unit = unit if unit is not None else self.kappa * (float(o.price[0]) if len(o.x1) else 1.0)
        self.price = np.full(len(o.x1), self.unit) if unit is not None else self.kappa * o.price
        self.among = np.zeros((0, 0, 0))
        # the ends of obstacles, and on which side of each obstacle a sample lies
        ends = np.stack([np.concatenate([o.x1, o.x2]), np.concatenate([o.y1, o.y2])], axis=1)
        self.ends, at = np.unique(ends, axis=0, return_inverse=True)
        self.first, self.last = np.split(at.ravel(), 2)
        self.side = np.stack([_sign(o.x1[k], o.y1[k], o.x2[k], o.y2[k], x, y) for k in range(len(o.x1))]).astype(np.int8) if len(o.x1) else np.zeros((0, len(x)), np.int8)

    @cached_property
    def frame(self) -> Frame | None:
        return frame(self.x, self.y, self.o) if len(self.o.x1) else None

    def crossings(self, lo: int, hi: int, first: int, size: float | None = None) -> np.ndarray:
        """Obstacles that the straight lines from samples lo..hi to those from ``first`` on properly cross.

        With ``size``, an obstacle is held only against lines whose box shares a grid cell of that side with its own.
        """
        a, b = np.arange(lo, hi)[:, None], np.arange(first, len(self.x))[None, :]
        if size is None:
            return self._crossed(a, b, False)[0]
        cell = lambda v: np.floor(v / size).astype(np.int64)
        (ax, ay), (bx, by) = ((cell(self.x[i]), cell(self.y[i])) for i in (a, b))
        x0, x1, y0, y1 = np.minimum(ax, bx), np.maximum(ax, bx), np.minimum(ay, by), np.maximum(ay, by)
        count = np.zeros(x0.shape, np.int64)
        for k in range(len(self.o.x1)):
            ends = (self.o.x1[k], self.o.y1[k], self.o.x2[k], self.o.y2[k])
            (u0, u1), (v0, v1) = sorted((cell(ends[0]), cell(ends[2]))), sorted((cell(ends[1]), cell(ends[3])))
            i, j = np.nonzero((x0 <= u1) & (x1 >= u0) & (y0 <= v1) & (y1 >= v0) & (self.side[k][a] * self.side[k][b] < 0))
            p, q = i + lo, j + first
            of = [_sign(self.x[p], self.y[p], self.x[q], self.y[q], *end) for end in (ends[:2], ends[2:])]
            count[i, j] += of[0] * of[1] < 0
        return count

    def blocks(self, part: int, parts: int, least: int = 1):  # noqa: ANN201
        """The row blocks (from, to) of one of several parts, dealt in turn, of ``least`` rows at least."""
        step = max(least, self.BLOCK // max(1, len(self.x)))
        for lo in range(part * step, len(self.x), parts * step):
            yield lo, min(lo + step, len(self.x))

    def _crossed(self, a: np.ndarray, b: np.ndarray, ends: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Obstacles that straight lines between samples cross, what these cost, and whether a line leads through an obstacle's end."""
        x, y = self.x, self.y
        ax, ay, bx, by = x[a], y[a], x[b], y[b]
        dx, dy = bx - ax, by - ay
        count, paid = np.zeros(dx.shape, np.int64), np.zeros(dx.shape)
        through = np.zeros(dx.shape, bool)
        turn = []
        for vx, vy in self.ends.tolist():
            t = np.sign(dx * (vy - ay) - dy * (vx - ax)).astype(np.int8)
            if ends and not t.all():
                at = np.nonzero(t == 0)
                p, q = np.broadcast_to(a, dx.shape)[at], np.broadcast_to(b, dx.shape)[at]
                through[at] |= (x[p] - vx) * (x[q] - vx) + (y[p] - vy) * (y[q] - vy) < 0
            turn.append(t)
        for k in range(len(self.o.x1)):
            hit = (turn[self.first[k]] * turn[self.last[k]] < 0) & (self.side[k][a] * self.side[k][b] < 0)
            count += hit
            paid += hit * self.price[k]
        return count, paid, through

    def _squares(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return ((self.x[a] - self.x[b]) ** 2 + (self.y[a] - self.y[b]) ** 2).astype(float)

    def _layers(self, most: int) -> np.ndarray:
        if len(self.among) <= most:
            self.among = layered(self.frame, most)
        return self.among

    def costs(self, lo: int, hi: int, first: int) -> tuple[np.ndarray, np.ndarray]:
        """Cost and crossings (fewest on ties) of best paths from samples lo..hi to those from ``first`` on."""
        a, b = np.arange(lo, hi)[:, None], np.arange(first, len(self.x))[None, :]
        count, paid, through = self._crossed(a, b)
        cost, used = self._squares(a, b) + paid, count.copy()
        p, q = np.nonzero((count > 0) | through)
        if len(p):
            cost[p, q], used[p, q] = self._bent(p + lo, q + first, cost[p, q], count[p, q], through[p, q])
        return cost, used

    def pair_costs(self, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The same for given pairs."""
        count, paid, through = self._crossed(a, b)
        cost, used = self._squares(a, b) + paid, count.copy()
        at = np.flatnonzero((count > 0) | through)
        at = at[np.argsort(a[at], kind="stable")]
        for lo in range(0, len(at), self.BLOCK):
            own = at[lo : lo + self.BLOCK]
            cost[own], used[own] = self._bent(a[own], b[own], cost[own], count[own], through[own])
        return cost, used

    def _bent(self, a: np.ndarray, b: np.ndarray, cost: np.ndarray, straight: np.ndarray, through: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Paths over obstacle ends against the straight lines of some pairs."""
        if self.own_prices:
            cost, used, _ = best_paths(self.x, self.y, self.o, self.kappa, a, b, self.frame)
            return cost, used
        # a line through an end is no leg; what it costs there is at most the crossings of all obstacles
        cost, used = np.where(through, np.inf, cost), straight.copy()
        bound = straight + through * len(self.o.x1)
        layers = int(bound.max(initial=0))
        among = self._layers(layers)
        size, count, _ = self.frame.leg
        rows, at = np.unique(a, return_inverse=True)
        nodes = size.shape[1]
        reach = np.full((layers + 1, len(rows), nodes), np.inf)  # from a sample to a node with at most k crossings
        for k in range(layers + 1):
            for v in range(nodes):
                left = k - count[rows, v]
                way = np.where(left >= 0, size[rows, v], np.inf)
                np.minimum(reach[k], way[:, None] + among[np.maximum(left, 0), v, :], out=reach[k])
        for k in range(layers + 1):
            # no bend is shorter than the line, so only fewer crossings can win
            own = np.flatnonzero((k < straight) | (through & (k <= bound)))
            if not len(own):
                continue
            row, to = at[own], b[own]
            length = np.full(len(own), np.inf)
            for v in range(nodes):
                left = k - count[to, v]
                np.minimum(length, reach[np.maximum(left, 0), row, v] + np.where(left >= 0, size[to, v], np.inf), out=length)
            with np.errstate(invalid="ignore"):
                paid = length**2 + (self.unit * k if k else 0.0)
            better = paid < cost[own] * (1 - 1e-12)
            cost[own[better]], used[own[better]] = paid[better], k
        return cost, used

    def lengths(self, lo: int, hi: int, first: int) -> np.ndarray:
        """min over paths of length + kappa * price from samples lo..hi to those from ``first`` on."""
        a, b = np.arange(lo, hi)[:, None], np.arange(first, len(self.x))[None, :]
        _, paid, through = self._crossed(a, b)
        best = np.hypot((self.x[a] - self.x[b]).astype(float), (self.y[a] - self.y[b]).astype(float)) + paid
        if self.frame is None:
            return best
        best[through] = np.inf
        own, far = self._to_nodes
        for v in range(own.shape[1]):
            np.minimum(best, own[lo:hi, v, None] + far[None, first:, v], out=best)
        return best

    @cached_property
    def _to_nodes(self) -> tuple[np.ndarray, np.ndarray]:
        """Least length + kappa * price from each sample to each node: by one leg, and by any path."""
        size, _, price = self.frame.among
        d = size + self.kappa * price
        for w in range(len(d)):
            np.minimum(d, d[:, w, None] + d[None, w, :], out=d)
        s, _, p = self.frame.leg
        own = s + self.kappa * p
        far = np.full(own.shape, np.inf)
        for v in range(len(d)):
            np.minimum(far, own[:, v, None] + d[None, v, :], out=far)
        return own, far

    @cached_property
    def _tree(self) -> tuple[witness.Tree, np.ndarray, list[np.ndarray], np.ndarray]:
        """Boxes over the samples, witnesses, on which side of each obstacle a box lies as a whole, and obstacles no path slips through."""
        tree, o = witness.Tree(self.x, self.y), self.o
        sides = []
        for x0, x1, y0, y1 in tree.levels:
            a, b = -(o.y2 - o.y1).astype(float)[:, None], (o.x2 - o.x1).astype(float)[:, None]
            at = -(a[:, 0] * o.x1 + b[:, 0] * o.y1)[:, None]
            low = np.minimum(a * x0, a * x1) + np.minimum(b * y0, b * y1) + at
            high = np.maximum(a * x0, a * x1) + np.maximum(b * y0, b * y1) + at
            sides.append((low > 0).astype(np.int8) - (high < 0).astype(np.int8))
        tight = np.ones(len(o.x1), bool)
        for k in range(len(o.x1)):
            vx, vy = self.ends[:, 0], self.ends[:, 1]
            on = _sign(o.x1[k], o.y1[k], o.x2[k], o.y2[k], vx, vy) == 0
            tight[k] = not (on & ((o.x1[k] - vx) * (o.x2[k] - vx) + (o.y1[k] - vy) * (o.y2[k] - vy) < 0)).any()
        return tree, witness.near_points(self.x, self.y), sides, tight

    def _line(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Cost of straight lines, infinite through an obstacle's end: no witness needs those."""
        if not len(self.o.x1):
            return self._squares(a, b)
        _, paid, through = self._crossed(a, b)
        return np.where(through, np.inf, self._squares(a, b) + paid)

    def _beaten(self, level: int, i: np.ndarray, r: np.ndarray, c: np.ndarray, slack: float) -> np.ndarray:
        """Boxes that are cheaper to reach from i by way of r, whatever paths lead into them.

        From above, the line r-q crosses at most what may lie between r and the box.  From below, a path to q crosses what
        surely lies between i and the box, or goes around an end of it.
        """
        tree, near, sides, tight = self._tree
        sight = witness.Sight(tree, level, i, r, c)
        out = np.zeros(len(i), bool)
        margin = slack * (sight.far(sight.px, sight.py) + self.price.sum())
        ahead = sight.gain() - sight.hop - margin
        if not len(self.o.x1):
            return ahead > 0
        first = self._line(i, r) - sight.hop
        at = np.flatnonzero(ahead - first + self.price.sum() > 0)
        if not len(at):
            return out
        sight.only(at)
        i, r, c, margin, ahead, first = i[at], r[at], c[at], margin[at], ahead[at], first[at]
        ends = self.ends.tolist()
        from_p = [sight.turns(sight.px, sight.py, *e) for e in ends]
        from_r = [sight.turns(sight.rx, sight.ry, *e) for e in ends]
        most, sure = np.zeros(len(at)), np.zeros((len(self.o.x1), len(at)), bool)
        for k in range(len(self.o.x1)):
            u, v, box = self.first[k], self.last[k], sides[level][k][c]
            most += ~((self.side[k][r] * box == 1) | (from_r[u] * from_r[v] == 1)) * self.price[k]
            if tight[k]:
                sure[k] = (self.side[k][i] * box == -1) & (from_p[u] * from_p[v] == -1)
        won = ahead - first - most + self.price @ sure > 0
        left = np.flatnonzero(won & sure.any(axis=0))
        if len(left):
            sight.only(left)
            sure, around = sure[:, left], {}
            low = np.full(sure.shape, np.inf)
            for k in np.flatnonzero(sure.any(axis=1)).tolist():
                for e in (self.first[k], self.last[k]):
                    if e not in around:
                        around[e] = sight.around(*ends[e])
                low[k] = np.where(sure[k], np.minimum(around[self.first[k]], around[self.last[k]]), np.inf)
            # a path that goes around some obstacle crosses those at least whose ends are farther off than any it goes around
            order = np.argsort(np.where(sure, -low, np.inf), axis=0, kind="stable")
            paid = np.take_along_axis(np.where(sure, self.price[:, None], 0.0), order, axis=0)
            bent = np.take_along_axis(low, order, axis=0) + np.cumsum(paid, axis=0) - paid
            won[left] = (sight.hop + first[left] + most[left] + margin[left] < bent.min(axis=0))
        out[at] = won
        return out

    def unwitnessed(self, lo: int, hi: int, slack: float = 1e-9) -> tuple[np.ndarray, np.ndarray]:
        """Pairs from samples lo..hi to any other that no sample next to the first one beats: a superset of the shortest-path edges.

        A witness r drops p-q where the straight lines p-r and r-q together cost less than the best path p-q.  Tried are
        close samples in eight sectors around p, on whole boxes of samples first and then on what is left of them.  In a
        region of few samples every sample is tried, on best paths.
        """
        if len(self.x) <= self.FEW and not self.own_prices:
            return self._undercut(lo, hi, slack)
        tree, near, _, _ = self._tree
        found: list[tuple[np.ndarray, np.ndarray]] = [(np.zeros(0, np.int64), np.zeros(0, np.int64))]
        for start in range(lo, hi, 256):
            rows = np.arange(start, min(start + 256, hi))
            witness.fill(self.x, self.y, near, rows)
            for i, q in tree.left(rows, lambda level, i, c: witness.tried(tree, near, level, i, c, lambda i, r, c: self._beaten(level, i, r, c, slack))):
                found.append(self._singly(i, q, near, slack))
        return np.concatenate([f[0] for f in found]), np.concatenate([f[1] for f in found])

    def _undercut(self, lo: int, hi: int, slack: float) -> tuple[np.ndarray, np.ndarray]:
        """Pairs from samples lo..hi that no third sample beats, both ways on best paths."""
        cost, _ = self.costs(0, len(self.x), 0)
        own = cost[lo:hi]
        via = np.full(own.shape, np.inf)
        for r in range(len(cost)):
            np.minimum(via, own[:, r, None] + cost[None, r], out=via)
        p, q = np.nonzero(via >= own * (1 - slack))
        apart = p + lo != q
        return p[apart] + lo, q[apart]

    def _singly(self, i: np.ndarray, q: np.ndarray, near: np.ndarray, slack: float) -> tuple[np.ndarray, np.ndarray]:
        """Those of some pairs that no witness of the first sample beats."""
        cost = self._squares(i, q)

        def stay(r: np.ndarray, line) -> np.ndarray:  # noqa: ANN001
            out = (r < 0) | (r == q)
            at = np.flatnonzero(~out)
            # what the squares alone refute needs no obstacles
            at = at[self._squares(i[at], r[at]) + self._squares(r[at], q[at]) < cost[at] * (1 - slack)]
            beaten = self._line(i[at], r[at]) + line(r[at], q[at]) < cost[at] * (1 - slack)
            out[:] = True
            out[at[beaten]] = False
            return out

        best = lambda a, b: self.pair_costs(a, b)[0]
        towards = witness.sector(self.x[q] - self.x[i], self.y[q] - self.y[i])
        # the square is below every path's cost: what it shows needs no paths
        for known in (False, True):
            if known:
                cost = best(i, q)
            for s in (None, *range(witness.SECTORS)):
                kept = stay(near[i, towards if s is None else s], self._line)
                i, q, cost, towards = i[kept], q[kept], cost[kept], towards[kept]
        if len(self.o.x1) and len(i):
            # where the best path bends, a witness lies towards the bend and is left on a bent path, too
            dx, dy = self.ends[:, 0] - self.x[i, None], self.ends[:, 1] - self.y[i, None]
            turn = (np.hypot(dx, dy) + np.hypot(self.ends[:, 0] - self.x[q, None], self.ends[:, 1] - self.y[q, None])).argmin(axis=1)
            at = np.arange(len(i))
            towards = witness.sector(dx[at, turn], dy[at, turn])
            for s in (None, *range(witness.SECTORS)):
                kept = stay(near[i, towards if s is None else s], best)
                i, q, cost, towards = i[kept], q[kept], cost[kept], towards[kept]
        return i, q


def additive_distances(qx: np.ndarray, qy: np.ndarray, x: np.ndarray, y: np.ndarray, o: Obstacles, kappa: float, known: Frame | None = None) -> np.ndarray:
    """min over paths of length + kappa * price from each query point to each sample; no layers are needed."""
    direct = np.hypot(qx[:, None] - x[None, :], qy[:, None] - y[None, :]).astype(float)
    if not len(o.x1):
        return direct
    lines = qx[:, None], qy[:, None], x[None, :], y[None, :]
    best = direct + kappa * crossings(*lines, o)[1]
    f = known or frame(x, y, o)
    best[_through(*lines, f.nodes)] = np.inf
    size, _, cost = f.among
    d = size + kappa * cost
    for w in range(len(d)):
        np.minimum(d, d[:, w, None] + d[None, w, :], out=d)
    s, _, p = f.leg
    q, _, r = legs(qx, qy, o, f.nodes)
    to_node = np.full((len(x), len(d)), np.inf)
    for v in range(len(d)):
        np.minimum(to_node, (s + kappa * p)[:, v, None] + d[None, v, :], out=to_node)
    own = q + kappa * r
    for w in range(len(d)):
        np.minimum(best, own[:, w, None] + to_node[None, :, w], out=best)
    return best


def rim_distances(qx: np.ndarray, qy: np.ndarray, rim: tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray], o: Obstacles, kappa: float) -> np.ndarray:
    """min over paths of length + kappa * price from each query point to the nearest point of any of the segments.

    A last straight piece ends at its foot on a segment, at a segment's end, or where an obstacle meets a segment: between
    these the price is constant and the length falls towards the foot.
    """
    x1, y1, x2, y2 = (v.astype(float) for v in rim)
    dx, dy = x2 - x1, y2 - y1
    stops = [np.stack([x1, y1], axis=1), np.stack([x2, y2], axis=1)]
    for k in range(len(o.x1)):
        ex, ey = float(o.x2[k] - o.x1[k]), float(o.y2[k] - o.y1[k])
        den = dx * ey - dy * ex
        with np.errstate(divide="ignore", invalid="ignore"):
            t = ((o.x1[k] - x1) * ey - (o.y1[k] - y1) * ex) / den
            u = ((o.x1[k] - x1) * dy - (o.y1[k] - y1) * dx) / den
        at = np.flatnonzero((den != 0) & (t > 0) & (t < 1) & (u >= 0) & (u <= 1))
        stops.append(np.stack([x1[at] + t[at] * dx[at], y1[at] + t[at] * dy[at]], axis=1))
    ends = np.unique(np.concatenate(stops), axis=0)

    def straight(px: np.ndarray, py: np.ndarray, gaps: list | None) -> np.ndarray:
        """Least cost of one straight piece from each point; from a node it must leave by the node's gap."""
        best = np.full(len(px), np.inf)
        for lo in range(0, len(px), 256):
            x, y = px[lo : lo + 256, None], py[lo : lo + 256, None]
            foot = np.clip(((x - x1) * dx + (y - y1) * dy) / np.maximum(dx * dx + dy * dy, 1e-300), 0, 1)
            tx, ty = x1 + foot * dx, y1 + foot * dy
            if len(o.x1):
                tx, ty = (np.concatenate([t, np.broadcast_to(e, (len(x), len(ends)))], axis=1) for t, e in ((tx, ends[:, 0]), (ty, ends[:, 1])))
            length = np.hypot(x - tx, y - ty)
            if len(o.x1):
                # an end on an obstacle isn't a crossing: look from a hair before it
                wide = [np.broadcast_to(v, tx.shape).ravel() for v in (x, y)]
                _, price = crossings(*wide, (tx + (x - tx) * 1e-9).ravel(), (ty + (y - ty) * 1e-9).ravel(), o)
                length = length + kappa * price.reshape(tx.shape)
                for row, gap in enumerate((gaps or [])[lo : lo + 256]):
                    length[row, ~_in_gap(gap, tx[row] - x[row], ty[row] - y[row])] = np.inf
            best[lo : lo + 256] = length.min(axis=1, initial=np.inf)
        return best

    best = straight(qx.astype(float), qy.astype(float), None)
    if not len(o.x1) or not len(qx) or not len(x1):
        return best
    f = frame(qx, qy, o)
    last = straight(f.nodes.x.astype(float), f.nodes.y.astype(float), f.nodes.gaps)
    size, _, paid = f.among
    d = size + kappa * paid
    for w in range(len(d)):
        np.minimum(d, d[:, w, None] + d[None, w, :], out=d)
    onward = (d + last[None, :]).min(axis=1)
    q, _, r = f.leg
    return np.minimum(best, (q + kappa * r + onward[None, :]).min(axis=1))


def _meeting_boxes(ends: np.ndarray, at_once: int = 500_000):  # noqa: ANN202
    """Pairs of segments (lower number first) whose boxes meet, some hundred thousand at a time: sweep along x, then look at y."""
    (x0, x1), (y0, y1) = ((np.minimum(ends[:, k], ends[:, k + 2]), np.maximum(ends[:, k], ends[:, k + 2])) for k in (0, 1))
    order = np.argsort(x0, kind="stable")
    more = np.searchsorted(x0[order], x1[order], side="right") - np.arange(len(ends)) - 1
    before = np.cumsum(more) - more
    lo = 0
    while lo < len(ends):
        hi = max(lo + 1, int(np.searchsorted(before, before[lo] + at_once)))
        n = more[lo:hi]
        first = np.repeat(np.arange(lo, hi), n)
        second = first + 1 + np.arange(len(first)) - np.repeat(before[lo:hi] - before[lo], n)
        i, j = order[first], order[second]
        meet = (y0[i] <= y1[j]) & (y0[j] <= y1[i])
        i, j = i[meet], j[meet]
        yield np.minimum(i, j), np.maximum(i, j)
        lo = hi


def planarise(x1: np.ndarray, y1: np.ndarray, x2: np.ndarray, y2: np.ndarray, unit: int = 64) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Vertices (coordinates times ``unit``, whole) and edges of the drawing with a vertex at every intersection."""
    ends = np.stack([x1, y1, x2, y2], axis=1).astype(float)
    cuts: list[list[float]] = [[0.0, 1.0] for _ in range(len(ends))]
    for i, j in _meeting_boxes(ends):
        (a, b, c, d), rest = ends[i].T, ends[j]
        den = (c - a) * (rest[:, 3] - rest[:, 1]) - (d - b) * (rest[:, 2] - rest[:, 0])
        with np.errstate(divide="ignore", invalid="ignore"):
            t = ((rest[:, 0] - a) * (rest[:, 3] - rest[:, 1]) - (rest[:, 1] - b) * (rest[:, 2] - rest[:, 0])) / den
            u = ((rest[:, 0] - a) * (d - b) - (rest[:, 1] - b) * (c - a)) / den
        hit = np.flatnonzero((den != 0) & (t >= 0) & (t <= 1) & (u >= 0) & (u <= 1))
        for p, q, v, w in zip(i[hit].tolist(), j[hit].tolist(), t[hit].tolist(), u[hit].tolist(), strict=True):
            cuts[p].append(v)
            cuts[q].append(w)
    pairs, points = set(), {}
    for (a, b, c, d), own in zip(ends.tolist(), cuts, strict=True):
        t = np.unique(own)
        px, py = np.rint((a + t * (c - a)) * unit).astype(np.int64), np.rint((b + t * (d - b)) * unit).astype(np.int64)
        ids = [points.setdefault((int(p), int(q)), len(points)) for p, q in zip(px, py, strict=True)]
        pairs |= {(min(p, q), max(p, q)) for p, q in zip(ids[:-1], ids[1:], strict=True) if p != q}
    at = np.array(list(points), np.int64).reshape(-1, 2)
    return at[:, 0], at[:, 1], np.array(sorted(pairs), np.int64).reshape(-1, 2)

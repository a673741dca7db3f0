"""Order-dependent outlier filters on one region's edges."""

from __future__ import annotations

import heapq
from collections import deque

import numpy as np


#: Vertices of a held bridge's side up to which each is watched.
WATCHED = 64


def dynamic_mean(values: np.ndarray, tau: float) -> np.ndarray:
    """The largest set whose members are all at most tau times their own mean: a prefix of the ascending order."""
    if tau <= 1:
        raise ValueError("tau must be above 1")
    if not len(values):
        return np.zeros(0, bool)
    order = np.argsort(values, kind="stable")
    v = values[order].astype(float)
    ok = v <= tau * np.cumsum(v) / np.arange(1, len(v) + 1)
    keep = np.zeros(len(v), bool)
    keep[order[: int(np.flatnonzero(ok).max()) + 1]] = True
    return keep


class LiveGraph:
    """A graph that loses edges and vertices; answers whether an edge is a bridge and what its smaller side is."""

    def __init__(self, n: int, edges: np.ndarray):
        self.near: list[dict[int, int]] = [{} for _ in range(n)]
        for k, (a, b) in enumerate(edges.tolist()):
            self.near[a][b] = k
            self.near[b][a] = k

    def side(self, a: int, b: int) -> set[int] | None:
        """With edge a-b taken out: the vertices of the side that is exhausted first, or None if the sides still meet.

        Both sides widen ring by ring, so ends that a short way joins meet soon.
        """
        seen = ({a}, {b})
        front = (deque([a]), deque([b]))
        while True:
            for own, other, queue in ((seen[0], seen[1], front[0]), (seen[1], seen[0], front[1])):
                if not queue:
                    return own
                v = queue.popleft()
                for u in self.near[v]:
                    if (v == a and u == b) or (v == b and u == a) or u in own:
                        continue
                    if u in other:
                        return None
                    own.add(u)
                    queue.append(u)

    def rest_of(self, v: int, away: int) -> set[int]:
        """The vertices that are reached from v without its edge to ``away``."""
        seen, queue = {v}, [v]
        while queue:
            w = queue.pop()
            for u in self.near[w]:
                if u not in seen and not (w == v and u == away):
                    seen.add(u)
                    queue.append(u)
        return seen

    def components(self) -> np.ndarray:
        """The lowest vertex of each vertex's component."""
        label = np.full(len(self.near), -1)
        for v in range(len(self.near)):
            if label[v] < 0:
                label[v], queue = v, [v]
                while queue:
                    for u in self.near[queue.pop()]:
                        if label[u] < 0:
                            label[u] = v
                            queue.append(u)
        return label

    def drop(self, a: int, b: int) -> None:
        del self.near[a][b], self.near[b][a]


def connected_mean(n: int, edges: np.ndarray, length: np.ndarray, mult: np.ndarray, tau: float, min_samples: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges and samples kept when the graph must stay connected.

    The longest edge above tau times the mean goes if its ends stay connected, or, with the whole smaller side, if that
    side holds fewer than ``min_samples`` samples (ties: the side with the larger lowest vertex); else it is held until
    something has gone.
    """
    keep, alive = np.ones(len(edges), bool), np.ones(n, bool)
    if not len(edges):
        return keep, alive
    graph = LiveGraph(n, edges)
    order = np.lexsort((edges[:, 1], edges[:, 0], -length)).tolist()
    total, count = float(length.sum()), len(edges)
    of = graph.components()
    size = np.bincount(of, mult, len(of)).astype(np.int64)  # samples of a component: it loses some, but never falls apart
    # a bridge that is held is asked again once so many samples have gone that one of its sides may have become small:
    # of a side of few vertices those that it loses are counted, else all that go
    at, gone, held, ready = 0, 0, [], []
    watch: dict[int, list[tuple[int, list[int]]]] = {}
    rest: dict[int, list[int]] = {}
    while True:
        while held and held[0][0] < gone:
            heapq.heappush(ready, heapq.heappop(held)[1])
        if ready:
            turn = heapq.heappop(ready)
        elif at < len(order):
            turn, at = at, at + 1
        else:
            break
        k = order[turn]
        if not keep[k]:
            continue
        if count == 0 or length[k] <= tau * total / count * (1 + 1e-12):
            break
        a, b = map(int, edges[k])
        side = graph.side(a, b)
        if side is not None:
            own = int(mult[list(side)].sum())
            sizes = (own, int(size[of[a]]) - own)
            if min(sizes) >= min_samples:
                few = len(side) <= WATCHED
                heapq.heappush(held, (gone + (sizes[1] if few else min(sizes)) - min_samples, turn))
                if few:
                    rest[turn] = [own]
                    for v in side:
                        watch.setdefault(v, []).append((turn, rest[turn]))
                continue
            lesser = side
            if sizes[1] <= sizes[0]:
                far = graph.rest_of(b if a in side else a, a if a in side else b)
                lesser = side if (sizes[0], -min(side)) < (sizes[1], -min(far)) else far
            size[of[a]] -= min(sizes)
            gone += min(sizes)
            for v in lesser:
                alive[v] = False
                for other, samples in watch.pop(v, ()):
                    samples[0] -= int(mult[v])
                    if samples[0] < min_samples and rest.get(other) is samples:
                        heapq.heappush(ready, other)
                for u in list(graph.near[v]):
                    j = graph.near[v][u]
                    graph.drop(v, u)
                    keep[j] = False
                    total, count = total - float(length[j]), count - 1
        if keep[k]:
            graph.drop(a, b)
            keep[k] = False
            total, count = total - float(length[k]), count - 1
    return keep, alive


def two_core(n: int, edges: np.ndarray) -> np.ndarray:
    """Edges left when those with an end of degree one go until there are none."""
    keep = np.ones(len(edges), bool)
    while True:
        degree = np.bincount(edges[keep].reshape(-1), minlength=n)
        loose = keep & ((degree[edges[:, 0]] == 1) | (degree[edges[:, 1]] == 1)) if len(edges) else keep
        if not loose.any():
            return keep
        keep &= ~loose

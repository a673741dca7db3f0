"""Proximity graphs of one point set: Delaunay, Gabriel, and the shortest-path graph.

Edges are index pairs (a < b).  Weights are squared lengths (exact integers)
unless a power is given.
"""

from __future__ import annotations

import heapq

import numpy as np

#: Point counts up to which cubic array methods beat the triangulation.
BRUTE = 400


def squared(x: np.ndarray, y: np.ndarray, edges: np.ndarray) -> np.ndarray:
    dx, dy = x[edges[:, 0]] - x[edges[:, 1]], y[edges[:, 0]] - y[edges[:, 1]]
    return dx * dx + dy * dy


def complete(n: int) -> np.ndarray:
    a, b = np.triu_indices(n, 1)
    return np.stack([a, b], axis=1)


def lune_empty(x: np.ndarray, y: np.ndarray, edges: np.ndarray, beta: float = 1.0) -> np.ndarray:
    """Edges whose beta-lune holds no other point in its inside; beta 1 is the diametral disk (exact)."""
    out = np.ones(len(edges), bool)
    for k, (p, q) in enumerate(edges.tolist()):
        if beta == 1.0:
            inside = (x[p] - x) * (x[q] - x) + (y[p] - y) * (y[q] - y) < 0
        else:
            # two disks of radius beta/2 |pq|, centred on the line through p and q
            w, v = 1 - beta / 2, beta / 2
            r2 = (beta / 2) ** 2 * float((x[p] - x[q]) ** 2 + (y[p] - y[q]) ** 2)
            d1 = (x - (w * x[p] + v * x[q])) ** 2 + (y - (w * y[p] + v * y[q])) ** 2
            d2 = (x - (v * x[p] + w * x[q])) ** 2 + (y - (v * y[p] + w * y[q])) ** 2
            inside = np.maximum(d1, d2) < r2 * (1 - 1e-12)
        inside[[p, q]] = False
        out[k] = not inside.any()
    return out


#: Points up to which all are looked at together.
FEW = 120


def gabriel(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """All pairs whose open diametral disk is empty (ties on the circle don't count)."""
    n = len(x)
    if n < 2:
        return np.zeros((0, 2), np.int64)
    if n <= FEW:
        return _gabriel_of_few(x, y)
    if n > BRUTE:
        edges = delaunay(x, y)[1]
        return edges[_disk_empty(x, y, edges)]
    found = []
    for p in range(n - 1):
        dx, dy = x - x[p], y - y[p]
        reach = dx * dx + dy * dy  # r is inside the disk over pq iff |r-p|^2 < (r-p).(q-p)
        q = np.arange(p + 1, n)
        blocked = (reach[:, None] < dx[:, None] * dx[q][None, :] + dy[:, None] * dy[q][None, :])
        blocked[p] = False
        blocked[q, np.arange(len(q))] = False
        free = q[~blocked.any(axis=0)]
        found.append(np.stack([np.full(len(free), p), free], axis=1))
    return np.concatenate(found)


def _gabriel_of_few(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """All points at once: pairs that no close point of either end blocks meet every point."""
    dx, dy = x[:, None] - x[None, :], y[:, None] - y[None, :]
    free = np.triu(np.ones((len(x), len(x)), bool), 1)
    for w in np.argsort(dx * dx + dy * dy, axis=1)[:, 1:6].T:
        vx, vy = x - x[w], y - y[w]
        own = vx[:, None] * -dx[w] + vy[:, None] * -dy[w] >= 0
        free &= own & own.T
    i, j = np.nonzero(free)
    free = (dx[i] * dx[j] + dy[i] * dy[j] >= 0).all(axis=1)
    return np.stack([i[free], j[free]], axis=1)


def _disk_empty(x: np.ndarray, y: np.ndarray, edges: np.ndarray) -> np.ndarray:
    """For supersets of the Delaunay edges: an occupied disk holds a common Delaunay neighbour of an end."""
    n = len(x)
    ends = np.concatenate([edges, edges[:, ::-1]])
    ends = ends[np.argsort(ends[:, 0], kind="stable")]
    begin = np.searchsorted(ends[:, 0], np.arange(n + 1))
    out = np.ones(len(edges), bool)
    for k, (p, q) in enumerate(edges.tolist()):
        r = np.concatenate([ends[begin[p] : begin[p + 1], 1], ends[begin[q] : begin[q + 1], 1]])
        r = r[(r != p) & (r != q)]
        out[k] = not ((x[p] - x[r]) * (x[q] - x[r]) + (y[p] - y[r]) * (y[q] - y[r]) < 0).any()
    return out


def delaunay(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Triangles of one triangulation, and all its edges with every chord between co-circular points of a face.

    Points in Morton order are inserted one by one: walk to the triangle, dig out the cavity of triangles whose open
    circumdisk holds the point, and fan it.  A ghost vertex (-1) closes the hull, so collinear input needs no special case.
    """
    n = len(x)
    if n < 2:
        return np.zeros((0, 3), np.int64), np.zeros((0, 2), np.int64)
    px, py = [int(v) for v in x], [int(v) for v in y]

    def turn(a: int, b: int, c: int) -> int:
        return (px[b] - px[a]) * (py[c] - py[a]) - (py[b] - py[a]) * (px[c] - px[a])

    order = np.argsort(_morton(x, y), kind="stable").tolist()
    first, second = order[0], order[1]
    third = next((k for k in order[2:] if turn(first, second, k) != 0), None)
    if third is None:
        line = np.lexsort((y, x))
        return np.zeros((0, 3), np.int64), np.sort(np.stack([line[:-1], line[1:]], axis=1), axis=1)
    if turn(first, second, third) < 0:
        first, second = second, first
    # apex[(a, b)] is the third vertex of the triangle to the left of a->b; -1 is the point at infinity
    apex: dict[tuple[int, int], int] = {}

    def put(a: int, b: int, c: int) -> None:
        apex[a, b], apex[b, c], apex[c, a] = c, a, b

    def between(a: int, b: int, p: int) -> bool:
        return min(px[a], px[b]) <= px[p] <= max(px[a], px[b]) and min(py[a], py[b]) <= py[p] <= max(py[a], py[b])

    def holds(a: int, b: int, c: int, p: int) -> bool:
        """Whether the open circumdisk of a, b, c (counter-clockwise) holds p; with infinity, an open half-plane and the edge itself."""
        if -1 in (a, b, c):
            while c != -1:
                a, b, c = b, c, a
            t = turn(a, b, p)
            return t > 0 or t == 0 and between(a, b, p)
        ax, ay, bx, by, cx, cy = px[a] - px[p], py[a] - py[p], px[b] - px[p], py[b] - py[p], px[c] - px[p], py[c] - py[p]
        return (ax * ax + ay * ay) * (bx * cy - cx * by) - (bx * bx + by * by) * (ax * cy - cx * ay) + (cx * cx + cy * cy) * (ax * by - bx * ay) > 0

    put(first, second, third)
    for a, b in ((second, first), (third, second), (first, third)):
        put(a, b, -1)
    at = (first, second)
    for p in order:
        if p in (first, second, third):
            continue
        a, b = at
        if (a, b) not in apex or -1 in (a, b):
            a, b = next(k for k in apex if -1 not in k)
        for _ in range(4 * n + 16):  # visibility walk
            c = apex[a, b]
            if c == -1 or turn(a, b, p) < 0:
                if turn(a, b, p) >= 0 and c == -1:
                    a, b = b, a
                    c = apex[a, b]
                else:
                    if c == -1:
                        break
                    a, b = b, a
                    continue
            if turn(b, c, p) < 0:
                a, b = c, b
                if apex[a, b] == -1:
                    break
            elif turn(c, a, p) < 0:
                a, b = a, c
                if apex[a, b] == -1:
                    break
            else:
                break
        start = (a, b, apex[a, b])
        if not holds(*start, p):
            start = next((s for s in ((u, v, w) for (u, v), w in apex.items()) if holds(*s, p)), None)
            if start is None:
                continue
        stack, rim, gone = [(start[0], start[1]), (start[1], start[2]), (start[2], start[0])], [], {frozenset(start)}
        dead = [start]
        while stack:
            u, v = stack.pop()
            w = apex[v, u]
            if frozenset((u, v, w)) in gone:
                continue
            if holds(v, u, w, p):
                gone.add(frozenset((u, v, w)))
                dead.append((v, u, w))
                stack += [(u, w), (w, v)]
            else:
                rim.append((u, v))
        for u, v, w in dead:
            for e in ((u, v), (v, w), (w, u)):
                apex.pop(e, None)
        for u, v in rim:
            put(u, v, p)
        at = next(((u, v) for u, v in rim if -1 not in (u, v)), at)
    faces = sorted({tuple(sorted((a, b, c))) for (a, b), c in apex.items() if -1 not in (a, b, c)})
    edges = {(min(e), max(e)) for e in apex if -1 not in e}
    return np.array(faces, np.int64).reshape(-1, 3), np.array(sorted(edges | _chords(px, py, apex)), np.int64).reshape(-1, 2)


def _chords(px: list[int], py: list[int], apex: dict[tuple[int, int], int]) -> set[tuple[int, int]]:
    """Pairs of co-circular vertices of triangles that meet across an edge without being told apart by it."""
    group: dict[tuple[int, ...], tuple[int, ...]] = {}

    def find(t: tuple[int, ...]) -> tuple[int, ...]:
        while group.get(t, t) != t:
            group[t] = group.get(group[t], group[t])
            t = group[t]
        return t

    def on_circle(a: int, b: int, c: int, p: int) -> bool:
        ax, ay, bx, by, cx, cy = px[a] - px[p], py[a] - py[p], px[b] - px[p], py[b] - py[p], px[c] - px[p], py[c] - py[p]
        return (ax * ax + ay * ay) * (bx * cy - cx * by) - (bx * bx + by * by) * (ax * cy - cx * ay) + (cx * cx + cy * cy) * (ax * by - bx * ay) == 0

    for (a, b), c in apex.items():
        d = apex[b, a]
        if a < b and -1 not in (a, b, c, d) and on_circle(a, b, c, d):
            s, t = find(tuple(sorted((a, b, c)))), find(tuple(sorted((a, b, d))))
            group[s] = group[t] = min(s, t)
    members: dict[tuple[int, ...], set[int]] = {}
    for t in list(group):
        members.setdefault(find(t), set()).update(t)
        members[find(t)].update(find(t))
    return {(u, v) for m in members.values() for u in m for v in m if u < v}


def _morton(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    def spread(v: np.ndarray) -> np.ndarray:
        v = (v - v.min()).astype(np.uint64)
        for shift, mask in ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555)):
            v = (v | (v << np.uint64(shift))) & np.uint64(mask)
        return v

    return spread(x) | (spread(y) << np.uint64(1))


def neighbours(n: int, edges: np.ndarray, weight: np.ndarray) -> list[list[tuple[int, float]]]:
    out: list[list[tuple[int, float]]] = [[] for _ in range(n)]
    for (a, b), w in zip(edges.tolist(), weight.tolist(), strict=True):
        out[a].append((b, w))
        out[b].append((a, w))
    return out


def reached(near: list[list[tuple[int, float]]], source: int, budget: float | None = None) -> dict[int, float]:
    """Shortest distances from a vertex to all that it reaches (within a budget)."""
    best, done, heap = {source: 0}, {}, [(0, source)]
    while heap:
        d, v = heapq.heappop(heap)
        if v in done:
            continue
        done[v] = d
        for u, w in near[v]:
            e = d + w
            if (budget is None or e <= budget) and (u not in best or e < best[u]):
                best[u] = e
                heapq.heappush(heap, (e, u))
    return done


def detour(near: list[list[tuple[int, float]]], p: int, q: int, budget: float, strict: bool) -> float | None:
    """Cost of a path from p to q other than their edge that is cheaper than the budget (not dearer, when strict), if there is one.

    Both ends search at once, each over half the budget and one edge beyond.
    """
    seen: tuple[dict[int, float], dict[int, float]] = ({p: 0}, {q: 0})
    done: tuple[dict[int, float], dict[int, float]] = ({}, {})
    heaps: tuple[list, list] = ([(0, p)], [(0, q)])
    best = None
    fits = (lambda d: d <= budget) if strict else (lambda d: d < budget)
    while heaps[0] and heaps[1]:
        if not fits(heaps[0][0][0] + heaps[1][0][0]):
            break
        side = 0 if heaps[0][0][0] <= heaps[1][0][0] else 1
        d, v = heapq.heappop(heaps[side])
        if v in done[side]:
            continue
        done[side][v] = d
        for u, w in near[v]:
            if (v == p and u == q) or (v == q and u == p):
                continue
            e = d + w
            if not fits(e):
                continue
            if e < seen[side].get(u, np.inf):
                seen[side][u] = e
                heapq.heappush(heaps[side], (e, u))
            other = seen[1 - side].get(u)
            if other is not None and fits(e + other) and (best is None or e + other < best):
                best = e + other
                return best
    return best


def closure(n: int, edges: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """All-pairs shortest distances; unreachable pairs have a value above every path."""
    integral = np.issubdtype(weight.dtype, np.integer)
    far = np.int64(1) << 61 if integral else np.inf
    d = np.full((n, n), far, weight.dtype if not integral else np.int64)
    np.fill_diagonal(d, 0)
    if len(edges):
        np.minimum.at(d, (edges[:, 0], edges[:, 1]), weight)
        np.minimum.at(d, (edges[:, 1], edges[:, 0]), weight)
    for k in range(n):
        np.minimum(d, d[:, k, None] + d[None, k, :], out=d)
    return d


def shortest_path_edges(n: int, edges: np.ndarray, weight: np.ndarray, ties: str = "keep", slack: float = 0.0) -> np.ndarray:
    """Which candidate edges are themselves a shortest path: keep (ties stay) or strict (ties go).

    ``slack`` is a relative tolerance for weights that are not exact.
    """
    if not len(edges):
        return np.zeros(0, bool)
    if n <= BRUTE:
        d = closure(n, edges, weight)
        a, b = edges[:, 0], edges[:, 1]
        if ties == "keep":
            return weight * (1 - slack) <= d[a, b] if slack else weight <= d[a, b]
        keep = np.ones(len(edges), bool)
        for k in range(n):
            via = d[a, k] + d[k, b]
            keep &= (via > weight) | (a == k) | (b == k)
        return keep
    near = neighbours(n, edges, weight)
    return np.array([detour(near, a, b, w * (1 - slack), ties != "keep") is None for (a, b), w in zip(edges.tolist(), weight.tolist(), strict=True)])


def weights(x: np.ndarray, y: np.ndarray, edges: np.ndarray, t: float = 2.0) -> np.ndarray:
    w = squared(x, y, edges)
    return w if t == 2 else w.astype(float) ** (t / 2)


def spanning_tree(n: int, edges: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Minimum spanning forest by (weight, a, b)."""
    order = np.lexsort((edges[:, 1], edges[:, 0], weight)) if len(edges) else np.zeros(0, np.int64)
    root = list(range(n))

    def find(v: int) -> int:
        while root[v] != v:
            root[v] = root[root[v]]
            v = root[v]
        return v

    keep = np.zeros(len(edges), bool)
    for k in order.tolist():
        a, b = find(int(edges[k, 0])), find(int(edges[k, 1]))
        if a != b:
            root[max(a, b)] = min(a, b)
            keep[k] = True
    return keep


def _unbeaten(x: np.ndarray, y: np.ndarray, t: float) -> np.ndarray:
    from .witness import unbeaten

    return unbeaten(x, y, t)


def shortest_path_graph(x: np.ndarray, y: np.ndarray, t: float = 2.0, ties: str = "keep") -> np.ndarray:
    """The graph of the edges that are shortest paths under |pq|**t; t = inf is the minimum spanning tree."""
    n = len(x)
    if t < 1:
        raise ValueError("the power must be at least 1")
    if n < 2:
        return np.zeros((0, 2), np.int64)
    edges = gabriel(x, y) if t >= 2 else complete(n) if n <= BRUTE else _unbeaten(x, y, t)
    if np.isinf(t):
        return edges[spanning_tree(n, edges, squared(x, y, edges))]
    w = weights(x, y, edges, t)
    return edges[shortest_path_edges(n, edges, w, ties, 0.0 if t == 2 else 1e-12)]

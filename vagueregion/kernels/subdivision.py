"""Faces of a plane graph, holes, and the boundary of what is kept."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from .outliers import dynamic_mean


@dataclass(frozen=True)
class Faces:
    """Half-edges (tail, head; edge k has k and k + m), the next one along the face to their left, and their face."""

    tail: np.ndarray
    head: np.ndarray
    following: np.ndarray
    face: np.ndarray
    area2: np.ndarray  # twice the signed area; outer faces have it negative or zero

    @property
    def count(self) -> int:
        return len(self.area2)

    def bounded(self) -> np.ndarray:
        return self.area2 > 0

    def twin_face(self) -> np.ndarray:
        m = len(self.tail) // 2
        return np.concatenate([self.face[m:], self.face[:m]])


def trace(x: np.ndarray, y: np.ndarray, edges: np.ndarray) -> Faces:
    m = len(edges)
    tail, head = np.concatenate([edges[:, 0], edges[:, 1]]), np.concatenate([edges[:, 1], edges[:, 0]])
    twin = np.concatenate([np.arange(m, 2 * m), np.arange(m)])
    angle = np.arctan2((y[head] - y[tail]).astype(float), (x[head] - x[tail]).astype(float))
    order = np.lexsort((angle, tail))
    rank = np.empty(2 * m, np.int64)
    rank[order] = np.arange(2 * m)
    first = np.searchsorted(tail[order], tail[order])
    before = np.where(np.arange(2 * m) == first, np.searchsorted(tail[order], tail[order], "right") - 1, np.arange(2 * m) - 1)
    clockwise = np.empty(2 * m, np.int64)
    clockwise[order] = order[before]
    following = clockwise[twin]
    label = np.arange(2 * m)
    jump = following.copy()
    while m:
        low = np.minimum(label, label[jump])
        if (low == label).all():
            break
        label, jump = low, jump[jump]
    _, face = np.unique(label, return_inverse=True) if m else (None, np.zeros(0, np.int64))
    area2 = np.zeros(int(face.max(initial=-1)) + 1, np.int64)
    np.add.at(area2, face, x[tail] * y[head] - x[head] * y[tail])
    return Faces(tail, head, following, face, area2)


def _parts(faces: np.ndarray, links: dict[int, set[int]]) -> list[set[int]]:
    left, out = set(faces.tolist()), []
    while left:
        v = min(left)
        part, queue = {v}, [v]
        while queue:
            for u in links.get(queue.pop(), ()):
                if u in left and u not in part:
                    part.add(u)
                    queue.append(u)
        left -= part
        out.append(part)
    return out


def dual(f: Faces, adjacency: str = "edge") -> dict[int, set[int]]:
    """Bounded faces that share an edge, or a vertex."""
    ok, links = f.bounded(), {}
    if adjacency == "edge":
        for a, b in zip(f.face.tolist(), f.twin_face().tolist(), strict=True):
            if a != b and ok[a] and ok[b]:
                links.setdefault(a, set()).add(b)
        return links
    if adjacency != "vertex":
        raise ValueError(f"unknown adjacency {adjacency}")
    around: dict[int, set[int]] = {}
    for v, a in zip(f.tail.tolist(), f.face.tolist(), strict=True):
        if ok[a]:
            around.setdefault(v, set()).add(a)
    for own in around.values():
        for a in own:
            links.setdefault(a, set()).update(own - {a})
    return links


def plain_holes(f: Faces, tau_h: float) -> np.ndarray:
    """Status of each face by the area rule alone: kept, hole or outer."""
    status = np.where(f.bounded(), "kept", "outer").astype(object)
    inner = np.flatnonzero(f.bounded())
    status[inner[~dynamic_mean(f.area2[inner], tau_h)]] = "hole"
    return status


def graph_holes(f: Faces, tau_h: float, min_faces: int) -> np.ndarray:
    """Status of each face where the region hangs together along edges of the graph: kept, hole, small_part, dropped_part or outer.

    The outline is weakly simple: an edge with a hole on one side and the outside on the other still joins what lies at
    its ends, so a hole never splits a connected graph and nothing must come back.  Components of the graph with fewer
    than ``min_faces`` faces left go (the largest stays if all are small), and of the others all but the largest.
    """
    status = plain_holes(f, tau_h)
    n = int(max(f.tail.max(initial=-1), f.head.max(initial=-1))) + 1
    label = np.arange(n)
    while n:
        low = label.copy()
        np.minimum.at(low, f.tail, label[f.head])
        low = low[low]
        if (low == label).all():
            break
        label = low
    of = np.full(f.count, -1, np.int64)
    of[f.face] = label[f.tail]
    live = np.flatnonzero(status == "kept")
    if not len(live):
        return status
    parts, part = np.unique(of[live], return_inverse=True)
    size, area = np.bincount(part), np.zeros(len(parts))
    np.add.at(area, part, f.area2[live].astype(float))
    best = max(range(len(parts)), key=lambda k: (size[k], area[k], -int(parts[k])))
    status[live[(part != best) & (size[part] < min_faces)]] = "small_part"
    status[live[(part != best) & (size[part] >= min_faces)]] = "dropped_part"
    return status


def holes(f: Faces, tau_h: float, min_faces: int, adjacency: str = "edge") -> np.ndarray:
    """Status of each face: kept, hole, small_part, rejoined, dropped_part or outer.

    The largest face goes while it exceeds tau_h times the mean; parts that this splits off with fewer than ``min_faces``
    faces go too (the largest stays if all are small).  Then removed faces come back, smallest first, as far as they join
    large parts, and those that turn out needless go again; of parts that can't be joined the largest stays.
    """
    status = np.where(f.bounded(), "kept", "outer").astype(object)
    links, area = dual(f, adjacency), f.area2
    live = set(np.flatnonzero(f.bounded()).tolist())
    if not live:
        return status
    ranked = sorted(live, key=lambda k: (-int(area[k]), k))
    total = sum(int(area[k]) for k in live)
    for k in ranked:
        if k not in live:
            continue
        if len(live) == 1 or int(area[k]) * len(live) <= tau_h * total:
            break
        around = [u for u in links.get(k, ()) if u in live]
        live.discard(k)
        total -= int(area[k])
        status[k] = "hole"
        if len(around) > 1:
            parts = [p for p in _parts(np.array(sorted(live)), links) if p & set(around)]
            if len(parts) > 1:
                small = [p for p in parts if len(p) < min_faces]
                if len(small) == len(parts):
                    small.remove(max(small, key=lambda p: (len(p), sum(int(area[v]) for v in p), -min(p))))
                for p in small:
                    live -= p
                    total -= sum(int(area[v]) for v in p)
                    status[list(p)] = "small_part"
    large = [p for p in _parts(np.array(sorted(live)), links) if len(p) >= min_faces]
    if len(large) > 1:
        for k in _reconnect(live, large, ranked, links, area):
            status[k] = "rejoined"
            live.add(k)
    parts = _parts(np.array(sorted(live)), links)
    best = max(parts, key=lambda p: (len(p), sum(int(area[v]) for v in p), -min(p)))
    for p in parts:
        if p is not best:
            status[list(p)] = "dropped_part"
    return status


def _groups(live: set[int], large: list[set[int]], links: dict[int, set[int]]) -> list[frozenset[int]]:
    """Which large parts hang together, as sets of their numbers."""
    return sorted((frozenset(k for k, t in enumerate(large) if t & p) for p in _parts(np.array(sorted(live)), links)), key=sorted)


def _reconnect(live: set[int], large: list[set[int]], ranked: list[int], links: dict[int, set[int]], area: np.ndarray) -> list[int]:
    removed = sorted((k for k in ranked if k not in live), key=lambda k: (int(area[k]), k))
    able = [g for g in _groups(live | set(removed), large, links) if len(g) > 1]
    added: list[int] = []
    grown = set(live)
    joined = lambda faces: all(any(g <= h for h in _groups(faces, large, links)) for g in able)
    for k in removed:
        if joined(grown):
            break
        grown.add(k)
        added.append(k)
    for k in sorted(added, key=lambda k: (-int(area[k]), k)):
        if joined(grown - {k}):
            grown.discard(k)
    return [k for k in added if k in grown]


def boundary(f: Faces, kept: np.ndarray) -> np.ndarray:
    """Half-edges with the kept faces on the left and none on the right."""
    return np.flatnonzero(kept[f.face] & ~kept[f.twin_face()])


def rings(f: Faces, kept: np.ndarray) -> list[list[int]]:
    """Closed vertex rings of the boundary, the kept side on the left; at a cut vertex the turn stays inside the region."""
    own = set(boundary(f, kept).tolist())
    m, out = len(f.tail) // 2, []
    while own:
        start = h = min(own)
        ring = []
        while True:
            own.discard(h)
            ring.append(int(f.tail[h]))
            g = int(f.following[h])
            while not (kept[f.face[g]] and not kept[f.face[g - m if g >= m else g + m]]):
                g = int(f.following[g - m if g >= m else g + m])
            h = g
            if h == start:
                break
        out.append(ring)
    return out


def ring_area2(x: np.ndarray, y: np.ndarray, ring: list[int]) -> int:
    r = np.array(ring)
    s = np.roll(r, -1)
    return int((x[r] * y[s] - x[s] * y[r]).sum())


def inside(qx: np.ndarray, qy: np.ndarray, x1: np.ndarray, y1: np.ndarray, x2: np.ndarray, y2: np.ndarray) -> np.ndarray:
    """Crossing parity of points against boundary segments (exact for integers)."""
    out = np.zeros(len(qx), bool)
    for a, b, c, d in zip(x1, y1, x2, y2, strict=True):
        up = (b > qy) != (d > qy)
        cross = (c - a) * (qy - b) - (qx - a) * (d - b)
        out ^= up & ((cross > 0) == (d > b)) & (cross != 0)
    return out


def distance(qx: np.ndarray, qy: np.ndarray, x1: np.ndarray, y1: np.ndarray, x2: np.ndarray, y2: np.ndarray) -> np.ndarray:
    """Distance of points to the nearest of the segments."""
    best = np.full(len(qx), np.inf)
    for a, b, c, d in zip(x1.astype(float), y1.astype(float), x2.astype(float), y2.astype(float), strict=True):
        dx, dy = c - a, d - b
        u = np.clip(((qx - a) * dx + (qy - b) * dy) / max(dx * dx + dy * dy, 1e-300), 0, 1)
        best = np.minimum(best, np.hypot(qx - a - u * dx, qy - b - u * dy))
    return best

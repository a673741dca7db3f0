"""Worked cases and invariants of the region kernels."""

from __future__ import annotations

import numpy as np
import pytest

from vagueregion.kernels import outliers, planar, soft, subdivision


def graph(points, **options):
    x, y = np.array([p[0] for p in points]), np.array([p[1] for p in points])
    return set(map(tuple, planar.shortest_path_graph(x, y, **options).tolist()))


def cloud(n, size=10_000, seed=5):
    rng = np.random.default_rng(seed)
    p = np.unique(rng.integers(0, size, (n, 2)), axis=0)
    return p[:, 0].copy(), p[:, 1].copy()


def test_collinear_triple_drops_the_long_edge():
    assert graph([(0, 0), (1, 0), (3, 0)]) == {(0, 1), (1, 2)}


def test_right_angle_ties():
    points = [(0, 0), (3, 0), (0, 4)]
    assert graph(points) == {(0, 1), (0, 2), (1, 2)}
    assert graph(points, ties="strict") == {(0, 1), (0, 2)}


def test_obtuse_triangle():
    assert graph([(0, 0), (10, 0), (5, 1)]) == {(0, 2), (1, 2)}


def test_unit_square():
    square = [(0, 0), (1, 0), (1, 1), (0, 1)]
    assert len(graph(square)) == 6
    assert graph(square, ties="strict") == {(0, 1), (1, 2), (2, 3), (0, 3)}


def test_arc_is_non_local():
    t = np.linspace(0.3, 2 * np.pi - 0.3, 200)
    points = [(int(1000 * np.cos(a)), int(1000 * np.sin(a))) for a in t]
    x, y = np.array([p[0] for p in points]), np.array([p[1] for p in points])
    gap = (0, 199)
    assert gap in set(map(tuple, planar.gabriel(x, y).tolist()))
    assert gap not in graph(points)


def test_small_inputs():
    assert graph([]) == set() and graph([(3, 3)]) == set() and graph([(0, 0), (5, 5)]) == {(0, 1)}


def test_array_and_triangulated_forms_agree(monkeypatch):
    for x, y in (cloud(150), cloud(120, 13), *[(np.arange(15), 2 * np.arange(15))]):
        want = [set(map(tuple, planar.gabriel(x, y).tolist())), set(map(tuple, planar.shortest_path_graph(x, y).tolist())), set(map(tuple, planar.shortest_path_graph(x, y, ties="strict").tolist()))]
        with monkeypatch.context() as m:
            m.setattr(planar, "BRUTE", 0)
            got = [set(map(tuple, planar.gabriel(x, y).tolist())), set(map(tuple, planar.shortest_path_graph(x, y).tolist())), set(map(tuple, planar.shortest_path_graph(x, y, ties="strict").tolist()))]
        assert got == want


def test_nesting_and_inclusions():
    x, y = cloud(120)
    by_t = [set(map(tuple, planar.shortest_path_graph(x, y, t).tolist())) for t in (1.5, 2.0, 3.0, 8.0, np.inf)]
    for wide, narrow in zip(by_t[:-1], by_t[1:], strict=True):
        assert narrow <= wide
    triangles, edges = planar.delaunay(x, y)
    delaunay = set(map(tuple, edges.tolist()))
    assert by_t[1] <= set(map(tuple, planar.gabriel(x, y).tolist())) <= delaunay
    assert len(by_t[4]) == len(x) - 1 and len(by_t[1]) <= 3 * len(x) - 6
    assert len(graph(list(zip(x.tolist(), y.tolist(), strict=True)), t=1.0)) == len(x) * (len(x) - 1) // 2
    with pytest.raises(ValueError):
        planar.shortest_path_graph(x, y, 0.5)


def test_invariance():
    x, y = cloud(80)
    own = set(map(tuple, planar.shortest_path_graph(x, y).tolist()))
    for u, v in ((x + 7, y - 3), (3 * x, 3 * y), (-y, x)):
        assert set(map(tuple, planar.shortest_path_graph(u, v).tolist())) == own


def test_dynamic_mean():
    v = np.array([1.0, 1, 1, 10])
    assert outliers.dynamic_mean(v, 2).tolist() == [True, True, True, False]
    assert outliers.dynamic_mean(v, 4).all()
    assert outliers.dynamic_mean(np.array([5.0]), 1.01).all() and not len(outliers.dynamic_mean(np.zeros(0), 2))
    with pytest.raises(ValueError):
        outliers.dynamic_mean(v, 1)
    rng = np.random.default_rng(1)
    for _ in range(20):
        v = rng.exponential(1, 40)
        keep = outliers.dynamic_mean(v, 1.7)
        bound = 1.7 * v[keep].mean()
        assert (v[keep] <= bound + 1e-12).all()
        rest = np.sort(v[~keep])
        for k in range(1, len(rest) + 1):  # no larger prefix satisfies its own equation
            more = np.concatenate([v[keep], rest[:k]])
            assert more.max() > 1.7 * more.mean()


def cliques(bridge):
    edges, length = [], []
    for base in (0, 5):
        for a in range(5):
            for b in range(a + 1, 5):
                edges.append((base + a, base + b))
                length.append(1.0)
    return np.array([*edges, (4, 5)]), np.array([*length, bridge])


def test_connected_mean_bridge():
    edges, length = cliques(10.0)
    keep, alive = outliers.connected_mean(10, edges, length, np.ones(10, int), 2.0, 6)
    assert alive.sum() == 5 and keep.sum() == 10
    keep, alive = outliers.connected_mean(10, edges, length, np.ones(10, int), 2.0, 5)
    assert alive.all() and keep.all()
    keep, alive = outliers.connected_mean(10, edges, length, np.ones(10, int), 2.0, 1)
    assert alive.all() and keep.all()


def test_two_core():
    edges = np.array([(0, 1), (1, 2), (2, 0), (2, 3), (3, 4)])
    assert outliers.two_core(5, edges).tolist() == [True, True, True, False, False]
    assert not outliers.two_core(4, np.array([(0, 1), (1, 2), (2, 3)])).any()


def hollow():
    x, y = [a.ravel() for a in np.meshgrid(np.arange(4), np.arange(4))]
    keep = ~((x > 0) & (x < 3) & (y > 0) & (y < 3))
    return x[keep], y[keep]


def test_hollow_lattice_has_one_face():
    x, y = hollow()
    edges = planar.shortest_path_graph(x, y, ties="strict")
    f = subdivision.trace(x, y, edges)
    assert len(x) == 12 and len(edges) == 12 and f.bounded().sum() == 1 and f.area2.max() == 18


def lattice_faces(n, gone=()):
    x, y = [a.ravel() for a in np.meshgrid(np.arange(n), np.arange(n))]
    keep = np.array([(a, b) not in gone for a, b in zip(x, y, strict=True)])
    x, y = x[keep], y[keep]
    edges = planar.shortest_path_graph(x, y, ties="strict")
    return x, y, subdivision.trace(x, y, edges)


def test_euler_and_area():
    x, y = cloud(100)
    edges = planar.shortest_path_graph(x, y, ties="strict")
    f = subdivision.trace(x, y, edges)
    assert len(x) - len(edges) + f.count == 2
    assert f.area2[f.bounded()].sum() == -f.area2[~f.bounded()].sum()


def test_hole_and_rings():
    gone = {(a, b) for a in range(3, 7) for b in range(3, 7)}
    x, y, f = lattice_faces(10, gone)
    status = subdivision.holes(f, 6, 3)
    assert (status == "hole").sum() == 1
    rings = subdivision.rings(f, status == "kept")
    assert sorted(subdivision.ring_area2(x, y, r) for r in rings) == [-50, 162]


def test_split_parts_and_reconnection():
    # two lattices joined by one long face: taking it parts them; both are large, so it comes back
    points = [(a, b) for a in range(5) for b in range(5)] + [(a + 14, b) for a in range(5) for b in range(5)]
    x, y = np.array([p[0] for p in points]), np.array([p[1] for p in points])
    edges = {(i, j) for i, p in enumerate(points) for j, q in enumerate(points) if i < j and abs(p[0] - q[0]) + abs(p[1] - q[1]) == 1}
    edges |= {(points.index((4, 1)), points.index((14, 1))), (points.index((4, 2)), points.index((14, 2)))}
    f = subdivision.trace(x, y, np.array(sorted(edges)))
    status = subdivision.holes(f, 3, 3)
    assert (status == "rejoined").sum() == 1 and (status == "kept").sum() == 32
    status = subdivision.holes(f, 3, 17)  # both parts small: the largest stays
    assert (status == "kept").sum() == 16 and (status == "small_part").sum() == 16


def wall(h):
    return soft.Obstacles(np.array([1]), np.array([-h]), np.array([1]), np.array([h]))


@pytest.mark.parametrize("h, kappa", [(1, 2.0), (1, 9.0), (3, 1.0), (2, 100.0)])
def test_one_wall(h, kappa):
    cost, k = soft.soft_distances(np.array([0, 2]), np.array([0, 0]), wall(h), kappa)
    assert cost[0, 1] == pytest.approx(min(4 + kappa, 4 * (1 + h * h)))
    assert k[0, 1] == int(4 + kappa <= 4 * (1 + h * h))


def test_joint_does_not_leak():
    o = soft.Obstacles(np.array([1, 1]), np.array([-5, 0]), np.array([1, 1]), np.array([0, 5]))
    cost, _ = soft.soft_distances(np.array([0, 2]), np.array([0, 0]), o, 3.0)
    assert cost[0, 1] >= min(4 + 3.0, 4 * 26) - 1e-9
    add = soft.additive_distances(np.array([0]), np.array([0]), np.array([2]), np.array([0]), o, 3.0)
    assert add[0, 0] == pytest.approx(2 + 3.0)


def test_soft_distance_properties():
    x, y = cloud(25, 200)
    none = soft.Obstacles(*[np.zeros(0, int)] * 4)
    o = soft.Obstacles(np.array([20, 150]), np.array([100, 20]), np.array([180, 110]), np.array([90, 190]))
    base, _ = soft.soft_distances(x, y, none, 50.0)
    last = base
    for kappa in (0.0, 500.0, 5000.0, np.inf):
        cost, _ = soft.soft_distances(x, y, o, kappa)
        assert (cost >= base - 1e-6).all() and (cost >= last - 1e-6).all()
        last = cost
        if kappa == 0:
            assert np.allclose(cost, base)
    assert np.isfinite(last).all()


def test_planarise():
    x, y, e = soft.planarise(np.array([0, 0]), np.array([0, 2]), np.array([2, 2]), np.array([2, 0]), 1)
    assert len(x) == 5 and len(e) == 4


def brute_paths(x, y, o, kappa):
    """Least length**2 + kappa * price over all simple chains of obstacle ends (free ends only), and the price-free crossings."""
    from itertools import permutations

    ends = [(int(a), int(b)) for k in range(len(o.x1)) for a, b in ((o.x1[k], o.y1[k]), (o.x2[k], o.y2[k]))]
    n = len(x)
    out = np.zeros((n, n))
    for i in range(n):
        for j in range(i + 1, n):
            best = np.inf
            for size in range(3):
                for way in permutations(ends, size):
                    p = np.array([(x[i], y[i]), *way, (x[j], y[j])])
                    _, price = soft.crossings(p[:-1, 0], p[:-1, 1], p[1:, 0], p[1:, 1], o)
                    best = min(best, np.hypot(*(p[1:] - p[:-1]).T.astype(float)).sum() ** 2 + kappa * price.sum())
            out[i, j] = out[j, i] = best
    return out


def test_obstacles_have_costs_of_their_own():
    x, y = cloud(7, 100)
    o = soft.Obstacles(np.array([50, 20, 10]), np.array([3, 60, 31]), np.array([52, 81, 47]), np.array([95, 67, 33]), np.array([1.0, 50.0, 4.0]))
    for kappa in (10.0, 200.0):
        cost, _ = soft.soft_distances(x, y, o, kappa)
        assert np.allclose(cost, brute_paths(x, y, o, kappa))
    two = soft.Obstacles(np.array([1, 1]), np.array([-900, 900]), np.array([1, 1]), np.array([890, 905]))
    price = [soft.soft_distances(np.array([0, 2]), np.array([0, 0]), soft.Obstacles(two.x1, two.y1, two.x2, two.y2, np.array([p, 7.0])), 10.0)[0][0, 1] for p in (1.0, 50.0)]
    assert price == pytest.approx([4 + 10.0, 4 + 500.0])


def test_paths_agree_with_layers_and_bend_at_ends():
    x, y = cloud(12, 200)
    o = soft.Obstacles(np.array([20, 150, 90]), np.array([100, 20, 5]), np.array([180, 110, 95]), np.array([90, 190, 60]))
    a, b = np.triu_indices(12, 1)
    for kappa in (300.0, 8000.0):
        cost, k = soft.soft_distances(x, y, o, kappa)
        own, used, bends = soft.best_paths(x, y, o, kappa, a, b)
        assert np.allclose(own, cost[a, b]) and (used == k[a, b]).all()
        for i, j, c, way in zip(a, b, own, bends, strict=True):
            p = np.array([(x[i], y[i]), *way, (x[j], y[j])])
            count, _ = soft.crossings(p[:-1, 0], p[:-1, 1], p[1:, 0], p[1:, 1], o)
            assert np.hypot(*(p[1:] - p[:-1]).T.astype(float)).sum() ** 2 + kappa * count.sum() == pytest.approx(c)


def test_an_infinite_cost_crosses_as_little_as_it_can():
    box = [(0, 0, 100, 0), (100, 0, 100, 100), (100, 100, 0, 100), (0, 100, 0, 0)]
    o = soft.Obstacles(*[np.array([s[c] for s in box]) for c in range(4)])
    x, y = np.array([50, 150, 170, 50]), np.array([50, 50, 60, 55])
    cost, k = soft.soft_distances(x, y, o, np.inf)
    assert k[0, 1] == 1 and k[1, 2] == 0 and k[0, 3] == 0 and cost[0, 3] == 25
    e = planar.complete(4)
    keep = planar.shortest_path_edges(4, e, cost[e[:, 0], e[:, 1]], "keep", 1e-9)
    assert {tuple(v) for v in e[keep].tolist()} >= {(0, 3), (1, 2)} and keep.sum() >= 3


def test_distance_to_a_rim():
    square = tuple(np.array(v) for v in ([0, 10, 10, 0], [0, 0, 10, 10], [10, 10, 0, 0], [0, 10, 10, 0]))
    none = soft.Obstacles(*[np.zeros(0, int)] * 4)
    x, y = np.array([15, 20, -3]), np.array([5, 20, -4])
    assert np.allclose(soft.rim_distances(x, y, square, none, 1.0), [5, np.hypot(10, 10), 5])
    wall = soft.Obstacles(np.array([12]), np.array([-100]), np.array([12]), np.array([100]))
    assert np.allclose(soft.rim_distances(x, y, square, wall, 0.0), [5, np.hypot(10, 10), 5])
    assert soft.rim_distances(x, y, square, wall, 3.0)[0] == pytest.approx(8)
    low = soft.Obstacles(np.array([12]), np.array([4]), np.array([12]), np.array([100]))
    # round the free end, then the nearest side
    assert soft.rim_distances(x, y, square, low, 50.0)[0] == pytest.approx(np.hypot(3, 1) + 2)
    across = soft.Obstacles(np.array([5]), np.array([5]), np.array([30]), np.array([5]))
    # the wall meets the rim: its foot there is reached from above without a crossing
    assert soft.rim_distances(np.array([13]), np.array([6]), square, across, 9.0)[0] == pytest.approx(3)


def test_graph_holes_of_a_thin_ring():
    # two squares at the sides of a large void, joined by single edges above and below
    x = np.array([0, 10, 10, 0, 100, 110, 110, 100])
    y = np.array([0, 0, 10, 10, 0, 0, 10, 10])
    e = np.array([(0, 1), (1, 2), (2, 3), (0, 3), (4, 5), (5, 6), (6, 7), (4, 7), (1, 4), (2, 7)])
    f = subdivision.trace(x, y, e)
    status = subdivision.graph_holes(f, 2.0, 1)
    assert sorted(status) == ["hole", "kept", "kept", "outer"]
    assert sorted(subdivision.holes(f, 2.0, 1, "vertex")) != sorted(status)
    apart = subdivision.trace(x, y, e[:8])
    assert sorted(subdivision.graph_holes(apart, 9.0, 2)) == ["kept", "outer", "outer", "small_part"]


def test_soft_distances_by_blocks_hold_no_square():
    import tracemalloc

    rng = np.random.default_rng(5)
    n = 3000
    x, y = rng.integers(0, 10_000, n), rng.integers(0, 10_000, n)
    o = soft.Obstacles(*[np.array(v) for v in ([0, 5000], [5000, 0], [9000, 5000], [5000, 9000])])
    tracemalloc.start()
    rows = soft.Rows(x, y, o, 2e6)
    pairs = 0
    for lo, hi in [next(iter(rows.blocks(0, 1))), *list(rows.blocks(0, 1))[-2:]]:
        cost, k = rows.costs(lo, hi, lo)
        d = rows.lengths(lo, hi, lo)
        pairs += cost[np.triu_indices(hi - lo, 1, cost.shape[1])].size
        assert (d >= 0).all() and (k <= 2).all()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < n * n * 8  # one square matrix of the region
    small = slice(0, 60)
    part = soft.Rows(x[small], y[small], o, 2e6)
    part.BLOCK = 500
    whole, used = soft.soft_distances(x[small], y[small], o, 2e6)
    seen = [(lo, hi) for p in range(3) for lo, hi in part.blocks(p, 3)]
    assert sorted(seen) == [(lo, min(lo + 8, 60)) for lo in range(0, 60, 8)]
    for lo, hi in seen:
        cost, k = part.costs(lo, hi, lo)
        i, j = np.triu_indices(hi - lo, 1, cost.shape[1])
        assert np.allclose(cost[i, j], whole[i + lo, j + lo]) and (k[i, j] == used[i + lo, j + lo]).all()


def test_witnesses_leave_every_shortest_path_edge():
    rng = np.random.default_rng(6)
    for kappa in (0.0, 300.0, 1e5, np.inf):
        at = np.unique(rng.integers(0, 200, (90, 2)), axis=0)
        x, y = at[:, 0], at[:, 1]
        bends = rng.integers(0, 200, (5, 2))
        o = soft.Obstacles(bends[:-1, 0], bends[:-1, 1], bends[1:, 0], bends[1:, 1])
        cost, _ = soft.soft_distances(x, y, o, kappa)
        edges = planar.complete(len(x))
        own = edges[planar.shortest_path_edges(len(x), edges, cost[edges[:, 0], edges[:, 1]], "keep", 1e-9)]
        p, q = soft.Rows(x, y, o, kappa).unwitnessed(0, len(x))
        left = set(zip(p.tolist(), q.tolist(), strict=True))
        assert {(u, v) for u, v in own.tolist()} <= left and {(v, u) for u, v in own.tolist()} <= left
        assert len(left) < len(x) * (len(x) - 1) / 2

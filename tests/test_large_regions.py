"""Regions too large for a square of their samples: whole results by blocks, searches and cells."""

from __future__ import annotations

import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from vagueregion import catalog
from vagueregion.kernels import outliers, planar, raster, soft, tiles, witness
from vagueregion.operators import context, eggyolk, measures, points, proximity, spg
from vagueregion.plans import facade


def cloud(spark, n, side, seed=0, regions=1):
    rng = np.random.default_rng(seed)
    rows = []
    for r in range(regions):
        at = np.unique(rng.integers(0, side, (n, 2)), axis=0)
        rows += [(r, k, int(x), int(y)) for k, (x, y) in enumerate(at.tolist())]
    return spark.createDataFrame(rows, "region_id long, sample_id long, x long, y long")


def test_complete_graph_has_no_bound(spark):
    samples = spark.range(10_010).select(F.lit(1).cast("long").alias("region_id"), F.col("id").alias("sample_id"), F.col("id").alias("x"), (F.col("id") % 7).alias("y"))
    got = proximity.complete_graph(samples).agg(F.count("*").alias("n"), F.sum((F.col("a") < F.col("b")).cast("int")).alias("up")).first()
    assert (got.n, got.up) == (10_010 * 10_009 // 2, 10_010 * 10_009 // 2)


def test_closure_of_a_long_path_makes_one_row_a_pair(spark):
    n = 700
    path = spark.range(n - 1).select(F.lit(1).cast("long").alias("region_id"), F.col("id").alias("a"), (F.col("id") + 1).alias("b"), F.lit(2).cast("long").alias("w"))
    plan = spg.closure_joined(path)
    assert "Join" not in plan._jdf.queryExecution().optimizedPlan().toString()
    d = plan.agg(F.count("*").alias("n"), F.max("d").alias("far"), F.sum((F.col("d") != 2 * F.abs(F.col("u") - F.col("v"))).cast("int")).alias("bad")).first()
    assert (d.n, d.far, d.bad) == (n * (n - 1), 2 * (n - 1), 0)


def test_closure_by_parts_decides_as_the_kernel(spark, monkeypatch):
    monkeypatch.setattr(spg, "DISTANCES_A_TASK", 1000)
    samples = cloud(spark, 150, 400, regions=2).cache()
    gabriel = proximity.graph(samples, "gabriel").cache()
    rows = lambda df: sorted(tuple(r) for r in df.select("region_id", "a", "b", "w").collect())
    assert rows(spg.by_closure(gabriel)) == rows(spg.shortest_path_graph(samples))


def test_stretch_exchanges_no_pairs(spark):
    samples = cloud(spark, 40, 100)
    edges = spg.shortest_path_graph(samples).withColumn("w", F.sqrt(F.col("w").cast("double")))
    plan = measures.stretch(spg.closure_joined(edges), samples)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" not in plan and plan.count("BroadcastHashJoin") == 2


def test_roots_by_search_and_by_joins_agree(spark, monkeypatch):
    samples = cloud(spark, 120, 300, regions=2).cache()
    edges = proximity.graph(samples, "gabriel").cache()
    roots = samples.groupBy("region_id").agg(F.min("sample_id").alias("node")).cache()
    rows = lambda: sorted(tuple(r) for r in spg.rooted(edges, roots).collect())
    searched = rows()
    monkeypatch.setattr(spg, "MAX_EDGES", 1)
    assert searched and searched == rows()


def bars(spark, regions=1):
    rows = [(r, k, *ends) for r in range(regions) for k, ends in enumerate([(0, 50, 80, 50), (80, 50, 80, 90), (30, 10, 30, 70)])]
    return spark.createDataFrame(rows, "region_id long, obs_id long, x1 long, y1 long, x2 long, y2 long")


def cut_up(monkeypatch):
    """Many tasks a region."""
    monkeypatch.setattr(context, "PAIRS_A_TASK", 200)


def own(spark, samples, region):
    at = sorted(tuple(r)[1:] for r in samples.filter(F.col("region_id") == region).collect())
    ids, x, y = (np.array(v) for v in zip(*at, strict=True))
    o = soft.Obstacles(*[np.array(v) for v in zip((0, 50, 80, 50), (80, 50, 80, 90), (30, 10, 30, 70), strict=True)])
    return ids, x, y, o


def test_additive_distances_by_tasks(spark, monkeypatch):
    cut_up(monkeypatch)
    samples = cloud(spark, 60, 100, regions=2).cache()
    found = context.additive_distance(samples, bars(spark, 2), 40.0)
    assert found.rdd.getNumPartitions() > 2
    got = {(r.region_id, r.a, r.b): r.d for r in found.collect()}
    for region in (0, 1):
        ids, x, y, o = own(spark, samples, region)
        want = soft.additive_distances(x, y, x, y, o, 40.0)
        i, j = np.triu_indices(len(ids), 1)
        assert np.allclose([got.pop((region, int(ids[a]), int(ids[b]))) for a, b in zip(i, j, strict=True)], want[i, j])
    assert not got


def test_crossings_of_all_pairs_exchange_no_pair(spark, monkeypatch):
    cut_up(monkeypatch)
    samples, obstacles = cloud(spark, 60, 100, regions=2).cache(), bars(spark, 2).filter("region_id = 1").cache()
    rows = lambda df: sorted(tuple(r) for r in df.select("region_id", "a", "b", "k").collect())
    want = rows(context.crossings(context.pairs_of(samples), obstacles))
    assert want == rows(context.crossings_tiled(context.pairs_of(samples), obstacles, 15.0))
    for size in (None, 15.0):
        found = context.pair_crossings(samples, obstacles, size)
        assert "SortMergeJoin" not in found._jdf.queryExecution().executedPlan().toString()
        assert rows(found) == want


def test_context_graph_by_tasks(spark, monkeypatch):
    cut_up(monkeypatch)
    samples = cloud(spark, 70, 100, regions=2).cache()
    got = {tuple(r) for r in context.shortest_path_graph(samples, bars(spark, 2), 900.0).select("region_id", "a", "b").collect()}
    want = set()
    for region in (0, 1):
        ids, x, y, o = own(spark, samples, region)
        cost, _ = soft.soft_distances(x, y, o, 900.0)
        e = planar.complete(len(ids))
        want |= {(region, int(ids[p]), int(ids[q])) for p, q in e[planar.shortest_path_edges(len(ids), e, cost[e[:, 0], e[:, 1]], "keep", 1e-9)].tolist()}
    assert got == want


def test_gabriel_of_regions_over_the_bound_goes_by_cells(spark, monkeypatch):
    samples = cloud(spark, 90, 120, regions=2).unionByName(cloud(spark, 20, 60, seed=3).withColumn("region_id", F.lit(7).cast("long"))).cache()
    rows = lambda: sorted(tuple(r) for r in proximity.graph(samples, "gabriel").collect())
    want = rows()
    monkeypatch.setattr(proximity, "MAX_REGION", 50)
    monkeypatch.setattr(proximity.per_region, "__defaults__", (("sample_id", "x", "y"), 50))  # what one task refuses
    assert rows() == want


def edges_among(n, candidates, weight, slack):
    return {tuple(e) for e in candidates[planar.shortest_path_edges(n, candidates, weight, "keep", slack)].tolist()}


def test_few_pairs_stay_for_a_power_below_two():
    rng = np.random.default_rng(5)
    at = np.unique(rng.integers(0, 400, (300, 2)), axis=0)
    x, y, every = at[:, 0], at[:, 1], planar.complete(len(at))
    for t in (1.0, 1.5):
        left = witness.unbeaten(x, y, t)
        assert t == 1.0 or len(left) < len(every) / 10
        assert edges_among(len(x), left, planar.weights(x, y, left, t), 1e-12) == edges_among(len(x), every, planar.weights(x, y, every, t), 1e-12)


def test_large_region_takes_no_complete_graph_for_a_power_below_two(monkeypatch):
    monkeypatch.setattr(planar, "complete", lambda n: 1 / 0)
    at = np.unique(np.random.default_rng(6).integers(0, 5000, (planar.BRUTE + 200, 2)), axis=0)
    assert len(planar.shortest_path_graph(at[:, 0], at[:, 1], 1.5)) >= len(at) - 1


def test_boxes_leave_few_pairs_at_obstacles():
    rng = np.random.default_rng(7)
    at = np.unique(rng.integers(0, 400, (300, 2)), axis=0)
    x, y, every = at[:, 0], at[:, 1], planar.complete(len(at))
    bars = [(0, 200, 320, 200), (320, 200, 320, 360), (120, 40, 120, 280)]
    for own in (None, np.array([1.0, 4.0, 0.5])):
        o = soft.Obstacles(*np.array(bars).T, own)
        for kappa in (0.0, 900.0, 40_000.0, np.inf):
            rows = soft.Rows(x, y, o, kappa)
            looked = []
            rows._singly = lambda i, q, near, slack, rows=rows, looked=looked: (looked.append(len(i)), soft.Rows._singly(rows, i, q, near, slack))[1]
            p, q = rows.unwitnessed(0, len(x))
            assert kappa > 900 or sum(looked) < len(every)  # of twice as many directed pairs
            found = set(zip(p.tolist(), q.tolist(), strict=True))
            both = np.array(sorted(e for e in found if e[0] < e[1] and e[::-1] in found))
            cost, _ = rows.costs(0, len(x), 0)
            assert edges_among(len(x), both, cost[both[:, 0], both[:, 1]], 1e-9) == edges_among(len(x), every, cost[every[:, 0], every[:, 1]], 1e-9)


def test_boxes_that_meet_are_found_once_each():
    rng = np.random.default_rng(8)
    ends = rng.integers(0, 60, (150, 4)).astype(float)
    low, high = np.minimum(ends[:, :2], ends[:, 2:]), np.maximum(ends[:, :2], ends[:, 2:])
    want = [(i, j) for i in range(150) for j in range(i + 1, 150) if (low[i] <= high[j]).all() and (low[j] <= high[i]).all()]
    for at_once in (1, 40, 10**6):
        got = [(p, q) for i, j in soft._meeting_boxes(ends, at_once) for p, q in zip(i.tolist(), j.tolist(), strict=True)]
        assert sorted(got) == want


def test_drawing_looks_only_at_edges_that_may_meet():
    n = 14_000  # apart, so that no two boxes meet: triangles along a line
    rows = [(1, 3 * k + v, 40 * k + dx, dy) for k in range(n // 3) for v, (dx, dy) in enumerate(((0, 0), (20, 0), (10, 20)))]
    x, y = (np.array([r[c] for r in rows]) for c in (2, 3))
    e = np.array([(3 * k + a, 3 * k + b) for k in range(n // 3) for a, b in ((0, 1), (1, 2), (0, 2))])
    looked = sum(len(i) for i, _ in soft._meeting_boxes(np.stack([x[e[:, 0]], y[e[:, 0]], x[e[:, 1]], y[e[:, 1]]], axis=1).astype(float)))
    assert looked == n // 3 * 3  # of 98 million pairs


def hollow(n):
    """Distinct points of a ring around a void, dense on one side."""
    rng = np.random.default_rng(4)
    turn, far = rng.random(n) ** 2 * 2 * np.pi, 900 + rng.integers(0, 90, n)
    x, y = (far * np.cos(turn)).astype(np.int64), (far * np.sin(turn)).astype(np.int64)
    return np.unique(np.stack([x, y], axis=1), axis=0).T


def test_graphs_of_large_regions_join_nothing(spark, monkeypatch):
    monkeypatch.setattr(proximity, "SAMPLES_A_TASK", 60)
    x, y = hollow(500)
    rows = [(r, k + 10 * r, int(a) * (r + 1), int(b)) for r in (0, 1) for k, (a, b) in enumerate(zip(x, y, strict=True))]
    samples = spark.createDataFrame(rows, "region_id long, sample_id long, x long, y long").cache()
    all_of = lambda df: sorted(tuple(r) for r in df.select("region_id", "a", "b", "w").collect())
    found = proximity.gabriel_tiled(samples)
    assert "Join" not in found._jdf.queryExecution().executedPlan().toString() and found.rdd.getNumPartitions() > 2
    assert all_of(found) == all_of(proximity.graph(samples, "gabriel"))
    for ties in ("keep", "strict"):
        graph = spg.shortest_path_graph(samples, ties=ties, strategy="tiled")
        assert "Join" not in graph._jdf.queryExecution().executedPlan().toString()
        assert all_of(graph) == all_of(spg.shortest_path_graph(samples, ties=ties, strategy="kernel"))


@pytest.mark.parametrize("around", [40, 3000])
def test_gabriel_by_shares_on_odd_points(monkeypatch, around):
    monkeypatch.setattr(tiles, "AROUND", around)
    rng = np.random.default_rng(5)
    grid = np.arange(361)
    for x, y in (hollow(380), (grid % 19, grid // 19), (grid, 0 * grid), (0 * grid[:60] + 7, 0 * grid[:60]), rng.integers(0, 12, (2, 150)), rng.integers(0, 1 << 28, (2, 300)), rng.integers(0, 9, (2, 2))):
        got = np.concatenate([np.zeros((0, 2), np.int64), *(e for part in range(3) for e in tiles.Gabriel(x, y).edges(part, 3))])
        assert sorted(map(tuple, got.tolist())) == sorted(map(tuple, planar.gabriel(x, y).tolist()))


def test_held_bridges_are_not_asked_again_after_every_edge(monkeypatch):
    # a chain of squares joined by long bridges, each square with a dear diagonal and some with a far leaf
    n, edges, length = 60, [], []
    for k in range(n):
        for a, b, w in ((0, 1, 1.0), (1, 2, 1.0), (2, 3, 1.0), (3, 0, 1.0), (0, 2, 40.0 + k / 100)):
            edges.append((4 * k + a, 4 * k + b))
            length.append(w)
        if k:
            edges.append((4 * k - 3, 4 * k))
            length.append(50.0)
    asked, side = [], outliers.LiveGraph.side
    monkeypatch.setattr(outliers.LiveGraph, "side", lambda self, a, b: asked.append((a, b)) or side(self, a, b))
    keep, alive = outliers.connected_mean(4 * n, np.array(edges), np.array(length), np.ones(4 * n, np.int64), 1.2, 3)
    assert alive.all() and keep.sum() == 5 * n - 1
    assert len(asked) <= 2 * len(edges)


def test_tiled_graph_takes_no_rounds(spark, monkeypatch):
    names, stored = [], spg.stored
    for module in (spg, proximity):
        monkeypatch.setattr(module, "stored", lambda df, name: names.append(name) or stored(df, name))
    samples = cloud(spark, 80, 90)
    found = spg.shortest_path_graph(samples, strategy="tiled")
    assert names == ["gabriel-regions", "spg-shares", "spg-regions"] and found.count()


def test_edges_across_without_the_other_edges(monkeypatch):
    void = [(40, 0, 0, 90), (0, 90, -40, 0), (-40, 0, 0, -90), (0, -90, 40, 0), (60, -400, 60, 400)]
    o = soft.Obstacles(*[np.array(v) for v in zip(*void, strict=True)])
    asked, shortest = [], tiles.shortest
    monkeypatch.setattr(tiles, "shortest", lambda near, edges, w, ties: asked.append(len(edges)) or shortest(near, edges, w, ties))
    seen = 0
    for seed in range(12):
        rng = np.random.default_rng(seed)
        turn, far = rng.uniform(0, 2 * np.pi, n := 12 + 60 * seed), rng.uniform(90, 200, n)
        at = np.unique(np.stack([np.cos(turn) * far, np.sin(turn) * far * 2], axis=1).astype(np.int64), axis=0)
        x, y = np.ascontiguousarray(at.T)
        for ties, every in ((None, planar.gabriel(x, y)), ("keep", planar.shortest_path_graph(x, y)), ("strict", planar.shortest_path_graph(x, y, 2.0, "strict"))):
            hit = soft.crossings(x[every[:, 0]], y[every[:, 0]], x[every[:, 1]], y[every[:, 1]], o)[0] > 0
            want = sorted(map(tuple, np.sort(every[hit], axis=1).tolist()))
            assert sorted(map(tuple, tiles.edges_across(x, y, o, ties).tolist())) == want
            seen += len(want)
    assert seen > 100 and asked


def test_links_across_make_no_graph(spark, monkeypatch):
    samples = cloud(spark, 60, 100, regions=3).unionByName(cloud(spark, 1, 10).withColumn("region_id", F.lit(9).cast("long"))).cache()
    hole = bars(spark, 2).unionByName(bars(spark, 1).withColumn("region_id", F.lit(9).cast("long"))).cache()
    for kind, graph in (("spg", spg.shortest_path_graph(samples)), ("gabriel", proximity.graph(samples, "gabriel"))):
        want = sorted(tuple(r) for r in measures.links_across(graph, samples, hole).collect())
        with monkeypatch.context() as m:
            m.setattr(tiles.Gabriel, "edges", None)
            m.setattr(planar, "gabriel", None)
            found = measures.graph_links_across(samples, hole, kind)
            plan = found._jdf.queryExecution().executedPlan().toString()
        assert plan.count("FlatMapCoGroups") == 1 and "Join" not in plan
        assert sorted(tuple(r) for r in found.collect()) == want and len(want) == 3


def test_parts_exchange_no_cells(spark, monkeypatch):
    rng = np.random.default_rng(3)
    rows = []
    for r in range(6):
        for middle in range(1 + r % 3):
            turn, far = rng.uniform(0, 2 * np.pi, 45), rng.uniform(150, 260, 45)
            rows += [(r, 100 * middle + k, int(2000 * middle + d * np.cos(t)), int(d * np.sin(t))) for k, (t, d) in enumerate(zip(turn, far, strict=True))]
    rows += [(7, 0, 5, 5), (8, 0, 0, 0), (8, 1, 9, 0)]
    samples = points.dedupe(spark.createDataFrame(rows, "region_id long, sample_id long, x long, y long")).drop("mult").cache()
    rows_of = lambda df: sorted((r.region_id, r.yolk_parts, r.all_parts) for r in df.collect())
    seen = set()
    for tau_h, delta, size in ((6.0, 40.0, 20.0), (1.5, 5.0, 20.0), (6.0, 30.0, 300.0)):
        found = measures.parts_of_outlines(samples, tau_h, delta, size)
        plan = found._jdf.queryExecution().executedPlan().toString()
        assert len(re.findall(r"Exchange hashpartitioning\(region_id#\d+L, \d+\)", plan)) == 1 and "Join" not in plan
        want = rows_of(measures.parts(eggyolk.rasterize(catalog._boundary_of(samples), delta, size))) if size == 300.0 else None
        got = rows_of(found)
        assert got == (want or got)
        seen |= set(got)
    assert len({r[1] for r in seen}) > 2


def test_raster_by_pieces(monkeypatch):
    whole = raster.near_cells(*(np.array(v) for v in ((0, 900), (0, 50), (900, 0), (50, 700))), 35.0, 20.0)
    monkeypatch.setattr(raster, "AT_ONCE", 50)
    assert whole.tolist() == raster.near_cells(*(np.array(v) for v in ((0, 900), (0, 50), (900, 0), (50, 700))), 35.0, 20.0).tolist()
    assert raster.parts(np.array([(0, 0), (0, 1), (1, 2), (2, 2), (0, -2)])) == 3


def test_gabriel_of_few_points_at_once(monkeypatch):
    rng = np.random.default_rng(8)
    for x, y in (*rng.integers(0, 30, (6, 2, 100)), rng.integers(0, 1 << 28, (2, 90)), (np.arange(50), np.zeros(50, np.int64)), rng.integers(0, 3, (2, 40))):
        at = np.unique(np.stack([x, y], axis=1), axis=0)
        got = sorted(map(tuple, planar.gabriel(*at.T).tolist()))
        with monkeypatch.context() as m:
            m.setattr(planar, "FEW", 0)
            assert got == sorted(map(tuple, planar.gabriel(*at.T).tolist()))


def test_relational_gabriel_graph_broadcasts_no_cells_it_makes(spark, monkeypatch):
    rng = np.random.default_rng(5)
    x, y = rng.normal(0, 900, (2, 260)).astype(np.int64)
    shapes = [(np.append(x, [90_000, -40_000, 70_000]), np.append(y, [80_000, 3, -50_000])), (np.arange(40) * 7, np.zeros(40, np.int64)), (np.arange(64) % 8, np.arange(64) // 8), (np.array([5, 900]), np.array([5, -7]))]
    rows_ = sorted({(r, int(a), int(b)) for r, (u, v) in enumerate(shapes) for a, b in zip(u, v, strict=True)})
    own_ = spark.createDataFrame([(r, k, a, b) for k, (r, a, b) in enumerate(rows_)], "region_id long, sample_id long, x long, y long")
    plans = []
    keep = proximity.stored
    monkeypatch.setattr(proximity, "stored", lambda df, name: (plans.append((name, df._jdf.queryExecution().executedPlan().toString())), keep(df, name))[1])
    got = proximity.gabriel_joined(own_)
    plans.append(("edges", got._jdf.queryExecution().executedPlan().toString()))
    assert len([n for n, _ in plans if n == "sector-ring"]) > 3
    for name, plan in plans:
        for part in plan.split("BroadcastExchange")[1:]:
            assert "explode" not in part.split("Scan")[0], name
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, proximity._graph(own_, "gabriel", {}).collect()))


def test_many_small_regions_share_tasks_and_drawings_are_made_once(spark, monkeypatch):
    samples = cloud(spark, 9, 400, 6, 150).cache()
    obstacles = spark.createDataFrame([(r, 0, -10, 200, 500, 190) for r in range(150)], "region_id long, obs_id long, x1 long, y1 long, x2 long, y2 long")
    dealt = context.pair_crossings(samples, obstacles)
    assert dealt.rdd.getNumPartitions() <= 4 * spark.sparkContext.defaultParallelism
    names, keep = [], context.stored
    monkeypatch.setattr(context, "stored", lambda df, name: (names.append(name), keep(df, name))[1])
    first = facade.delineate(samples.filter("region_id < 3"), facade.RegionParams(kappa_sq=9e3), obstacles.filter("region_id < 3"))
    assert first.polygons.count() and names.count("planar") == 1


def test_few_samples_are_all_tried_as_witnesses(monkeypatch):
    rng = np.random.default_rng(8)
    x, y = np.unique(rng.integers(0, 900, (70, 2)), axis=0).T
    o = soft.Obstacles(*[np.array(v) for v in ([100, 500, 500], [80, 850, 20], [500, 500, 880], [850, 20, 400])])
    for kappa in (0.0, 3e4, np.inf):
        edges = []
        for few in (0, 128):
            monkeypatch.setattr(soft.Rows, "FEW", few)
            rows = soft.Rows(x, y, o, kappa)
            p, q = rows.unwitnessed(0, len(x))
            both = set(zip(p.tolist(), q.tolist(), strict=True))
            e = np.array(sorted((a, b) for a, b in both if a < b and (b, a) in both))
            edges.append(e[planar.shortest_path_edges(len(x), e, rows.pair_costs(e[:, 0], e[:, 1])[0], "keep", 1e-9)].tolist())
        assert edges[0] == edges[1]

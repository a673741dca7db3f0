"""DataFrame forms against kernels, facades, sources, smoothing and streams."""

from __future__ import annotations

import math
import shutil

import pytest
from pyspark.sql import functions as F

from vagueregion import functions, sources
from vagueregion.operators import context, eggyolk, faces, filters, kde, outline, points, proximity, regions, smooth, spg
from vagueregion.plans import facade, workloads as w

SF = "/root/testdata/sf0.001"


def rows(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


@pytest.fixture(scope="module")
def blob(spark):
    return points.dedupe(points.clean(w.blob(spark, SF))).filter("region_id < 3").cache()


def test_relational_and_tiled_forms_agree(spark, blob):
    want = rows(proximity.graph(blob, "gabriel"), "region_id", "a", "b", "w")
    assert rows(proximity.gabriel_joined(blob), "region_id", "a", "b", "w") == want
    assert rows(proximity.gabriel_tiled(blob), "region_id", "a", "b", "w") == want
    own = rows(spg.shortest_path_graph(blob), "region_id", "a", "b", "w")
    gab = proximity.graph(blob, "gabriel").cache()
    assert rows(spg.by_closure(gab), "region_id", "a", "b", "w") == own
    assert rows(spg.budgeted_search(gab), "region_id", "a", "b", "w") == own
    assert set(own) <= set(want)


def test_ties_by_search(spark):
    square = spark.createDataFrame([(1, k, x, y) for k, (x, y) in enumerate([(0, 0), (1, 0), (1, 1), (0, 1), (9, 9)])], "region_id long, sample_id long, x long, y long")
    gab = proximity.graph(square, "gabriel")
    for ties in ("keep", "strict"):
        assert rows(spg.budgeted_search(gab, ties), "a", "b") == rows(spg.shortest_path_graph(square, ties=ties), "a", "b")


def test_outline_equals_outer_face(spark, blob):
    whole = regions.polygons(spg.shortest_path_graph(blob, ties="strict"), blob, None).agg(F.sum("area2")).first()[0]
    rim = outline.spg_outline(blob, assume_clean=True)
    area = rim.agg(F.sum(F.col("x1") * F.col("y2") - F.col("x2") * F.col("y1"))).first()[0]
    assert -area == whole
    with pytest.raises(ValueError):
        outline.spg_outline(blob)


def test_mean_by_rounds(spark, blob):
    e = spg.shortest_path_graph(blob).cache()
    for tau in (1.5, 2.0, 3.0):
        assert rows(filters.dynamic_mean(e, tau), "region_id", "a", "b") == rows(filters.dynamic_mean_rounds(e, tau), "region_id", "a", "b")
    with pytest.raises(ValueError):
        filters.dynamic_mean(e, 1.0)


def test_odd_inputs(spark):
    odd = spark.createDataFrame([(1, 1, 5, 5), (2, 1, 0, 0), (2, 2, 4, 0), (3, 1, 0, 0), (3, 2, 1, 1), (3, 3, 2, 2), (4, 1, 7, 7), (4, 2, 7, 7), (5, 1, None, 3), (None, 1, 1, 1), (6, 1, 1 << 40, 0)], "region_id long, sample_id long, x long, y long")
    clean = points.dedupe(points.clean(odd))
    assert sorted(r.region_id for r in clean.select("region_id").distinct().collect()) == [1, 2, 3, 4]
    assert rows(clean.filter("region_id = 4"), "sample_id", "mult") == [(1, 2)]
    status = {r.region_id: r.status for r in facade.delineate(odd).status.collect()}
    assert status == {1: "too_few", 2: "too_few", 3: "empty_core", 4: "too_few"}
    none = odd.filter("region_id = 99")
    assert facade.delineate(none).status.count() == 0


def test_holes_of_ring_and_coast(spark):
    ring = points.dedupe(points.clean(w.ring(spark, "/root/testdata/sf0.01").filter("region_id < 3")))
    result = facade.delineate(ring, facade.RegionParams(adjacency="plain"), register="ring")
    assert all(r.holes >= 1 for r in result.status.collect())
    coast = points.dedupe(points.clean(w.coast(spark, "/root/testdata/sf0.01").filter("region_id = 1")))
    thick = facade.delineate(coast)
    assert thick.status.first().holes >= 1
    centre = spark.createDataFrame([(r, 0, 0, 0) for r in range(3)], "region_id long, point_id long, x long, y long")
    for found in (eggyolk.distance(centre, result.boundary), eggyolk.distance(centre, thick.boundary)):
        assert found.count() and not any(r.inside for r in found.collect())
    assert spark.sql("select count(*) from ring_edges").first()[0] > 0
    assert regions.as_wkt(result.polygons).first().wkt.startswith("MULTIPOLYGON (((")


def test_face_names_of_large_ids(spark):
    big = 10_000_000
    s = spark.createDataFrame([(1, 0, 0, 0), (1, 1, 10, 0), (1, big, 0, 10), (2, 1 << 60, 0, 0), (2, 5, 10, 0), (2, (1 << 60) + 1, 0, 10)], "region_id long, sample_id long, x long, y long")
    e = spark.createDataFrame([(1, 0, 1), (1, 1, big), (1, 0, big), (2, 5, 1 << 60), (2, 5, (1 << 60) + 1), (2, 1 << 60, (1 << 60) + 1)], "region_id long, a long, b long")
    found = faces.areas(faces.trace(faces.half_edges(e, s))).collect()
    assert sorted((r.region_id, r["size"], r.area2) for r in found) == [(1, 3, -100), (1, 3, 100), (2, 3, -100), (2, 3, 100)]
    kernel = regions.face_status(e, s, None).collect()
    assert {(r.region_id, tuple(r.face), r.area2) for r in kernel} == {(r.region_id, tuple(r.face), r.area2) for r in found}


def test_the_default_finds_the_centre_of_thin_rings(spark):
    ring = points.dedupe(points.clean(w.ring(spark, "/root/testdata/sf0.01").filter("region_id < 10")))
    found = {r.region_id: r.holes for r in facade.delineate(ring).status.collect()}
    assert all(found[k] >= 1 for k in range(4)) and sum(v >= 1 for v in found.values()) >= 9


def test_drawn_paths_with_context(spark):
    tiny = points.dedupe(points.clean(w.tiny(spark, "/root/testdata/sf0.01")))
    chain = w.obstacles_chain(w.tiny(spark, "/root/testdata/sf0.01"))
    edges = context.shortest_path_graph(tiny, chain, 5e7, paths=True).collect()
    plain = {(r.region_id, r.a, r.b): r for r in context.shortest_path_graph(tiny, chain, 5e7).collect()}
    assert {(r.region_id, r.a, r.b) for r in edges} == set(plain) and any(len(r.path) > 2 for r in edges)
    for r in edges:
        long = sum(((u.x - v.x) ** 2 + (u.y - v.y) ** 2) ** 0.5 for u, v in zip(r.path[:-1], r.path[1:]))
        assert abs(long**2 + 5e7 * r.k - r.cost) <= 1e-6 * r.cost and abs(r.w - long**2) <= 1
    result = facade.delineate(tiny, facade.RegionParams(kappa_sq=5e7), chain)
    assert result.status.count() == 5 and all(r.area2 != 0 for r in result.polygons.collect())


def test_soft_distance_to_a_region_without_cost(spark):
    square = spark.createDataFrame([(1, 0, 0, 10, 0), (1, 10, 0, 10, 10), (1, 10, 10, 0, 10), (1, 0, 10, 0, 0)], "region_id long, x1 long, y1 long, x2 long, y2 long")
    wall = spark.createDataFrame([(1, 0, 12, -50, 12, 50)], "region_id long, obs_id long, x1 long, y1 long, x2 long, y2 long")
    asked = spark.createDataFrame([(1, k, x, y) for k, (x, y) in enumerate([(15, 5), (5, 5), (20, 20), (10, 5), (-7, 3)])], "region_id long, point_id long, x long, y long")
    near = {r.point_id: r.dist for r in eggyolk.distance(asked, square).collect()}
    soft_ = {r.point_id: r.dist for r in context.soft_region_distance(asked, square, wall, 0.0).collect()}
    assert soft_ == pytest.approx(near) and soft_[0] == 5
    dear = wall.withColumn("kappa", F.lit(4.0))
    assert {r.point_id: r.dist for r in context.soft_region_distance(asked, square, dear, 2.0).collect()}[0] == pytest.approx(13)


def test_egg_yolk_readings(spark):
    square = spark.createDataFrame([(1, 0, 0, 10, 0), (1, 10, 0, 10, 10), (1, 10, 10, 0, 10), (1, 0, 10, 0, 0)], "region_id long, x1 long, y1 long, x2 long, y2 long")
    asked = spark.createDataFrame([(1, 1, 5, 5), (1, 2, 10, 5), (1, 3, 13, 5), (1, 4, 16, 5)], "region_id long, point_id long, x long, y long")
    near = eggyolk.distance(asked, square)
    assert [r["class"] for r in eggyolk.classify(near, 5.0).orderBy("point_id").collect()] == ["yolk", "yolk", "white", "outside"]
    assert [round(r.membership, 3) for r in eggyolk.membership(near, 5.0).orderBy("point_id").collect()] == [1.0, 1.0, 0.4, 0.0]
    tiled = eggyolk.distance_tiled(asked, square, 5.0)
    assert [r.inside for r in tiled.orderBy("point_id").collect()] == [r.inside for r in near.orderBy("point_id").collect()]
    cells = {(r.gx, r.gy): r["class"] for r in eggyolk.rasterize(square, 2.0, 1.0).collect()}
    assert cells[5, 5] == "yolk" and cells[11, 5] == "white" and (14, 5) not in cells and sum(v == "yolk" for v in cells.values()) == 100


def test_density(spark):
    one = spark.createDataFrame([(1, 1, 0, 0)], "region_id long, sample_id long, x long, y long")
    at = one.withColumnRenamed("sample_id", "point_id")
    assert kde.density(at, one, 1.0).first().c == pytest.approx(0.39894228, abs=1e-8)
    tiny = points.dedupe(w.tiny(spark, "/root/testdata/sf0.01"))
    where = tiny.select("region_id", F.col("sample_id").alias("point_id"), "x", "y")
    exact = {(r.region_id, r.point_id): r.c for r in kde.density(where, tiny, 500.0).collect()}
    cut = {(r.region_id, r.point_id): r.c for r in kde.density(where, tiny, 500.0, cutoff=4.0).collect()}
    assert all(abs(exact[k] - cut[k]) <= 0.39895 / 500 * math.exp(-8) for k in exact)
    free = {(r.region_id, r.point_id): r.c for r in kde.density_context(where, tiny, w.obstacles_cross(tiny), 500.0, 0.0).collect()}
    assert all(exact[k] == pytest.approx(free[k]) for k in exact)
    with pytest.raises(ValueError):
        kde.eggyolk(at.withColumn("c", F.lit(1.0)), 2.0, 1.0)


def test_context_without_cost_is_no_context(spark):
    tiny = points.dedupe(w.tiny(spark, "/root/testdata/sf0.01"))
    free = context.shortest_path_graph(tiny, w.obstacles_cross(tiny), 0.0)
    assert rows(free, "region_id", "a", "b") == rows(spg.shortest_path_graph(tiny), "region_id", "a", "b")
    pairs = context.pairs_of(tiny)
    o = w.obstacles_chain(w.tiny(spark, "/root/testdata/sf0.01"))
    assert rows(context.crossings(pairs, o), "region_id", "a", "b", "k") == rows(context.crossings_tiled(pairs, o, 2500.0), "region_id", "a", "b", "k")


def test_prunings_are_sound(spark):
    tiny = points.dedupe(w.tiny(spark, "/root/testdata/sf0.01"))
    o = w.obstacles_cross(tiny)
    kappa = 2e6
    edges = set(rows(context.shortest_path_graph(tiny, o, kappa), "region_id", "a", "b"))
    pairs = context.crossings(context.pairs_of(tiny), o)
    d2 = functions.distance2(*[F.col(c) for c in ("ax", "ay", "bx", "by")])
    left = context.prune_witness(pairs.withColumn("c", d2 + F.col("k") * kappa), tiny)
    assert edges <= set(rows(left, "region_id", "a", "b")) and left.count() < pairs.count()
    convex = context.prune_convex(pairs, context.free_groups(tiny, o, 4000.0))
    assert edges <= set(rows(convex, "region_id", "a", "b"))


def test_smoothing(spark):
    ring = spark.createDataFrame([(1, 0, [(0, 0), (8, 0), (8, 8), (0, 8)])], "region_id long, ring_id long, ring array<struct<x:long,y:long>>")
    cut = smooth.chaikin(ring).first().ring
    assert [(p.x, p.y) for p in cut[:3]] == [(2.0, 0.0), (6.0, 0.0), (8.0, 2.0)] and len(cut) == 8
    block = spark.createDataFrame([(1, 0, -1, -1, 3, 3)], "region_id long, obs_id long, x1 long, y1 long, x2 long, y2 long")
    held = smooth.context_safe(ring, block)
    assert (0.0, 0.0) in {(r.x, r.y) for r in held.collect()} and held.count() == 7


def test_sources(spark, tmp_path):
    (tmp_path / "p.wkt").write_text("1;POINT (3 4)\n2;POINT (-5 6)\n")
    assert rows(sources.read_points(spark, str(tmp_path / "p.wkt"), "wkt"), "sample_id", "x", "y") == [(1, 3, 4), (2, -5, 6)]
    (tmp_path / "o.json").write_text('{"id": 1, "geometry": {"coordinates": [[0, 1], [2, 3]]}}\n')
    assert rows(sources.read_obstacles(spark, str(tmp_path / "o.json"), "geojson"), "obs_id", "x1", "y1", "x2", "y2") == [(1, 0, 1, 2, 3)]
    page = spark.createDataFrame([(1, "<html><script>x</script><p>Hello <b>there</b></p></html>")], "page_id long, html string")
    assert sources.page_text(page).first().text == "Hello there"
    docs = spark.createDataFrame([(1, "we met near park and near hill"), (2, None)], "doc_id long, text string")
    places = spark.createDataFrame([("park", 7, 1, 2)], "word string, place_id long, x long, y long")
    assert rows(sources.mentions(docs, "near", places), "doc_id", "place_id") == [(1, 7)]
    flat = sources.project(spark.createDataFrame([(5.001, 52.0)], "lon double, lat double"), "lon", "lat", 5.0, 52.0).first()
    assert flat.x == round(111.31949 * math.cos(math.radians(52))) and flat.y == 0
    assert "vr_dist2" in functions.register(spark)
    assert spark.sql("select vr_dist2(0L, 0L, 3L, 4L)").first()[0] == 25


def test_stream_equals_batch(spark, tmp_path):
    from vagueregion import streaming

    (tmp_path / "in").mkdir()
    shutil.copy(f"{SF}/events.parquet", tmp_path / "in" / "events.parquet")
    seen = []
    stream = streaming.sample_stream(spark, str(tmp_path / "in"))
    q = streaming.region_stream(stream.filter("region_id < 2"), str(tmp_path / "store"), str(tmp_path / "cp"), lambda df, n: seen.extend(df.collect()))
    q.awaitTermination()
    batch = facade.delineate(w.ring(spark, SF).filter("region_id < 2")).status
    assert sorted(map(tuple, seen)) == sorted(map(tuple, batch.collect()))


def test_entry_has_oracles_for_most(spark):
    import __spark_entry__ as e

    names, sql = e.queries(), e.oracle_sql()
    assert set(sql) <= set(names) and len(sql) > 60

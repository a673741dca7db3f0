"""All registered queries of the region methods, with the workloads they run on."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F

from vagueregion import graph, oracles as o
from vagueregion.functions import cell
from vagueregion.functions.tables import register_tables
from vagueregion.operators import autoparam, context, eggyolk, faces, filters, kde, measures, outline, points, proximity, regions, smooth, spg
from vagueregion.plans import facade, workloads as w
from vagueregion.session import stored
from vagueregion.sources import read_table

Query = Callable[[SparkSession, str], DataFrame]

#: Parameters of the experiments; the reference gives none.
KAPPA, KAPPA_LEN, RADIUS, TAU_H, DELTA = 2_000_000.0, 1500.0, 3000.0, 6.0, 4000.0


def _set(kind: str) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        df = w.ring(spark, sf, outliers=True).drop("is_outlier") if kind == "ring_out" else w.SAMPLES[kind](spark, sf)
        return points.dedupe(points.clean(df))

    return run


blob, ring, ring_out, lake, scatter, tiny, grid = (_set(k) for k in ("blob", "ring", "ring_out", "lake", "scatter", "tiny", "grid"))


def _flat(df: DataFrame, *names: str) -> DataFrame:
    """Face names as the SQL writes them: one number, tail first; ids that don't fit are refused."""
    key = F.lit(o._KEY)
    for n in names:
        fits = (F.col(f"{n}.tail") < key) & (F.col(f"{n}.head") < key)
        df = df.withColumn(n, F.when(fits, F.col(f"{n}.tail") * key + F.col(f"{n}.head")).otherwise(F.raise_error(F.lit("an id is too large for a flat face name")).cast("bigint")))
    return df


def _edges(df: DataFrame) -> DataFrame:
    return df.select("region_id", "a", "b", "w")


_EDGE_SQL = "SELECT region_id, a, b, w FROM "
_Q: dict[str, Query] = {}
_SQL: dict[str, str] = {}


def _add(name: str, query: Query, sql: str | None = None) -> None:
    _Q[name] = query
    if sql is not None:
        _SQL[name] = sql


def _spg_of(base: Query, **options: object) -> Query:
    return lambda spark, sf: spg.shortest_path_graph(base(spark, sf), **options)


# point maps, duplicates, obstacles
for _k in w.SAMPLES:
    _add(f"pts_{_k}", lambda spark, sf, k=_k: w.SAMPLES[k](spark, sf), o.POINTS[_k])
_add("pts_ring_out", lambda spark, sf: w.ring(spark, sf, outliers=True), o.POINTS["ring_out"])
_add("mention_points", w.text, o.POINTS["text"])
_add("dedupe_grid", lambda spark, sf: points.dedupe(w.grid(spark, sf)), o.with_(o.samples("grid"), final="SELECT region_id, sample_id, x, y, mult FROM s"))
_add("obst_cross", lambda spark, sf: w.obstacles_cross(w.blob(spark, sf)), o.with_(o.samples("blob"), final=o.CROSS))
_add("obst_ring", lambda spark, sf: w.obstacles_ring(w.ring(spark, sf)), o.with_(o.samples("ring"), final=o.RING_OBSTACLES))
_add("obst_shore", lambda spark, sf: w.obstacles_shore(w.coast(spark, sf)), o.with_(o.samples("coast"), final=o.SHORE))
_add("obst_chain", lambda spark, sf: w.obstacles_chain(w.tiny(spark, sf)), o.CHAIN)

# proximity graphs
_add("complete_graph_tiny", lambda spark, sf: proximity.complete_graph(tiny(spark, sf)), o.with_(o.samples("tiny"), o.COMPLETE, final=_EDGE_SQL + "g"))
for _n, _base in (("blob", blob), ("lake", lake), ("scatter", scatter), ("grid", grid)):
    _add(f"gabriel_{_n}", lambda spark, sf, b=_base: proximity.graph(b(spark, sf), "gabriel"), o.with_(o.samples(_n), o.GABRIEL, final=_EDGE_SQL + "g"))
_GAB_BLOB = _SQL["gabriel_blob"]
_add("gabriel_joined_blob", lambda spark, sf: proximity.gabriel_joined(blob(spark, sf)), _GAB_BLOB)
_add("gabriel_tiled_scatter", lambda spark, sf: proximity.gabriel_tiled(scatter(spark, sf)), _SQL["gabriel_scatter"])
# an edge is Delaunay (ties kept) iff the circles through it that leave all points of one side out meet those of the other: exact as an order of cotangents
_DEL = """SELECT region_id, a, b, w FROM (
  SELECT g.region_id, g.a, g.b, g.w, p.x AS px, p.y AS py, q.x AS qx, q.y AS qy FROM g JOIN s p ON p.region_id=g.region_id AND p.sample_id=g.a JOIN s q ON q.region_id=g.region_id AND q.sample_id=g.b) e
  WHERE coalesce((SELECT max(-CAST((px-r.x)*(qx-r.x)+(py-r.y)*(qy-r.y) AS DOUBLE)/abs((qx-px)*(r.y-py)-(qy-py)*(r.x-px))) FROM s r WHERE r.region_id=e.region_id AND (qx-px)*(r.y-py)-(qy-py)*(r.x-px)>0), -1e300)
   + coalesce((SELECT max(-CAST((px-r.x)*(qx-r.x)+(py-r.y)*(qy-r.y) AS DOUBLE)/abs((qx-px)*(r.y-py)-(qy-py)*(r.x-px))) FROM s r WHERE r.region_id=e.region_id AND (qx-px)*(r.y-py)-(qy-py)*(r.x-px)<0), -1e300) <= 1e-12
  AND NOT EXISTS (SELECT 1 FROM s r WHERE r.region_id=e.region_id AND (qx-px)*(r.y-py)-(qy-py)*(r.x-px)=0 AND (px-r.x)*(qx-r.x)+(py-r.y)*(qy-r.y)<0)"""
for _n, _base in (("tiny", tiny), ("blob", blob)):
    _add(f"delaunay_{_n}", lambda spark, sf, b=_base: proximity.graph(b(spark, sf), "delaunay"), o.with_(o.samples(_n), o.COMPLETE, final=_DEL))
for _beta in (1.5, 2.0):
    _v, _u = _beta / 2, 1 - _beta / 2
    _lune = f"greatest((r.x-({_u}*p.x+{_v}*q.x))*(r.x-({_u}*p.x+{_v}*q.x))+(r.y-({_u}*p.y+{_v}*q.y))*(r.y-({_u}*p.y+{_v}*q.y)), (r.x-({_v}*p.x+{_u}*q.x))*(r.x-({_v}*p.x+{_u}*q.x))+(r.y-({_v}*p.y+{_u}*q.y))*(r.y-({_v}*p.y+{_u}*q.y))) < {_v}*{_v}*g.w*(1-1e-12)"
    _add(f"beta_skeleton_blob_{int(_beta * 10)}", lambda spark, sf, beta=_beta: proximity.graph(blob(spark, sf), "beta", beta=beta), o.with_(o.samples("blob"), o.GABRIEL, final=f"SELECT g.region_id, g.a, g.b, g.w FROM g JOIN s p ON p.region_id=g.region_id AND p.sample_id=g.a JOIN s q ON q.region_id=g.region_id AND q.sample_id=g.b WHERE NOT EXISTS (SELECT 1 FROM s r WHERE r.region_id=g.region_id AND r.sample_id<>g.a AND r.sample_id<>g.b AND {_lune})"))
_add("mst_blob", lambda spark, sf: proximity.graph(blob(spark, sf), "mst"), o.with_(o.samples("blob"), o.GABRIEL, *o.closure(combine="greatest(p.d,q.d)"), final="SELECT g.region_id, g.a, g.b, g.w FROM g JOIN d ON g.region_id=d.region_id AND g.a=d.u AND g.b=d.v WHERE g.w<=d.d"))
_add("threshold_scatter", lambda spark, sf: proximity.threshold_graph(scatter(spark, sf), 1500.0), o.with_(o.samples("scatter"), o.COMPLETE, final=_EDGE_SQL + "g WHERE w<=2250000"))
_add("knn_blob", lambda spark, sf: proximity.knn(blob(spark, sf), 4), o.with_(o.samples("blob"), o.COMPLETE, final="SELECT region_id, a, b, w, rank FROM (SELECT *, CAST(row_number() OVER (PARTITION BY region_id, a ORDER BY w, b) AS INT) AS rank FROM (SELECT region_id, a, b, w FROM g UNION ALL SELECT region_id, b, a, w FROM g)) WHERE rank<=4"))

# the shortest-path graph
for _n, _base in (("blob", blob), ("ring", ring), ("scatter", scatter), ("tiny", tiny), ("lake", lake), ("grid", grid)):
    _add(f"spg_{_n}", _spg_of(_base), o.with_(*o.spg(_n), final=_EDGE_SQL + "e"))
_add("spg_strict_blob", _spg_of(blob, ties="strict"), o.with_(*o.spg("blob", strict=True), final=_EDGE_SQL + "e"))
_add("spg_strict_grid", _spg_of(grid, ties="strict"), o.with_(*o.spg("grid", strict=True), final=_EDGE_SQL + "e"))
_add("spg_closure_tiny", lambda spark, sf: spg.by_closure(proximity.graph(tiny(spark, sf), "gabriel")), _SQL["spg_tiny"])
_add("spg_search_scatter", lambda spark, sf: spg.budgeted_search(proximity.graph(scatter(spark, sf), "gabriel")), _SQL["spg_scatter"])
_add("spg_tiled_blob", _spg_of(blob, strategy="tiled"), _SQL["spg_blob"])
for _t in (3, 4):
    _pw = f"pow(CAST(w AS DOUBLE), {_t / 2})"
    _add(f"spg_power{_t}_blob", lambda spark, sf, t=_t: spg.shortest_path_graph(blob(spark, sf), t=float(t)).select("region_id", "a", "b"), o.with_(o.samples("blob"), o.GABRIEL, *o.closure(weight=_pw), final=f"SELECT g.region_id, g.a, g.b FROM g JOIN d ON g.region_id=d.region_id AND g.a=d.u AND g.b=d.v WHERE {_pw}*(1-1e-12)<=d.d"))
_add("spg_power15_tiny", lambda spark, sf: spg.shortest_path_graph(tiny(spark, sf), t=1.5).select("region_id", "a", "b"), o.with_(o.samples("tiny"), o.COMPLETE, *o.closure(weight="pow(CAST(w AS DOUBLE), 0.75)", rounds=5), final="SELECT g.region_id, g.a, g.b FROM g JOIN d ON g.region_id=d.region_id AND g.a=d.u AND g.b=d.v WHERE pow(CAST(w AS DOUBLE), 0.75)*(1-1e-12)<=d.d"))


def _roots(df: DataFrame) -> DataFrame:
    return df.groupBy("region_id").agg(F.min("sample_id").alias("node"))


_add("spg_rooted_blob", lambda spark, sf: spg.rooted(proximity.graph(blob(spark, sf), "gabriel"), _roots(blob(spark, sf))), o.with_(o.samples("blob"), o.GABRIEL, *o.closure(), ("r", "SELECT region_id, min(sample_id) AS node FROM s GROUP BY region_id"), ("dr", "SELECT d.region_id, d.v, d.d FROM d JOIN r ON d.region_id=r.region_id AND d.u=r.node WHERE d.v<>r.node UNION ALL SELECT region_id, node, 0 FROM r"), final="SELECT g.region_id, g.a, g.b, g.w FROM g JOIN dr x ON x.region_id=g.region_id AND x.v=g.a JOIN dr y ON y.region_id=g.region_id AND y.v=g.b WHERE abs(x.d-y.d)=g.w"))
_add("spg_explain_blob", lambda spark, sf: spg.explain_dropped(proximity.graph(blob(spark, sf), "gabriel")).select("region_id", "a", "b", "w", "d"), o.with_(o.samples("blob"), o.GABRIEL, *o.closure(), final="SELECT g.region_id, g.a, g.b, g.w, CAST(d.d AS BIGINT) AS d FROM g JOIN d ON g.region_id=d.region_id AND g.a=d.u AND g.b=d.v WHERE g.w>d.d"))

# outline, filters
_OUT = ("ob", f"SELECT t.region_id, t.tail, t.head FROM t JOIN fa ON fa.region_id=t.region_id AND fa.face=t.face WHERE fa.area2<=0")
_add("outline_blob", lambda spark, sf: outline.spg_outline(blob(spark, sf), assume_clean=True).select("region_id", "tail", "head"), o.with_(*o.spg("blob", strict=True), *o.faces("e"), _OUT, final="SELECT region_id, tail, head FROM ob"))
for _n, _base, _kind, _tau in (("blob_t2", blob, "blob", 2.0), ("ring_t2", ring, "ring", 2.0), ("ring_t3", ring, "ring", 3.0)):
    _sql = o.with_(*o.spg(_kind), *o.dynamic_mean("e", _tau), final=_EDGE_SQL + "f")
    _add(f"dynamic_mean_{_n}", lambda spark, sf, b=_base, tau=_tau: _edges(filters.dynamic_mean(spg.shortest_path_graph(b(spark, sf)), tau)), _sql)
_add("dynamic_mean_rounds_blob_t2", lambda spark, sf: _edges(filters.dynamic_mean_rounds(spg.shortest_path_graph(blob(spark, sf)), 2.0)), _SQL["dynamic_mean_blob_t2"])
_add("static_mean_blob", lambda spark, sf: _edges(filters.static_mean(spg.shortest_path_graph(blob(spark, sf)), 2.0)), o.with_(*o.spg("blob"), final="SELECT region_id, a, b, w FROM (SELECT *, avg(sqrt(CAST(w AS DOUBLE))) OVER (PARTITION BY region_id) AS m FROM e) WHERE sqrt(CAST(w AS DOUBLE))<=2.0*m"))
_add("mean_connected_ring", lambda spark, sf: filters.connected_mean(spg.shortest_path_graph(ring_out(spark, sf)), ring_out(spark, sf), 2.0, 3))
_add("min_share_ring", lambda spark, sf: filters.with_min_share(spg.shortest_path_graph(ring_out(spark, sf)), ring_out(spark, sf), 1.5, 3))
_STRIP = o.with_(*o.spg("ring"), *o.dynamic_mean("e", 2.0), *o.strip("f", 40), final=_EDGE_SQL + "c")


def _filtered_ring(spark: SparkSession, sf: str) -> DataFrame:
    return _edges(filters.dynamic_mean(spg.shortest_path_graph(ring(spark, sf)), 2.0))


_add("strip_leaves_ring", lambda spark, sf: filters.strip_leaves(_filtered_ring(spark, sf)), _STRIP)
_add("two_core_ring", lambda spark, sf: filters.two_core(_filtered_ring(spark, sf)), _STRIP)
_add("components_filtered", lambda spark, sf: graph.components(_filtered_ring(spark, sf), keys=("region_id",)), o.with_(*o.spg("ring"), *o.dynamic_mean("e", 2.0), *o.closure("f", rounds=8, name="z"), final="SELECT region_id, u AS v, least(u, min(v)) AS component FROM z GROUP BY region_id, u"))


# faces, holes, regions
def _traced(base: Query) -> Query:
    return lambda spark, sf: faces.trace(faces.half_edges(spg.shortest_path_graph(base(spark, sf), ties="strict"), base(spark, sf)))


_FACES = {"blob": [*o.spg("blob", strict=True), *o.faces("e")], "ring": [*o.spg("ring", strict=True), *o.faces("e")]}
for _n, _base in (("blob", blob), ("ring", ring)):
    _sql = o.with_(*_FACES[_n], final="SELECT region_id, face, size, area2 FROM fa")
    _add(f"faces_{_n}", lambda spark, sf, b=_base: _flat(faces.areas(_traced(b)(spark, sf)).drop("is_outer"), "face"), _sql)
    _add(f"faces_kernel_{_n}", lambda spark, sf, b=_base: _flat(regions.face_status(spg.shortest_path_graph(b(spark, sf), ties="strict"), b(spark, sf), None).drop("status"), "face"), _sql)
_add("dual_blob", lambda spark, sf: _flat(faces.dual(t := stored(_traced(blob)(spark, sf), "traced"), faces.areas(t)), "f", "g"), o.with_(*_FACES["blob"], ("inn", "SELECT t.* FROM t JOIN fa ON fa.region_id=t.region_id AND fa.face=t.face WHERE fa.area2>0"), final=f"SELECT DISTINCT x.region_id, x.face AS f, y.face AS g FROM inn x JOIN inn y ON x.region_id=y.region_id AND y.he=x.head*{o._KEY}+x.tail WHERE x.face<y.face"))
_HOLES = [*_FACES["ring"], ("bf", "SELECT region_id, face, area2 FROM fa WHERE area2>0"), *o.dynamic_mean("bf", TAU_H, "area2", "face", "kf")]


def _plain(traced: DataFrame) -> DataFrame:
    return filters.dynamic_mean(faces.fill(faces.areas(traced)), TAU_H, F.col("area2"), ("face",))


def _plain_holes(spark: SparkSession, sf: str) -> DataFrame:
    return _plain(_traced(ring)(spark, sf))


_add("holes_plain_ring", lambda spark, sf: _flat(_plain_holes(spark, sf), "face"), o.with_(*_HOLES, final="SELECT region_id, face, area2 FROM kf"))
_add("holes_full_ring", lambda spark, sf: regions.face_status(spg.shortest_path_graph(ring(spark, sf), ties="strict"), ring(spark, sf), TAU_H))
_add("holes_graph_ring", lambda spark, sf: _flat(regions.face_status(spg.shortest_path_graph(ring(spark, sf), ties="strict"), ring(spark, sf), TAU_H, adjacency="graph").filter("status = 'kept'").select("region_id", "face", "area2"), "face"), _SQL["holes_plain_ring"])
_add("holes_vertex_ring", lambda spark, sf: regions.face_status(spg.shortest_path_graph(ring(spark, sf), ties="strict"), ring(spark, sf), TAU_H, adjacency="vertex"))
_add("polygons_ring", lambda spark, sf: regions.as_wkt(regions.polygons(spg.shortest_path_graph(ring(spark, sf), ties="strict"), ring(spark, sf), TAU_H, adjacency="vertex")))
_add("yolk_area_ring", lambda spark, sf: _plain_holes(spark, sf).groupBy("region_id").agg(F.sum("area2").alias("area2")), o.with_(*_HOLES, final="SELECT region_id, CAST(sum(area2) AS BIGINT) AS area2 FROM kf GROUP BY region_id"))


def _boundary_of(samples: DataFrame) -> DataFrame:
    traced = stored(faces.trace(faces.half_edges(spg.shortest_path_graph(samples, ties="strict"), samples)), "traced")
    return stored(faces.boundary(traced, _plain(traced)), "boundary")


def _ring_boundary(spark: SparkSession, sf: str) -> DataFrame:
    return _boundary_of(ring(spark, sf))


def _asked(spark: SparkSession, sf: str) -> DataFrame:
    return w.ring(spark, sf, outliers=True).select("region_id", F.col("sample_id").alias("point_id"), (F.col("x") + 7).alias("x"), (F.col("y") - 5).alias("y"))


_ASKED = ("pt", f"SELECT region_id, sample_id AS point_id, x+7 AS x, y-5 AS y FROM ({o.POINTS['ring_out']})")
_CLASS = [*_HOLES, o.BOUNDARY, _ASKED, o.inside("pt", "bd")]


def _classified(spark: SparkSession, sf: str) -> DataFrame:
    return eggyolk.classify(eggyolk.distance(_asked(spark, sf), _ring_boundary(spark, sf)), DELTA)


_CASE = f"CASE WHEN dist=0 THEN 'yolk' WHEN dist<={DELTA} THEN 'white' ELSE 'outside' END"
_add("boundary_ring", lambda spark, sf: _ring_boundary(spark, sf), o.with_(*_HOLES, o.BOUNDARY, final="SELECT region_id, tail, head, x1, y1, x2, y2 FROM bd"))
_add("eggyolk_classify_ring", lambda spark, sf: _classified(spark, sf).select("region_id", "point_id", "inside", F.round("dist", 4).alias("dist"), "class"), o.with_(*_CLASS, final=f"SELECT region_id, point_id, inside, round(dist, 4) AS dist, {_CASE} AS class FROM m"))
_add("eggyolk_tiled_ring", lambda spark, sf: eggyolk.classify(eggyolk.distance_tiled(_asked(spark, sf), _ring_boundary(spark, sf), DELTA), DELTA).select("region_id", "point_id", "inside", "class"), o.with_(*_CLASS, final=f"SELECT region_id, point_id, inside, {_CASE} AS class FROM m"))
_add("membership_ring", lambda spark, sf: eggyolk.membership(eggyolk.distance(_asked(spark, sf), _ring_boundary(spark, sf)), DELTA).select("region_id", "point_id", F.round("membership", 6).alias("membership")), o.with_(*_CLASS, final=f"SELECT region_id, point_id, round(greatest(0.0::DOUBLE, 1-dist/{DELTA}), 6) AS membership FROM m"))
_add("coverage_rollup", lambda spark, sf: measures.coverage(_classified(spark, sf)).select(F.coalesce("region_id", F.lit(-1)).alias("region_id"), F.coalesce("class", F.lit("all")).alias("class"), "n"), o.with_(*_CLASS, final=f"SELECT coalesce(region_id, -1) AS region_id, coalesce(class, 'all') AS class, count(*) AS n FROM (SELECT region_id, {_CASE} AS class FROM m) GROUP BY ROLLUP (region_id, class)"))
_add("raster_ring", lambda spark, sf: eggyolk.rasterize(_ring_boundary(spark, sf), DELTA, 2000.0))
_add("offset_ring", lambda spark, sf: eggyolk.offset(regions.polygons(spg.shortest_path_graph(ring(spark, sf), ties="strict"), ring(spark, sf), TAU_H), DELTA))
_RIM_BLOB = [*_FACES["blob"], ("kf", "SELECT region_id, face FROM fa WHERE area2>0"), o.BOUNDARY]


def _blob_rings(spark: SparkSession, sf: str) -> DataFrame:
    return regions.polygons(spg.shortest_path_graph(blob(spark, sf), ties="strict"), blob(spark, sf), None)


_add("smooth_blob", lambda spark, sf: smooth.chaikin(_blob_rings(spark, sf), 1).groupBy("region_id").agg(F.sum(F.size("ring")).alias("n")), o.with_(*_RIM_BLOB, final="SELECT region_id, 2*count(*) AS n FROM bd GROUP BY region_id"))

# context
_add("crossings_scatter", lambda spark, sf: context.pair_crossings(scatter(spark, sf), w.obstacles_cross(w.scatter(spark, sf))), o.with_(o.samples("scatter"), ("o", o.CROSS), final=f"SELECT p.region_id, p.sample_id AS a, q.sample_id AS b, (SELECT count(*) FROM o WHERE o.region_id=p.region_id AND {o.crosses('p.x;p.y', 'q.x;q.y')}) AS k FROM s p JOIN s q ON p.region_id=q.region_id AND p.sample_id<q.sample_id"))
_add("crossings_tiled_tiny", lambda spark, sf: context.pair_crossings(tiny(spark, sf), w.obstacles_chain(w.tiny(spark, sf)), 3000.0), o.with_(o.samples("tiny"), ("o", o.CHAIN), final=f"SELECT p.region_id, p.sample_id AS a, q.sample_id AS b, (SELECT count(*) FROM o WHERE o.region_id=p.region_id AND {o.crosses('p.x;p.y', 'q.x;q.y')}) AS k FROM s p JOIN s q ON p.region_id=q.region_id AND p.sample_id<q.sample_id"))
_SOFT = [o.samples("tiny"), ("o", o.CROSS), *o.soft(KAPPA)]
_add("soft_distance_tiny", lambda spark, sf: context.soft_distance(tiny(spark, sf), w.obstacles_cross(w.tiny(spark, sf)), KAPPA).select("region_id", "a", "b", F.round("cost", 2).alias("cost")), o.with_(*_SOFT, final="SELECT region_id, a, b, round(cost, 2) AS cost FROM sd"))
_add("additive_distance_tiny", lambda spark, sf: context.additive_distance(tiny(spark, sf), w.obstacles_cross(w.tiny(spark, sf)), KAPPA_LEN).select("region_id", "a", "b", F.round("d", 4).alias("d")), o.with_(o.samples("tiny"), ("o", o.CROSS), *o.soft(KAPPA_LEN), final="SELECT region_id, a, b, round(add_, 4) AS d FROM sd"))
_add("soft_distance_scatter", lambda spark, sf: context.soft_distance(scatter(spark, sf), w.obstacles_chain(w.tiny(spark, sf)), KAPPA))
_add("context_spg_tiny", lambda spark, sf: context.shortest_path_graph(tiny(spark, sf), w.obstacles_cross(w.tiny(spark, sf)), KAPPA).select("region_id", "a", "b", F.round("cost", 2).alias("cost")), o.with_(*_SOFT, ("g", "SELECT region_id, a, b, cost AS w FROM sd"), *o.closure(rounds=5), final="SELECT g.region_id, g.a, g.b, round(g.w, 2) AS cost FROM g JOIN d ON g.region_id=d.region_id AND g.a=d.u AND g.b=d.v WHERE g.w*(1-1e-9)<=d.d"))
_add("context_faces_tiny", lambda spark, sf: context.planar_faces(context.shortest_path_graph(tiny(spark, sf), w.obstacles_cross(w.tiny(spark, sf)), KAPPA), tiny(spark, sf)).select("region_id", "area2", "is_outer", "status"))
_add("context_outline_tiny", lambda spark, sf: context.arrangement_outline(context.shortest_path_graph(tiny(spark, sf), w.obstacles_cross(w.tiny(spark, sf)), KAPPA), tiny(spark, sf)))
_add("layered_graph_tiny", lambda spark, sf: context.layered_graph(tiny(spark, sf), w.obstacles_cross(w.tiny(spark, sf))).select("region_id", "sample_id", "nx", "ny", F.round("len", 4).alias("len"), "climb"), o.with_(*_SOFT, final="SELECT l1.region_id, l1.u AS sample_id, n.x AS nx, n.y AS ny, round(len, 4) AS len, k AS climb FROM l1 JOIN n ON n.region_id=l1.region_id AND n.i=l1.v"))
_add("kappa_faces", lambda spark, sf: context.kappa_from_faces(blob(spark, sf), w.obstacles_cross(w.blob(spark, sf)), 0.0, 1e6).select("region_id", "cell", "n"), o.with_(o.samples("blob"), ("o", o.CROSS), final="SELECT region_id, cell, count(*) AS n FROM (SELECT s.region_id, s.sample_id, string_agg(CASE WHEN (o.x2-o.x1)*(s.y-o.y1)-(o.y2-o.y1)*(s.x-o.x1)>0 THEN '1' ELSE '0' END, '' ORDER BY obs_id) AS cell FROM s JOIN o ON o.region_id=s.region_id GROUP BY s.region_id, s.sample_id) GROUP BY region_id, cell"))

# density
_DENS = "SELECT l.region_id, l.point_id, avg(0.3989422804014327/{r}*exp(-((l.x-s.x)*(l.x-s.x)+(l.y-s.y)*(l.y-s.y))/CAST({r} AS DOUBLE)/CAST({r} AS DOUBLE)/2)) AS c FROM {l} l JOIN s ON l.region_id=s.region_id GROUP BY l.region_id, l.point_id"


def _at_samples(base: Query, r: float, cutoff: float | None = None) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        s = base(spark, sf)
        return kde.density(s.select("region_id", F.col("sample_id").alias("point_id"), "x", "y"), s, r, cutoff=cutoff)

    return run


_LOC = ("l", "SELECT region_id, sample_id AS point_id, x, y FROM s")
_add("kde_points_blob", lambda spark, sf: _at_samples(blob, 1000.0)(spark, sf).select("region_id", "point_id", F.round(F.col("c") * 1e6, 4).alias("c")), o.with_(o.samples("blob"), _LOC, final=f"SELECT region_id, point_id, round(c*1e6, 4) AS c FROM ({_DENS.format(r=1000.0, l='l')})"))
_NODES = f"SELECT b.region_id, CAST(i*20+j AS BIGINT) AS point_id, i AS gx, j AS gy, x0+i*dx AS x, y0+j*dy AS y, dx, dy, x0, y0 FROM (SELECT *, (x1-x0)/19 AS dx, (y1-y0)/19 AS dy FROM (SELECT region_id, min(x)-3.0::DOUBLE*{RADIUS} AS x0, max(x)+3.0::DOUBLE*{RADIUS} AS x1, min(y)-3.0::DOUBLE*{RADIUS} AS y0, max(y)+3.0::DOUBLE*{RADIUS} AS y1 FROM s GROUP BY region_id)) b, range(20) u(i), range(20) v(j)"
_GRID = [o.samples("ring"), ("l", _NODES), ("kd", _DENS.format(r=RADIUS, l="l"))]
_grid_of = lambda spark, sf: kde.grid(ring(spark, sf), RADIUS, 20, 20)
_add("kde_grid_ring", lambda spark, sf: _grid_of(spark, sf).select("region_id", "point_id", F.round(F.col("c") * 1e6, 3).alias("c")), o.with_(*_GRID, final="SELECT region_id, point_id, round(c*1e6, 3) AS c FROM kd"))
_add("kde_eggyolk_ring", lambda spark, sf: kde.eggyolk(_grid_of(spark, sf), 3e-6, 1e-5).select("region_id", "point_id", "class"), o.with_(*_GRID, final="SELECT region_id, point_id, CASE WHEN c>=1e-5 THEN 'yolk' WHEN c>=3e-6 THEN 'white' ELSE 'outside' END AS class FROM kd"))
_add("kde_interp_ring", lambda spark, sf: kde.interpolate(ring(spark, sf).select("region_id", F.col("sample_id").alias("point_id"), "x", "y"), _grid_of(spark, sf)).select("region_id", "point_id", F.round(F.col("c") * 1e6, 3).alias("c")), o.with_(*_GRID, ("fr", "SELECT DISTINCT region_id, x0, y0, dx, dy FROM l"), ("uv", "SELECT s.region_id, s.sample_id AS point_id, (s.x-x0)/dx AS u, (s.y-y0)/dy AS v FROM s JOIN fr ON fr.region_id=s.region_id"), ("ij", "SELECT *, least(floor(u), 18) AS i, least(floor(v), 18) AS j FROM uv"), final="SELECT ij.region_id, ij.point_id, round(sum((CASE WHEN l.gx=i+1 THEN u-i ELSE 1-(u-i) END)*(CASE WHEN l.gy=j+1 THEN v-j ELSE 1-(v-j) END)*kd.c)*1e6, 3) AS c FROM ij JOIN l ON l.region_id=ij.region_id AND l.gx IN (i, i+1) AND l.gy IN (j, j+1) JOIN kd ON kd.region_id=l.region_id AND kd.point_id=l.point_id GROUP BY ij.region_id, ij.point_id"))
_add("kde_contours_ring", lambda spark, sf: kde.contours(_grid_of(spark, sf), 1e-5))
_add("kde_mesh_tiny", lambda spark, sf: kde.mesh(tiny(spark, sf), w.obstacles_chain(w.tiny(spark, sf)), 1000.0, 8, 8))


def _kde_context(spark: SparkSession, sf: str) -> DataFrame:
    s = tiny(spark, sf)
    at = s.select("region_id", F.col("sample_id").alias("point_id"), "x", "y")
    return kde.density_context(at, s, w.obstacles_cross(w.tiny(spark, sf)), RADIUS, KAPPA_LEN).select("region_id", "point_id", F.round(F.col("c") * 1e6, 4).alias("c"))


_add("kde_context_tiny", _kde_context, o.with_(o.samples("tiny"), ("o", o.CROSS), *o.soft(KAPPA_LEN), ("al", "SELECT region_id, a, b, add_ AS d FROM sd UNION ALL SELECT region_id, b, a, add_ FROM sd UNION ALL SELECT region_id, sample_id, sample_id, 0 FROM s"), final=f"SELECT region_id, a AS point_id, round(avg(0.3989422804014327/{RADIUS}*exp(-(d/{RADIUS})*(d/{RADIUS})/2))*1e6, 4) AS c FROM al GROUP BY region_id, a"))

# measures and sweeps
_add("measure_edges", lambda spark, sf: measures.edge_counts(spg=spg.shortest_path_graph(blob(spark, sf)), gabriel=proximity.graph(blob(spark, sf), "gabriel")), o.with_(*o.spg("blob"), final="SELECT region_id, 'edges_spg' AS measure, CAST(count(*) AS DOUBLE) AS value FROM e GROUP BY region_id UNION ALL SELECT region_id, 'edges_gabriel', CAST(count(*) AS DOUBLE) FROM g GROUP BY region_id"))
_add("measure_degree", lambda spark, sf: measures.degree(spg.shortest_path_graph(blob(spark, sf))).select("region_id", "measure", F.round("value", 6).alias("value")), o.with_(*o.spg("blob"), ("dg", "SELECT region_id, v, count(*) AS n FROM (SELECT region_id, a AS v FROM e UNION ALL SELECT region_id, b FROM e) GROUP BY region_id, v"), final="SELECT region_id, 'degree_mean' AS measure, round(avg(n), 6) AS value FROM dg GROUP BY region_id UNION ALL SELECT region_id, 'degree_max', CAST(max(n) AS DOUBLE) FROM dg GROUP BY region_id"))


def _void(samples: DataFrame) -> DataFrame:
    return w._segments(samples.select("region_id").distinct(), *[tuple(F.lit(v) for v in s) for s in _VOID])


_VOID = [(a, b * 3, c, d * 3) for a, b, c, d in o.diamond(12000)]
_ACROSS = f"SELECT r.region_id, CAST(coalesce(n, 0) AS BIGINT) AS n FROM (SELECT DISTINCT region_id FROM {{e}}) r LEFT JOIN (SELECT e.region_id, count(DISTINCT (e.a, e.b)) AS n FROM {{e}} e JOIN s p ON p.region_id=e.region_id AND p.sample_id=e.a JOIN s q ON q.region_id=e.region_id AND q.sample_id=e.b JOIN o ON o.region_id=e.region_id WHERE {o.crosses('p.x;p.y', 'q.x;q.y')} GROUP BY e.region_id) c ON c.region_id=r.region_id"
for _n, _e in (("spg", "e"), ("gabriel", "g")):
    _add(f"measure_links_{_n}_lake", lambda spark, sf, n=_n: measures.graph_links_across(lake(spark, sf), _void(points.clean(w.lake(spark, sf))), n), o.with_(*o.spg("lake"), ("o", o.fixed(_VOID)), final=_ACROSS.format(e=_e)))


def _outliers(spark: SparkSession, sf: str) -> DataFrame:
    truth = w.ring(spark, sf, outliers=True)
    kept = filters.dynamic_mean(spg.shortest_path_graph(ring_out(spark, sf)), 2.0)
    ends = kept.select("region_id", F.explode(F.array("a", "b")).alias("sample_id"))
    return measures.outlier_quality(truth, ends).select("region_id", "tp", "fp", "fn", *[F.round(c, 6).alias(c) for c in ("precision", "recall", "f1")])


_ratio = lambda a, b: f"CASE WHEN {a}+{b}>0 THEN CAST({a} AS DOUBLE)/({a}+{b}) ELSE 1.0 END"
_add("measure_outlier", _outliers, o.with_(*o.spg("ring_out"), *o.dynamic_mean("e", 2.0), ("k", "SELECT DISTINCT region_id, v FROM (SELECT region_id, a AS v FROM f UNION ALL SELECT region_id, b FROM f)"), ("c", f"SELECT r.region_id, CAST(sum(CASE WHEN k.v IS NULL AND is_outlier THEN 1 ELSE 0 END) AS BIGINT) AS tp, CAST(sum(CASE WHEN k.v IS NULL AND NOT is_outlier THEN 1 ELSE 0 END) AS BIGINT) AS fp, CAST(sum(CASE WHEN k.v IS NOT NULL AND is_outlier THEN 1 ELSE 0 END) AS BIGINT) AS fn FROM ({o.POINTS['ring_out']}) r LEFT JOIN k ON k.region_id=r.region_id AND k.v=r.sample_id GROUP BY r.region_id"), ("pr", f"SELECT *, {_ratio('tp', 'fp')} AS pp, {_ratio('tp', 'fn')} AS rr FROM c"), final="SELECT region_id, tp, fp, fn, round(pp, 6) AS precision, round(rr, 6) AS recall, round(CASE WHEN pp+rr>0 THEN 2*pp*rr/(pp+rr) ELSE 0.0 END, 6) AS f1 FROM pr"))
_add("measure_turn", lambda spark, sf: measures.roughness(regions.segments(_blob_rings(spark, sf))).select("region_id", "vertices", F.round("perimeter", 3).alias("perimeter"), F.round("area", 1).alias("area")), o.with_(*_RIM_BLOB, final="SELECT region_id, count(*) AS vertices, round(sum(sqrt(CAST((x1-x2)*(x1-x2)+(y1-y2)*(y1-y2) AS DOUBLE))), 3) AS perimeter, round(sum(x1*y2-x2*y1)/2, 1) AS area FROM bd GROUP BY region_id"))
_add("measure_euler", lambda spark, sf: measures.euler(stored(_traced(blob)(spark, sf), "traced"), spg.shortest_path_graph(blob(spark, sf), ties="strict")), o.with_(*_FACES["blob"], final="SELECT x.region_id, v-en+f AS euler FROM (SELECT region_id, count(*) AS en FROM e GROUP BY region_id) x JOIN (SELECT region_id, count(*) AS f FROM fa GROUP BY region_id) y ON x.region_id=y.region_id JOIN (SELECT region_id, count(DISTINCT v) AS v FROM (SELECT region_id, a AS v FROM e UNION ALL SELECT region_id, b FROM e) GROUP BY region_id) z ON z.region_id=x.region_id"))
_add("measure_iou", lambda spark, sf: facade.compare_panels(spark, sf, "ring"))


def _parts(spark: SparkSession, sf: str) -> DataFrame:
    own = stored(ring(spark, sf), "parts-samples")
    large = [r.region_id for r in own.groupBy("region_id").count().filter(F.col("count") > proximity.MAX_REGION).select("region_id").collect()]
    here = F.col("region_id").isin(large)
    out = measures.parts_of_outlines(own.filter(~here) if large else own, TAU_H, DELTA, 2000.0)
    return out.unionByName(measures.parts(eggyolk.rasterize(_boundary_of(own.filter(here)), DELTA, 2000.0))) if large else out


_add("measure_parts", _parts)
_TAUS = (1.2, 1.5, 2.0, 2.5, 3.0)
_add("sweep_tau", lambda spark, sf: autoparam.sweep_tau(spg.shortest_path_graph(blob(spark, sf)), blob(spark, sf), _TAUS).select("region_id", "tau", "edges", F.round("kept_share", 6).alias("kept_share")), "\nUNION ALL\n".join(f"SELECT * FROM ({o.with_(*o.spg('blob'), *o.dynamic_mean('e', t), ('n', 'SELECT region_id, count(*) AS n FROM s GROUP BY region_id'), final=f'SELECT f.region_id, CAST({t} AS DOUBLE) AS tau, count(*)//2 AS edges, round(CAST(count(DISTINCT v) AS DOUBLE)/any_value(n), 6) AS kept_share FROM (SELECT region_id, a AS v FROM f UNION ALL SELECT region_id, b FROM f) f JOIN n ON n.region_id=f.region_id GROUP BY f.region_id')})" for t in _TAUS))
_add("measure_kept", lambda spark, sf: measures.kept_share(blob(spark, sf), filters.dynamic_mean(spg.shortest_path_graph(blob(spark, sf)), 2.0)).select("region_id", F.round("kept_share", 6).alias("kept_share"), "collapsed"), o.with_(*o.spg("blob"), *o.dynamic_mean("e", 2.0), ("n", "SELECT region_id, count(*) AS n FROM s GROUP BY region_id"), ("m", "SELECT region_id, count(DISTINCT v) AS m FROM (SELECT region_id, a AS v FROM f UNION ALL SELECT region_id, b FROM f) GROUP BY region_id"), final="SELECT n.region_id, round(CAST(coalesce(m, 0) AS DOUBLE)/n, 6) AS kept_share, CAST(coalesce(m, 0) AS DOUBLE)/n<0.01 AS collapsed FROM n LEFT JOIN m ON m.region_id=n.region_id"))
_add("measure_outline_ratio", lambda spark, sf: measures.outline_ratio(regions.segments(_blob_rings(spark, sf)), blob(spark, sf), w.obstacles_cross(w.blob(spark, sf))).select("region_id", F.round("ratio", 6).alias("ratio")), o.with_(*_RIM_BLOB, final="SELECT x.region_id, round(CAST(x.n AS DOUBLE)/(y.n+2), 6) AS ratio FROM (SELECT region_id, count(*) AS n FROM bd GROUP BY region_id) x JOIN (SELECT region_id, count(*) AS n FROM s GROUP BY region_id) y ON x.region_id=y.region_id"))
_add("measure_areas_ring", lambda spark, sf: measures.areas(regions.face_status(spg.shortest_path_graph(ring(spark, sf), ties="strict"), ring(spark, sf), TAU_H, adjacency="plain")), o.with_(*_HOLES, final="SELECT bf.region_id, CAST(sum(CASE WHEN kf.face IS NOT NULL THEN bf.area2 ELSE 0 END) AS DOUBLE)/2 AS yolk_area, CAST(sum(CASE WHEN kf.face IS NULL THEN bf.area2 ELSE 0 END) AS DOUBLE)/2 AS hole_area, CAST(sum(CASE WHEN kf.face IS NULL THEN 1 ELSE 0 END) AS BIGINT) AS holes FROM bf LEFT JOIN kf ON kf.region_id=bf.region_id AND kf.face=bf.face GROUP BY bf.region_id"))
_add("measure_stretch_tiny", lambda spark, sf: measures.stretch(spg.closure_joined(spg.shortest_path_graph(tiny(spark, sf)).withColumn("w", F.sqrt(F.col("w").cast("double")))), tiny(spark, sf)).select("region_id", F.round("stretch", 6).alias("stretch")), o.with_(*o.spg("tiny", rounds=6), *o.closure("e", weight="sqrt(CAST(w AS DOUBLE))", rounds=6, name="z"), final="SELECT z.region_id, round(avg(z.d/sqrt(CAST((p.x-q.x)*(p.x-q.x)+(p.y-q.y)*(p.y-q.y) AS DOUBLE))), 6) AS stretch FROM z JOIN s p ON p.region_id=z.region_id AND p.sample_id=z.u JOIN s q ON q.region_id=z.region_id AND q.sample_id=z.v WHERE z.u<z.v GROUP BY z.region_id"))
_add("measure_crisp_ring", lambda spark, sf: measures.crispness(regions.segments(regions.polygons(spg.shortest_path_graph(ring(spark, sf), ties="strict"), ring(spark, sf), TAU_H, adjacency="plain")), w.obstacles_ring(ring(spark, sf)), 2000.0))
_add("eggyolk_context_tiny", lambda spark, sf: context.soft_region_distance(tiny(spark, sf).select("region_id", F.col("sample_id").alias("point_id"), (F.col("x") + 3000).alias("x"), "y"), regions.segments(regions.polygons(spg.shortest_path_graph(tiny(spark, sf), ties="strict"), tiny(spark, sf), None)), w.obstacles_cross(w.tiny(spark, sf)), KAPPA_LEN))

_NO_COST = _CLASS  # without a cost, soft obstacles change nothing
_add("eggyolk_context_free_ring", lambda spark, sf: context.soft_region_distance(_asked(spark, sf), _ring_boundary(spark, sf), w.obstacles_ring(ring(spark, sf)), 0.0).select("region_id", "point_id", F.round("dist", 4).alias("dist")), o.with_(*_NO_COST, final="SELECT region_id, point_id, round(dist, 4) AS dist FROM m"))
_add("context_paths_tiny", lambda spark, sf: context.shortest_path_graph(tiny(spark, sf), w.obstacles_chain(w.tiny(spark, sf)), 5e7, paths=True).select("region_id", "a", "b", "k", "w", F.size("path").alias("points")))
_add("soft_distance_priced_tiny", lambda spark, sf: context.soft_distance(tiny(spark, sf), w.obstacles_cross(w.tiny(spark, sf)).withColumn("kappa", F.lit(3.0)), KAPPA / 3).select("region_id", "a", "b", F.round("cost", 2).alias("cost")), _SQL["soft_distance_tiny"])
_add("represent_crisp_ring", lambda spark, sf: eggyolk.represent(eggyolk.distance(_asked(spark, sf), _ring_boundary(spark, sf)), "crisp", DELTA).select("region_id", "point_id", "class"), o.with_(*_CLASS, final="SELECT region_id, point_id, CASE WHEN dist=0 THEN 'inside' ELSE 'outside' END AS class FROM m"))
_add("region_contains_ring", lambda spark, sf: eggyolk.contains(_asked(spark, sf).drop("region_id"), _ring_boundary(spark, sf), 3).select("point_id"), o.with_(*_HOLES, o.BOUNDARY, ("pt", f"SELECT CAST(3 AS BIGINT) AS region_id, point_id, x, y FROM ({_ASKED[1]})"), o.inside("pt", "bd"), final="SELECT point_id FROM m WHERE dist=0"))

_add("hop_witness_blob", lambda spark, sf: spg.hop_witness(proximity.graph(blob(spark, sf), "gabriel")).select("region_id", "a", "b"))
_add("graph_of_coast", lambda spark, sf: facade.delineate(w.coast(spark, sf), facade.RegionParams(tau_h=TAU_H)).status)
_add("delta_by_density_ring", lambda spark, sf: eggyolk.delta_by_density(ring(spark, sf), _ring_boundary(spark, sf), 4, 1.0).select("region_id", "tail", "head", F.round("delta", 4).alias("delta")))


def _faced(spark: SparkSession, sf: str) -> DataFrame:
    traced = stored(_traced(ring)(spark, sf), "traced")
    kept = _plain(traced)
    return eggyolk.delta_by_face(traced, kept, faces.boundary(traced, kept), 0.5).select("region_id", "tail", "head", F.round("delta", 4).alias("delta"))


_add("delta_by_face_ring", _faced, o.with_(*_HOLES, o.BOUNDARY, final="SELECT b.region_id, b.tail, b.head, round(0.5*sqrt(abs(kf.area2)/2.0::DOUBLE), 4) AS delta FROM bd b JOIN t ON t.region_id=b.region_id AND t.tail=b.tail AND t.head=b.head JOIN kf ON kf.region_id=t.region_id AND kf.face=t.face"))


def _centre(spark: SparkSession, sf: str) -> DataFrame:
    """Nodes of the void in the middle of each ring, with their class."""
    step = F.sequence(F.lit(-10), F.lit(10))
    nodes = ring(spark, sf).select("region_id").distinct().withColumn("i", F.explode(step)).withColumn("j", F.explode(step)).filter("i*i + j*j <= 100")
    nodes = nodes.select("region_id", ((F.col("i") + 10) * 21 + F.col("j") + 10).cast("bigint").alias("point_id"), (F.col("i") * 1000).cast("bigint").alias("x"), (F.col("j") * 1000).cast("bigint").alias("y"))
    return measures.hole_found(eggyolk.classify(eggyolk.distance(nodes, _ring_boundary(spark, sf)), DELTA)).select("region_id", F.round("yolk_share", 6).alias("yolk_share"), F.round("white_share", 6).alias("white_share"))


_NODE = ("pt", "SELECT r.region_id, CAST((i+10)*21+j+10 AS BIGINT) AS point_id, CAST(i*1000 AS BIGINT) AS x, CAST(j*1000 AS BIGINT) AS y FROM (SELECT DISTINCT region_id FROM s) r, range(-10, 11) a(i), range(-10, 11) b(j) WHERE i*i+j*j<=100")
_add("measure_centre_ring", _centre, o.with_(*_HOLES, o.BOUNDARY, _NODE, o.inside("pt", "bd"), final=f"SELECT region_id, round(avg(CASE WHEN dist=0 THEN 1.0::DOUBLE ELSE 0.0 END), 6) AS yolk_share, round(avg(CASE WHEN dist>0 AND dist<={DELTA} THEN 1.0::DOUBLE ELSE 0.0 END), 6) AS white_share FROM m GROUP BY region_id"))


def _by_setting(spark: SparkSession, sf: str, settings: tuple[float, ...], run: Callable[[float], DataFrame]) -> DataFrame:
    out = None
    for value in settings:
        part = run(value).groupBy("region_id").agg(F.count("*").alias("edges")).withColumn("setting", F.lit(float(value)))
        out = part if out is None else out.unionByName(part)
    return out


_add("sweep_kappa_tiny", lambda spark, sf: _by_setting(spark, sf, (0.0, 1e5, 1e6, 1e7), lambda k: context.shortest_path_graph(tiny(spark, sf), w.obstacles_cross(w.tiny(spark, sf)), k)))
_add("sweep_power_blob", lambda spark, sf: _by_setting(spark, sf, (2.0, 3.0, 4.0, 8.0, float("inf")), lambda t: spg.shortest_path_graph(blob(spark, sf), t=t).select("region_id", "a", "b")))


def _spg_in_sql(spark: SparkSession, sf: str) -> DataFrame:
    register_tables(spark)
    blob(spark, sf).createOrReplaceTempView("vr_samples")
    return spark.sql("SELECT region_id, a, b, w FROM vr_spg(TABLE(vr_samples) PARTITION BY region_id)")


_add("sql_spg_blob", _spg_in_sql, _SQL["spg_blob"])
_add("experiment_panels", facade.panels)
_add("delineate_ring", lambda spark, sf: facade.delineate(ring(spark, sf), facade.RegionParams(tau_h=TAU_H)).status)

# operator samples
_add("op_range_join", lambda spark, sf: proximity.threshold_graph(tiny(spark, sf), 2000.0), o.with_(o.samples("tiny"), o.COMPLETE, final=_EDGE_SQL + "g WHERE w<=4000000"))
_add("op_setops", lambda spark, sf: proximity.graph(blob(spark, sf), "gabriel").select("region_id", "a", "b").exceptAll(spg.shortest_path_graph(blob(spark, sf)).select("region_id", "a", "b")), o.with_(*o.spg("blob"), final="SELECT region_id, a, b FROM g EXCEPT SELECT region_id, a, b FROM e"))
_add("op_json_props", lambda spark, sf: read_table(spark, sf, "events").select("event_type", F.get_json_object("props", "$.k").cast("bigint").alias("k")).groupBy("event_type").agg(F.sum("k").alias("total"), F.count("k").alias("n")), "SELECT event_type, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS total, count(json_extract_string(props, '$.k')) AS n FROM events GROUP BY event_type")
_add("op_cube", lambda spark, sf: scatter(spark, sf).withColumn("cx", cell(F.col("x"), 5000)).withColumn("cy", cell(F.col("y"), 5000)).cube("cx", "cy").agg(F.count("*").alias("n")).select(F.coalesce("cx", F.lit(-999)).alias("cx"), F.coalesce("cy", F.lit(-999)).alias("cy"), "n"), o.with_(o.samples("scatter"), final="SELECT coalesce(cx, -999) AS cx, coalesce(cy, -999) AS cy, count(*) AS n FROM (SELECT CAST(floor(x/5000.0::DOUBLE) AS BIGINT) AS cx, CAST(floor(y/5000.0::DOUBLE) AS BIGINT) AS cy FROM s) GROUP BY CUBE (cx, cy)"))
_add("op_window_frames", lambda spark, sf: tiny(spark, sf).select("region_id", "sample_id", F.count("*").over(W.partitionBy("region_id").orderBy("x").rangeBetween(-1000, 1000)).alias("near"), F.percent_rank().over(W.partitionBy("region_id").orderBy("y", "sample_id")).alias("rank")).withColumn("rank", F.round("rank", 6)), o.with_(o.samples("tiny"), final="SELECT region_id, sample_id, count(*) OVER (PARTITION BY region_id ORDER BY x RANGE BETWEEN 1000 PRECEDING AND 1000 FOLLOWING) AS near, round(percent_rank() OVER (PARTITION BY region_id ORDER BY y, sample_id), 6) AS rank FROM s"))
_add("op_lateral_topk", lambda spark, sf: proximity.knn(tiny(spark, sf), 2), o.with_(o.samples("tiny"), final=f"SELECT region_id, a, b, w, CAST(rank AS INT) AS rank FROM (SELECT p.region_id, p.sample_id AS a, q.sample_id AS b, {o._D2} AS w, row_number() OVER (PARTITION BY p.region_id, p.sample_id ORDER BY {o._D2}, q.sample_id) AS rank FROM s p JOIN s q ON p.region_id=q.region_id AND p.sample_id<>q.sample_id) WHERE rank<=2"))


def _asof(spark: SparkSession, sf: str) -> DataFrame:
    """For each error event the last click before it of the same user."""
    e = read_table(spark, sf, "events").filter("event_type in ('error', 'click')")
    last = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(W.partitionBy("user_id").orderBy("ts", "event_id"))
    return e.withColumn("click_id", last).filter("event_type = 'error'").select("event_id", F.coalesce("click_id", F.lit(-1)).alias("click_id"))


_add("op_asof", _asof, "SELECT event_id, coalesce(click_id, -1) AS click_id FROM (SELECT *, last_value(CASE WHEN event_type='click' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS click_id FROM events WHERE event_type IN ('error','click')) WHERE event_type='error'")


def _sessions(spark: SparkSession, sf: str) -> DataFrame:
    e = read_table(spark, sf, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    return e.groupBy("user_id", F.session_window("ts", "6 hours").alias("s")).agg(F.count("*").alias("n")).groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


_add("op_session", _sessions, "SELECT user_id, count(*) AS sessions, max(n) AS longest FROM (SELECT user_id, g, count(*) AS n FROM (SELECT user_id, ts, sum(CASE WHEN prev IS NULL OR ts>=prev+INTERVAL 6 HOURS THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS g FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS prev FROM events)) GROUP BY user_id, g) GROUP BY user_id")


#: All pairs of a lake or of the lattice are too many for SQL on whole tables: tests run these on a small fixture.
FIXTURE_ONLY = tuple(n for n in _SQL if re.search(r"^(gabriel|spg|spg_strict|measure_links_spg|measure_links_gabriel)_(lake|grid)$", n))


def queries() -> dict[str, Query]:
    return dict(_Q)


def oracle_sql() -> dict[str, str]:
    return {n: q for n, q in _SQL.items() if n not in FIXTURE_ONLY}


def fixture_sql() -> dict[str, str]:
    """Brute force in SQL of the queries in ``FIXTURE_ONLY``, for small tables."""
    return {n: _SQL[n] for n in FIXTURE_ONLY}


def entry(spark: SparkSession, sf: str) -> DataFrame:
    """The flagship: compact regions from samples to outlines, one status row each."""
    return facade.delineate(blob(spark, sf), facade.RegionParams()).status

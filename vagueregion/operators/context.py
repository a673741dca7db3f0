"""Geographic context: soft obstacles between samples, and the graphs, outlines and densities that respect them."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window as W, functions as F

from vagueregion.functions import distance2, segments_cross
from vagueregion.kernels import planar, soft, subdivision
from vagueregion.session import importable, stored

_OBS = ["x1", "y1", "x2", "y2"]


def crossings(pairs: DataFrame, obstacles: DataFrame) -> DataFrame:
    """Number of obstacles that each pair's straight line properly crosses: adds k to pairs (region_id, a, b, ax, ay, bx, by)."""
    c = F.col
    o = obstacles.select("region_id", *[F.col(v).alias(f"o{v}") for v in _OBS])
    hit = pairs.join(o, "region_id").filter(segments_cross(c("ax"), c("ay"), c("bx"), c("by"), *[c(f"o{v}") for v in _OBS]))
    k = hit.groupBy("region_id", "a", "b").agg(F.count("*").alias("k"))
    return pairs.join(k, ["region_id", "a", "b"], "left").withColumn("k", F.coalesce("k", F.lit(0).cast("bigint")))


def crossings_tiled(pairs: DataFrame, obstacles: DataFrame, size: float) -> DataFrame:
    """The same by grid cells, for many obstacles: a pair and an obstacle meet only in cells that both boxes touch."""
    c = F.col
    s = F.lit(float(size))
    span = lambda a, b: F.sequence(F.floor(F.least(a, b) / s), F.floor(F.greatest(a, b) / s))
    o = obstacles.select("region_id", "obs_id", *[F.col(v).alias(f"o{v}") for v in _OBS]).withColumn("cx", F.explode(span(c("ox1"), c("ox2")))).withColumn("cy", F.explode(span(c("oy1"), c("oy2"))))
    p = pairs.withColumn("cx", F.explode(span(c("ax"), c("bx")))).withColumn("cy", F.explode(span(c("ay"), c("by"))))
    hit = p.join(o, ["region_id", "cx", "cy"]).filter(segments_cross(c("ax"), c("ay"), c("bx"), c("by"), *[c(f"o{v}") for v in _OBS]))
    k = hit.select("region_id", "a", "b", "obs_id").distinct().groupBy("region_id", "a", "b").agg(F.count("*").alias("k"))
    return pairs.join(k, ["region_id", "a", "b"], "left").withColumn("k", F.coalesce("k", F.lit(0).cast("bigint")))


def pairs_of(samples: DataFrame) -> DataFrame:
    """All pairs of a region with their coordinates (small regions)."""
    p = samples.select("region_id", F.col("sample_id").alias("a"), F.col("x").alias("ax"), F.col("y").alias("ay"))
    q = samples.select("region_id", F.col("sample_id").alias("b"), F.col("x").alias("bx"), F.col("y").alias("by"))
    return p.join(q, "region_id").filter("a < b")


def priced(obstacles: DataFrame) -> DataFrame:
    """Obstacles with a cost of their own (kappa, in units of the common cost); null where they have none."""
    return obstacles if "kappa" in obstacles.columns else obstacles.withColumn("kappa", F.lit(None).cast("double"))


def _price(segments: pd.DataFrame) -> np.ndarray | None:
    return None if segments.kappa.isna().all() else segments.kappa.fillna(1.0).to_numpy(float)


def _kernel(samples: DataFrame, obstacles: DataFrame, run, schema: str) -> DataFrame:
    importable(samples.sparkSession)

    def apply(key: tuple, points: pd.DataFrame, segments: pd.DataFrame) -> pd.DataFrame:
        points = points.sort_values("sample_id")
        s = segments.sort_values("obs_id")
        o = soft.Obstacles(*[s[c].to_numpy(np.int64) for c in _OBS], _price(s))
        out = run(points.sample_id.to_numpy(), points.x.to_numpy(), points.y.to_numpy(), o)
        out.insert(0, "region_id", np.full(len(out), key[0], np.int64))
        return out

    return samples.select("region_id", "sample_id", "x", "y").groupBy("region_id").cogroup(priced(obstacles).select("region_id", "obs_id", *_OBS, "kappa").groupBy("region_id")).applyInPandas(apply, schema)


#: Pairs of samples that one task goes through, block by block, and small regions that share a task where there are many.
PAIRS_A_TASK, REGIONS_A_TASK = 10_000_000, 64


def _rows(samples: DataFrame, obstacles: DataFrame) -> DataFrame:
    """One row a region: its samples and obstacles as arrays (ids, x, y; obstacle ends, prices)."""
    at = samples.groupBy("region_id").agg(F.array_sort(F.collect_list(F.struct("sample_id", "x", "y"))).alias("p"))
    o = priced(obstacles).groupBy("region_id").agg(F.array_sort(F.collect_list(F.struct("obs_id", *_OBS, "kappa"))).alias("o"))
    return at.join(o, "region_id", "left").select("region_id", *[F.col(f"p.{c}").cast("array<bigint>").alias(c) for c in ("sample_id", "x", "y")], *[F.coalesce(F.col(f"o.{c}").cast(f"array<{kind}>"), F.array().cast(f"array<{kind}>")).alias(c) for c, kind in [*[(v, "bigint") for v in _OBS], ("kappa", "double")]])


def _unpacked(batch: pa.RecordBatch, k: int) -> dict[str, np.ndarray]:
    """The arrays of one row."""
    return {n: batch.column(n)[k].values.to_numpy(zero_copy_only=False) for n in batch.schema.names if pa.types.is_list(batch.schema.field(n).type)}


def _obstacles(row: dict[str, np.ndarray]) -> soft.Obstacles:
    price = row["kappa"].astype(float)
    return soft.Obstacles(*[row[c] for c in _OBS], None if np.isnan(price).all() else np.where(np.isnan(price), 1.0, price))


def _by_blocks(samples: DataFrame, obstacles: DataFrame, kappa: float, run, schema: str, least: int = 1) -> DataFrame:
    """Run on the rows of each region's pairs, several tasks a region, each block by block: memory doesn't grow with the pairs."""
    importable(samples.sparkSession)
    n = F.size("sample_id").cast("double")
    share = n * n / 2 / PAIRS_A_TASK
    made = stored(_rows(samples, obstacles).withColumn("parts", F.greatest(F.lit(1.0), F.ceil(share)).cast("int")), "soft-regions")
    weight = F.when(F.col("parts") > 1, F.col("parts")).otherwise(F.greatest(share, F.lit(1 / REGIONS_A_TASK)))
    of = made.agg(F.sum("parts").alias("parts"), F.sum(weight).alias("weight")).first()
    tasks = min(of.parts or 1, max(math.ceil(of.weight or 1), 4 * samples.sparkSession.sparkContext.defaultParallelism), 4000)
    dealt = made.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).repartition(int(tasks), "region_id", "part")
    names = [f.split()[0] for f in schema.split(", ")]

    def apply(batches):  # noqa: ANN001, ANN202
        for batch in batches:
            for k in range(batch.num_rows):
                row = _unpacked(batch, k)
                rows = soft.Rows(row["x"], row["y"], _obstacles(row), kappa)
                for lo, hi in rows.blocks(batch.column("part")[k].as_py(), batch.column("parts")[k].as_py(), least):
                    out = run(row["sample_id"], rows, lo, hi)
                    if len(out[0]):
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(out[0]), batch.column("region_id")[k].as_py(), np.int64)), *map(pa.array, out)], names=names)

    return dealt.mapInArrow(apply, schema)


def soft_distance(samples: DataFrame, obstacles: DataFrame, kappa: float) -> DataFrame:
    """region_id, a, b, cost = min over paths of length**2 + kappa * crossings, k crossings of a best path.

    kappa 0 is no context; a kappa column of the obstacles multiplies it for each.  Infinite kappa avoids obstacles
    wherever a path exists; elsewhere the cost is infinite and k the fewest crossings.
    """

    def run(ids: np.ndarray, rows: soft.Rows, lo: int, hi: int) -> tuple[np.ndarray, ...]:
        cost, k = rows.costs(lo, hi, lo)
        if np.isinf(kappa):
            cost[k > 0] = np.inf
        i, q = np.triu_indices(hi - lo, 1, cost.shape[1])
        return ids[i + lo], ids[q + lo], cost[i, q], k[i, q]

    return _by_blocks(samples, obstacles, kappa, run, "region_id bigint, a bigint, b bigint, cost double, k bigint")


def additive_distance(samples: DataFrame, obstacles: DataFrame, kappa: float) -> DataFrame:
    """region_id, a, b, d = min over paths of length + kappa * crossings."""

    def run(ids: np.ndarray, rows: soft.Rows, lo: int, hi: int) -> tuple[np.ndarray, ...]:
        d = rows.lengths(lo, hi, lo)
        i, q = np.triu_indices(hi - lo, 1, d.shape[1])
        return ids[i + lo], ids[q + lo], d[i, q]

    return _by_blocks(samples, obstacles, kappa, run, "region_id bigint, a bigint, b bigint, d double")


def pair_crossings(samples: DataFrame, obstacles: DataFrame, size: float | None = None) -> DataFrame:
    """All pairs of a region with the obstacles that their straight line crosses (region_id, a, b, k), without exchanging a pair.

    The same as ``crossings`` of ``pairs_of``, and with ``size`` as ``crossings_tiled`` by cells of that side.
    """

    def run(ids: np.ndarray, rows: soft.Rows, lo: int, hi: int) -> tuple[np.ndarray, ...]:
        k = rows.crossings(lo, hi, lo, size)
        i, q = np.triu_indices(hi - lo, 1, k.shape[1])
        return ids[i + lo], ids[q + lo], k[i, q]

    return _by_blocks(samples, obstacles, 0.0, run, "region_id bigint, a bigint, b bigint, k bigint")


def shortest_path_graph(samples: DataFrame, obstacles: DataFrame, kappa: float, paths: bool = False) -> DataFrame:
    """The shortest-path graph under the soft distance: region_id, a, b, cost, k, and the straight squared length w.

    It is connected for any kappa: an infinite one counts crossings first, then squares (cost is infinite where an edge
    must cross).  With ``paths`` also path, the points of the drawn edge from a to b, and w is the drawn length's square.

    Blocks of rows leave the pairs that no near witness beats from either end; those hold every edge of the graph, so
    what is a shortest path is decided over them alone, one task a region.
    """

    def unbeaten(ids: np.ndarray, rows: soft.Rows, lo: int, hi: int) -> tuple[np.ndarray, ...]:
        p, q = rows.unwitnessed(lo, hi)
        return p, q, p < q

    def decide(batches):  # noqa: ANN001, ANN202
        for batch in batches:
            for row in range(batch.num_rows):
                yield from _decided(batch.column("region_id")[row].as_py(), _unpacked(batch, row), kappa, paths)

    found = _by_blocks(samples, obstacles, kappa, unbeaten, "region_id bigint, p bigint, q bigint, up boolean", 64)
    pair = found.groupBy("region_id", F.least("p", "q").alias("p"), F.greatest("p", "q").alias("q")).agg(F.count_if("up").alias("up"), F.count("*").alias("n")).filter("up = 1 and n = 2")
    left = pair.groupBy("region_id").agg(F.array_sort(F.collect_list(F.struct("p", "q"))).alias("e")).select("region_id", F.col("e.p").alias("p"), F.col("e.q").alias("q"))
    whole = _rows(samples, obstacles).join(left, "region_id")
    return whole.mapInArrow(decide, "region_id bigint, a bigint, b bigint, cost double, k bigint, w bigint" + (", path array<struct<x:bigint,y:bigint>>" if paths else ""))


def _decided(region: int, row: dict[str, np.ndarray], kappa: float, paths: bool):  # noqa: ANN202
    """The edges of one region among its candidates, as Arrow batches."""
    ids, x, y, edges = row["sample_id"], row["x"], row["y"], np.stack([row["p"], row["q"]], axis=1)
    o = _obstacles(row)
    rows = soft.Rows(x, y, o, kappa)
    w, k = rows.pair_costs(edges[:, 0], edges[:, 1])
    keep = planar.shortest_path_edges(len(ids), edges, w, "keep", 1e-9)
    e, own, used = edges[keep], w[keep], k[keep]
    out = {"region_id": np.full(len(e), region, np.int64), "a": ids[e[:, 0]], "b": ids[e[:, 1]], "cost": np.where(np.isinf(kappa) & (used > 0), np.inf, own), "k": used, "w": planar.squared(x, y, e)}
    if paths:
        _, _, bends = soft.best_paths(x, y, o, kappa, e[:, 0], e[:, 1], rows.frame)
        drawn_ = [[(int(x[p]), int(y[p])), *way, (int(x[q]), int(y[q]))] for (p, q), way in zip(e.tolist(), bends, strict=True)]
        out["w"] = np.array([round(sum(float(np.hypot(u[0] - v[0], u[1] - v[1])) for u, v in zip(d[:-1], d[1:], strict=True)) ** 2) for d in drawn_], np.int64)
        out["path"] = pa.array([[{"x": px, "y": py} for px, py in d] for d in drawn_], pa.list_(pa.struct([("x", pa.int64()), ("y", pa.int64())])))
    for lo in range(0, len(e), 50_000):
        yield pa.RecordBatch.from_arrays([(v if isinstance(v, pa.Array) else pa.array(v))[lo : lo + 50_000] for v in out.values()], names=list(out))


def drawn(edges: DataFrame, samples: DataFrame) -> DataFrame:
    """The straight pieces of drawn edges (along path where there is one): region_id, a, b, x1, y1, x2, y2."""
    if "path" not in edges.columns:
        p = samples.select("region_id", F.col("sample_id").alias("a"), F.struct("x", "y").alias("p"))
        q = samples.select("region_id", F.col("sample_id").alias("b"), F.struct("x", "y").alias("q"))
        edges = edges.join(p, ["region_id", "a"]).join(q, ["region_id", "b"]).withColumn("path", F.array("p", "q"))
    n = F.size("path")
    piece = F.explode(F.transform(F.sequence(F.lit(1), n - 1), lambda k: F.struct(F.get("path", k - 1).alias("u"), F.get("path", k).alias("v")))).alias("s")
    return edges.select("region_id", "a", "b", piece).select("region_id", "a", "b", F.col("s.u.x").alias("x1"), F.col("s.u.y").alias("y1"), F.col("s.v.x").alias("x2"), F.col("s.v.y").alias("y2"))


#: Planarised drawings are in this many parts of a coordinate unit.
UNIT = 64


def planar_graph(edges: DataFrame, samples: DataFrame, unit: int = UNIT) -> tuple[DataFrame, DataFrame]:
    """The drawing with a vertex at every intersection, as edges (region_id, a, b) and vertices (region_id, sample_id, x, y in units)."""
    importable(edges.sparkSession)

    def run(own: pd.DataFrame) -> pd.DataFrame:
        x, y, e = soft.planarise(*[own[c].to_numpy() for c in _OBS], unit)
        p, q = e[:, 0], e[:, 1]
        return pd.DataFrame({"region_id": np.full(len(e), own.region_id.iloc[0]), "a": p, "b": q, "ax": x[p], "ay": y[p], "bx": x[q], "by": y[q]})

    pieces = drawn(edges, samples).select("region_id", *_OBS)
    made = stored(pieces.groupBy("region_id").applyInPandas(run, "region_id bigint, a bigint, b bigint, ax bigint, ay bigint, bx bigint, by bigint"), "planar")
    first = made.select("region_id", F.col("a").alias("sample_id"), F.col("ax").alias("x"), F.col("ay").alias("y"))
    second = made.select("region_id", F.col("b").alias("sample_id"), F.col("bx").alias("x"), F.col("by").alias("y"))
    return made.select("region_id", "a", "b"), first.unionByName(second).distinct()


def prune_witness(pairs: DataFrame, samples: DataFrame) -> DataFrame:
    """Drop pairs for which some third sample gives squares and crossings that are surely cheaper (pairs with k and kappa*k as c)."""
    c = F.col
    two = pairs.select("region_id", c("a").alias("u"), c("b").alias("v"), "c").unionByName(pairs.select("region_id", c("b").alias("u"), c("a").alias("v"), "c"))
    p = two.select("region_id", c("u").alias("a"), c("v").alias("r"), c("c").alias("c1"))
    q = two.select("region_id", c("u").alias("r"), c("v").alias("b"), c("c").alias("c2"))
    path = p.join(q, ["region_id", "r"]).filter("a < b").groupBy("region_id", "a", "b").agg(F.min(c("c1") + c("c2")).alias("via"))
    return pairs.join(path, ["region_id", "a", "b"], "left").filter((c("via").isNull()) | (c("via") >= distance2(c("ax"), c("ay"), c("bx"), c("by")))).drop("via")


def free_groups(samples: DataFrame, obstacles: DataFrame, size: float) -> DataFrame:
    """Samples with the grid cell they lie in and whether an obstacle may touch it: free cells are convex and obstacle-free.

    Inside one, only local Delaunay edges can be part of a shortest path; pairs of different cells all stay candidates.
    """
    s = F.lit(float(size))
    span = lambda a, b: F.sequence(F.floor(F.least(a, b) / s), F.floor(F.greatest(a, b) / s))
    touched = obstacles.select("region_id", F.explode(span(F.col("x1"), F.col("x2"))).alias("cx"), "y1", "y2").select("region_id", "cx", F.explode(span(F.col("y1"), F.col("y2"))).alias("cy")).distinct().withColumn("touched", F.lit(True))
    at = samples.withColumn("cx", F.floor(F.col("x") / s)).withColumn("cy", F.floor(F.col("y") / s))
    return at.join(touched, ["region_id", "cx", "cy"], "left").withColumn("free", F.col("touched").isNull()).drop("touched")


def prune_convex(pairs: DataFrame, grouped: DataFrame) -> DataFrame:
    """Drop pairs inside one free cell that aren't local Delaunay edges (ties included)."""
    from .proximity import graph

    local = grouped.filter("free").withColumn("g", F.xxhash64("region_id", "cx", "cy"))
    edges = graph(local.select(F.col("g").alias("region_id"), "sample_id", "x", "y"), "delaunay").select(F.col("region_id").alias("g"), "a", "b")
    side = local.select("region_id", "sample_id", "g")
    same = pairs.join(side.withColumnsRenamed({"sample_id": "a", "g": "ga"}), ["region_id", "a"], "left").join(side.withColumnsRenamed({"sample_id": "b", "g": "gb"}), ["region_id", "b"], "left")
    kept = same.join(edges.withColumnsRenamed({"g": "ga"}).withColumn("local", F.lit(True)), ["ga", "a", "b"], "left")
    return kept.filter("ga is null or gb is null or ga <> gb or local").select(*pairs.columns)


def layered_graph(samples: DataFrame, obstacles: DataFrame) -> DataFrame:
    """The legs of the layered graph: from each sample to each obstacle node, with length and layers climbed."""

    def run(ids: np.ndarray, x: np.ndarray, y: np.ndarray, o: soft.Obstacles) -> pd.DataFrame:
        nodes = soft.wedge_nodes(o)
        size, count, _ = soft.legs(x, y, o, nodes)
        p, v = np.nonzero(np.isfinite(size))
        return pd.DataFrame({"sample_id": ids[p], "node": v.astype(np.int64), "nx": nodes.x[v], "ny": nodes.y[v], "len": size[p, v], "climb": count[p, v]})

    return _kernel(samples, obstacles, run, "region_id bigint, sample_id bigint, node bigint, nx bigint, ny bigint, len double, climb bigint")


def planar_faces(edges: DataFrame, samples: DataFrame, unit: int = UNIT, tau_h: float | None = None, min_faces: int = 3, adjacency: str = "graph", plane: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """Faces of the drawing of a graph that need not be plane, by the hole rule where tau_h is given: region_id, face, area2 (in units**2), is_outer, status.

    ``plane`` is the drawing's ``planar_graph`` where that is at hand.
    """
    from .regions import face_status

    made = face_status(*(plane or planar_graph(edges, samples, unit)), tau_h, min_faces, adjacency)
    return made.select("region_id", "face", "area2", (F.col("status") == "outer").alias("is_outer"), "status")


def planar_polygons(edges: DataFrame, samples: DataFrame, tau_h: float | None, min_faces: int = 3, adjacency: str = "graph", unit: int = UNIT, plane: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """Rings of the drawing's region, holes by the hole rule, in whole coordinates (as ``regions.polygons``); ``plane`` as in ``planar_faces``."""
    from .regions import polygons

    made = polygons(*(plane or planar_graph(edges, samples, unit)), tau_h, min_faces, adjacency)
    whole = F.transform("ring", lambda p: F.struct(F.round(p["x"] / unit).cast("bigint").alias("x"), F.round(p["y"] / unit).cast("bigint").alias("y")))
    return made.withColumn("ring", whole).withColumn("area2", F.round(F.col("area2") / (unit * unit)).cast("bigint"))


def arrangement_outline(edges: DataFrame, samples: DataFrame, unit: int = UNIT) -> DataFrame:
    """Outer boundary of the drawing: region_id, x1, y1, x2, y2 in units, the drawing on the left."""
    from .regions import polygons, segments

    return segments(polygons(*planar_graph(edges, samples, unit), None)).select("region_id", *_OBS)


def soft_region_distance(points: DataFrame, boundary: DataFrame, obstacles: DataFrame, kappa: float, hard: bool = False) -> DataFrame:
    """Distance of points to the region (0 inside) with obstacles: least length + kappa * crossings to any point of its boundary.

    Hard obstacles have infinite kappa.  Evaluated at points; no wavefront is built.
    """
    nothing = F.lit(None).cast("bigint")
    rim = boundary.select("region_id", F.lit(-1).cast("bigint").alias("point_id"), *_OBS, F.lit(0).alias("kind"))
    asked = points.select("region_id", "point_id", F.col("x").cast("bigint").alias("x1"), F.col("y").cast("bigint").alias("y1"), nothing.alias("x2"), nothing.alias("y2"), F.lit(1).alias("kind"))
    cost = 1e18 if hard or math.isinf(kappa) else kappa
    importable(points.sparkSession)

    def run(key: tuple, own: pd.DataFrame, segments: pd.DataFrame) -> pd.DataFrame:
        o = soft.Obstacles(*[segments[c].to_numpy(np.int64) for c in _OBS], _price(segments))
        r, q = own[own.kind == 0], own[own.kind == 1]
        if not len(r) or not len(q):
            return pd.DataFrame({"region_id": [], "point_id": [], "dist": []})
        edges = [r[c].to_numpy(np.int64) for c in _OBS]
        x, y = q.x1.to_numpy(np.int64), q.y1.to_numpy(np.int64)
        d = soft.rim_distances(x, y, tuple(edges), o, cost)
        d[subdivision.inside(x, y, *edges)] = 0.0
        return pd.DataFrame({"region_id": np.full(len(q), key[0]), "point_id": q.point_id.to_numpy(), "dist": np.where(d >= 1e17, np.inf, d)})

    return rim.unionByName(asked).groupBy("region_id").cogroup(priced(obstacles).select("region_id", *_OBS, "kappa").groupBy("region_id")).applyInPandas(run, "region_id bigint, point_id bigint, dist double")


def kappa_from_faces(samples: DataFrame, obstacles: DataFrame, low: float, high: float) -> DataFrame:
    """Share of samples in each cell of the obstacles' sign pattern, and a crossing cost: several large shares mean low, one dominant high.

    Cells are told apart by the side of each obstacle's line on which a sample lies.
    """
    c = F.col
    side = ((c("x2") - c("x1")) * (c("y") - c("y1")) - (c("y2") - c("y1")) * (c("x") - c("x1")) > 0).cast("int")
    sided = samples.join(obstacles, "region_id").withColumn("s", side).groupBy("region_id", "sample_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("obs_id", "s"))), lambda v: v["s"].cast("string")), "").alias("cell"))
    share = sided.groupBy("region_id", "cell").agg(F.count("*").alias("n")).withColumn("share", c("n") / F.sum("n").over(W.partitionBy("region_id")))
    return share.withColumn("kappa", F.lit(low) + (F.max("share").over(W.partitionBy("region_id")) - F.lit(0.25)) / 0.75 * F.lit(high - low))

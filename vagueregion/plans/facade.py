"""Whole pipelines: samples to regions by the shortest-path graph or by density, and their comparison."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, functions as F

from vagueregion.operators import autoparam, context, eggyolk, filters, kde, measures, points, regions, spg
from vagueregion.session import stored

from . import workloads as w


@dataclass(frozen=True)
class RegionParams:
    """Parameters of the graph pipeline; None for tau_h or delta means no hole step, or the median kept edge length.

    ``adjacency`` is how faces hang together in the hole step: edge, vertex, graph (along its edges), or plain (the area rule alone).
    """

    tau: float = 3.0
    min_samples: int = 3
    tau_h: float | None = 6.0
    min_faces: int = 3
    adjacency: str = "graph"
    delta: float | None = None
    t: float = 2.0
    kappa_sq: float = 0.0
    keep_connected: bool = True
    strip: bool = True
    allow_holes: bool = True
    min_share: float | None = None


@dataclass(frozen=True)
class RegionResult:
    """Lazy frames of one run; ``status`` has a row a region."""

    edges: DataFrame | None
    kept_edges: DataFrame | None
    faces: DataFrame | None
    polygons: DataFrame | None
    status: DataFrame
    delta: DataFrame | None = None
    grid: DataFrame | None = None

    @property
    def boundary(self) -> DataFrame:
        return regions.segments(self.polygons)


def plan_text(params: RegionParams, has_obstacles: bool) -> str:
    """The steps that delineate will take, one a line."""
    steps = ["samples: drop invalid, collapse coincident points"]
    steps.append("graph: soft distances over obstacles, then shortest-path edges" if has_obstacles else f"graph: {'Gabriel' if params.t >= 2 else 'complete'} candidates, then shortest-path edges, t={params.t:g}, strict ties")
    steps.append(f"filter: dynamic mean, tau={params.tau:g}" + (f", connected (parts under {params.min_samples} go)" if params.keep_connected else ""))
    steps += ["strip: 2-core"] * params.strip
    steps.append(f"holes: area rule, tau_h={params.tau_h:g}, parts under {params.min_faces} faces, joined by {params.adjacency}" if params.allow_holes and params.tau_h else "holes: none, all bounded faces are filled")
    return "\n".join([*steps, "boundary: rings, shells and holes"])


def delineate(samples: DataFrame, params: RegionParams = RegionParams(), obstacles: DataFrame | None = None, explain: bool = False, register: str | None = None) -> RegionResult:
    """Regions from samples (region_id, sample_id, x, y[, mult]).

    With obstacles the graph is drawn over soft distances: its filter takes the lengths of the drawn paths, and faces and
    rings are those of the drawing with a vertex at every intersection (areas in whole units).
    """
    if explain:
        print(plan_text(params, obstacles is not None))
    own = samples if "mult" in samples.columns else points.dedupe(points.clean(samples))
    own = stored(own.select("region_id", "sample_id", "x", "y", "mult"), "samples")
    graph = spg.shortest_path_graph(own, params.t, "strict") if obstacles is None else context.shortest_path_graph(own, obstacles, params.kappa_sq, paths=True)
    if params.t != 2 and obstacles is None:
        graph = _squared(graph, own)
    drawing = stored(graph.select("region_id", "a", "b", "w", *(["path"] if obstacles is not None else [])), "edges")
    edges = drawing.select("region_id", "a", "b", "w")
    if params.min_share is not None:
        kept = filters.with_min_share(edges, own, params.tau, params.min_samples, params.min_share).drop("tau")
    elif params.keep_connected:
        kept = filters.connected_mean(edges, own, params.tau, params.min_samples)
    else:
        kept = filters.dynamic_mean(edges, params.tau)
    kept = stored(filters.two_core(kept) if params.strip else kept, "kept-edges")
    tau_h = params.tau_h if params.allow_holes else None
    if obstacles is None:
        face = regions.face_status(kept, own, tau_h, params.min_faces, params.adjacency)
        rings = regions.polygons(kept, own, tau_h, params.min_faces, params.adjacency)
    else:
        bent = stored(drawing.join(kept.select("region_id", "a", "b"), ["region_id", "a", "b"]), "drawing")
        plane = context.planar_graph(bent, own)
        face = context.planar_faces(bent, own, context.UNIT, tau_h, params.min_faces, params.adjacency, plane)
        face = face.withColumn("area2", F.round(F.col("area2") / (context.UNIT * context.UNIT)).cast("bigint"))
        rings = context.planar_polygons(bent, own, tau_h, params.min_faces, params.adjacency, plane=plane)
    face = stored(face, "faces")
    delta = kept.groupBy("region_id").agg(F.percentile(F.sqrt(F.col("w").cast("double")), 0.5).alias("delta"))
    if params.delta is not None:
        delta = own.select("region_id").distinct().withColumn("delta", F.lit(float(params.delta)))
    result = RegionResult(edges, kept, face, rings, _status(own, edges, kept, face), delta)
    if register:
        for name, df in (("samples", own), ("edges", kept), ("faces", face), ("boundary", result.boundary)):
            df.createOrReplaceTempView(f"{register}_{name}")
    return result


def _squared(graph: DataFrame, own: DataFrame) -> DataFrame:
    from vagueregion.functions import distance2

    p = own.select("region_id", F.col("sample_id").alias("a"), F.col("x").alias("ax"), F.col("y").alias("ay"))
    q = own.select("region_id", F.col("sample_id").alias("b"), F.col("x").alias("bx"), F.col("y").alias("by"))
    return graph.select("region_id", "a", "b").join(p, ["region_id", "a"]).join(q, ["region_id", "b"]).withColumn("w", distance2(*[F.col(c) for c in ("ax", "ay", "bx", "by")]))


def _status(own: DataFrame, edges: DataFrame, kept: DataFrame, face: DataFrame) -> DataFrame:
    """One row a region: counts of each step, and ok, too_few, no_faces, empty_core or collapsed."""
    n = own.groupBy("region_id").agg(F.sum("mult").alias("n"), F.count("*").alias("n_points"))
    out = n.join(edges.groupBy("region_id").agg(F.count("*").alias("edges")), "region_id", "left")
    ends = kept.select("region_id", F.explode(F.array("a", "b")).alias("v")).groupBy("region_id").agg((F.count("*") / 2).cast("bigint").alias("kept_edges"), F.countDistinct("v").alias("kept_samples"))
    inner = F.col("status") != "outer"
    f = face.groupBy("region_id").agg(F.sum(inner.cast("int")).alias("faces"), F.sum((F.col("status") == "hole").cast("int")).alias("holes"), F.sum(F.when(F.col("status").isin("kept", "rejoined"), F.col("area2"))).alias("yolk_area2"))
    out = out.join(ends, "region_id", "left").join(f, "region_id", "left").fillna(0, ["edges", "kept_edges", "kept_samples", "faces", "holes", "yolk_area2"])
    status = F.when(F.col("n_points") < 3, "too_few").when(F.col("kept_edges") == 0, "empty_core").when(F.col("faces") == 0, "no_faces").when(F.col("kept_samples") < 0.01 * F.col("n_points"), "collapsed").otherwise("ok")
    return out.withColumn("status", status)


def delineate_kde(samples: DataFrame, r: float, alpha: float | None = None, beta: float | None = None, obstacles: DataFrame | None = None, kappa_len: float = 0.0, nx: int = 50, ny: int = 50, cutoff: float | None = None) -> RegionResult:
    """The density baseline on a grid; without levels, those that cover 95 % and 50 % of the samples."""
    own = stored(samples.select("region_id", "sample_id", "x", "y"), "samples")
    nodes = kde.grid_nodes(own, r, nx, ny)
    field = kde.density(nodes, own, r, cutoff=cutoff) if obstacles is None else kde.density_context(nodes, own, obstacles, r, kappa_len)
    field = stored(field, "density")
    at = own.select("region_id", F.col("sample_id").alias("point_id"), "x", "y")
    if alpha is None or beta is None:
        levels = kde.cuts_by_share(kde.interpolate(at, field))
    else:
        levels = own.select("region_id").distinct().withColumn("alpha", F.lit(alpha)).withColumn("beta", F.lit(beta))
    cells = field.join(levels, "region_id").withColumn("class", F.when(F.col("c") >= F.col("beta"), "yolk").when(F.col("c") >= F.col("alpha"), "white").otherwise("outside"))
    status = cells.groupBy("region_id").agg(*[F.sum((F.col("class") == k).cast("int")).alias(k) for k in ("yolk", "white", "outside")])
    return RegionResult(None, None, None, None, status, None, cells)


def _classes(result: RegionResult, nodes: DataFrame) -> DataFrame:
    """The class of grid nodes under a graph result."""
    near = eggyolk.distance(nodes.select("region_id", "point_id", "x", "y"), result.boundary).join(result.delta, "region_id")
    return eggyolk.classify(near, F.col("delta")).select("region_id", "point_id", "class")


def compare(first: DataFrame, second: DataFrame) -> DataFrame:
    """Overlap of the yolks of two classified node sets (region_id, point_id, class)."""
    return measures.overlap(first, second, ("region_id", "point_id"))


#: The three experiment workloads: samples and their context, all regions, with a density radius.
PANELS = {
    "blob": (lambda s, sf: w.blob(s, sf), w.obstacles_cross, 1000.0),
    "ring": (lambda s, sf: w.ring(s, sf, outliers=True).drop("is_outlier"), w.obstacles_ring, 4000.0),
    "coast": (lambda s, sf: w.coast(s, sf), w.obstacles_shore, 3000.0),
}
#: Samples a region that the context panels take where it has more: soft distances compare all pairs.
CONTEXT_SAMPLES = 400


def _panel_samples(spark: SparkSession, sf: str, name: str) -> DataFrame:
    base, _, _ = PANELS[name]
    return stored(points.dedupe(points.clean(base(spark, sf))), f"panel-{name}")


def _thinned(own: DataFrame) -> DataFrame:
    """CONTEXT_SAMPLES samples of each region that has more, by hash."""
    ranked = own.withColumn("k", F.row_number().over(w.W.partitionBy("region_id").orderBy(F.xxhash64("sample_id"), "sample_id")))
    return stored(ranked.filter(F.col("k") <= CONTEXT_SAMPLES).drop("k"), "panel-context")


#: Panels that run at the same time: their many small steps share the executors.
PANELS_AT_ONCE = 2


def panels(spark: SparkSession, sf: str) -> DataFrame:
    """The experiment matrix: workload x method x context, one row each: regions, samples in the three classes, holes, kept share and yolk area of the graph.

    All regions take part, and without context all samples; context panels thin regions of over CONTEXT_SAMPLES samples.
    """
    made = {}
    for name, (_, context_of, _) in PANELS.items():
        every = _panel_samples(spark, sf, name)
        made[name] = every, stored(context_of(every), "panel-obstacles")
    each = [(name, has, *made[name]) for name in PANELS for has in (False, True)]
    with ThreadPoolExecutor(PANELS_AT_ONCE) as pool:
        rows = list(pool.map(lambda one: _panel(*one), each))
    return reduce(DataFrame.unionByName, rows)


def _panel(name: str, has: bool, every: DataFrame, obstacles: DataFrame) -> DataFrame:
    """The rows of both methods on one workload, with context or without."""
    own, o = (_thinned(every), obstacles) if has else (every, None)
    graph = delineate(own, RegionParams(kappa_sq=4e6, tau_h=None if has and name == "coast" else 6.0), o)
    at = own.select("region_id", F.col("sample_id").alias("point_id"), "x", "y")
    covered = _classes(graph, at).withColumn("method", F.lit("graph"))
    density = delineate_kde(own, PANELS[name][2], obstacles=o, kappa_len=2000.0, nx=24, ny=24)
    levels = density.grid.groupBy("region_id").agg(F.first("alpha").alias("alpha"), F.first("beta").alias("beta"))
    value = kde.interpolate(at, density.grid).join(levels, "region_id")
    dense = value.withColumn("class", F.when(F.col("c") >= F.col("beta"), "yolk").when(F.col("c") >= F.col("alpha"), "white").otherwise("outside")).select("region_id", "point_id", "class").withColumn("method", F.lit("density"))
    both = covered.unionByName(dense).groupBy("method").pivot("class", ["yolk", "white", "outside"]).count().fillna(0)
    of = graph.status.agg(F.count("*").alias("regions"), F.sum("holes").alias("holes"), F.round(F.avg(F.col("kept_samples") / F.col("n_points")), 6).alias("kept_share"), (F.sum("yolk_area2") / 2).alias("yolk_area"))
    both = both.join(of.withColumn("method", F.lit("graph")), "method", "left")
    return stored(both.select(F.lit(name).alias("workload"), "method", F.lit(has).alias("context"), "yolk", "white", "outside", "regions", "holes", "kept_share", "yolk_area"), "panel")


def compare_panels(spark: SparkSession, sf: str, name: str) -> DataFrame:
    """Intersection over union of the yolks of graph and density by region, over all regions and samples."""
    own = _panel_samples(spark, sf, name)
    density = delineate_kde(own, PANELS[name][2], nx=30, ny=30)
    graph = delineate(own)
    return compare(_classes(graph, density.grid), density.grid.select("region_id", "point_id", "class"))


def auto(samples: DataFrame) -> RegionResult:
    """Delineate with a filter factor from the spread of edge lengths (the largest of all regions)."""
    own = points.dedupe(points.clean(samples))
    tau = autoparam.tau_from_variance(spg.shortest_path_graph(own)).agg(F.max("tau").alias("t")).first().t or 3.0
    return delineate(own, RegionParams(tau=float(tau)))

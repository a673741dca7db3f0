"""Measures of results, as rows region_id, measure, value (or wider frames where the value has parts)."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window as W, functions as F

from vagueregion.functions import segments_cross
from vagueregion.graph import components
from vagueregion.kernels import planar, raster, soft, subdivision, tiles
from vagueregion.session import importable


def _long(df: DataFrame, *names: str) -> DataFrame:
    return df.select("region_id", F.explode(F.array(*[F.struct(F.lit(n).alias("measure"), F.col(n).cast("double").alias("value")) for n in names])).alias("m")).select("region_id", "m.measure", "m.value")


def coverage(classified: DataFrame) -> DataFrame:
    """Samples in each class by region and in total (grouping sets): region_id (null: all), class (null: all), n."""
    return classified.rollup("region_id", "class").agg(F.count("*").alias("n"))


def edge_counts(**graphs: DataFrame) -> DataFrame:
    """Edges of each named graph by region."""
    out = None
    for name, g in graphs.items():
        part = g.groupBy("region_id").agg(F.count("*").cast("double").alias("value")).select("region_id", F.lit(f"edges_{name}").alias("measure"), "value")
        out = part if out is None else out.unionByName(part)
    return out


def degree(edges: DataFrame) -> DataFrame:
    """Mean and largest degree by region."""
    ends = edges.select("region_id", F.explode(F.array("a", "b")).alias("v")).groupBy("region_id", "v").count()
    return _long(ends.groupBy("region_id").agg(F.avg("count").alias("degree_mean"), F.max("count").alias("degree_max")), "degree_mean", "degree_max")


def links_across(edges: DataFrame, samples: DataFrame, hole: DataFrame) -> DataFrame:
    """Edges that cross segments of a known void: region_id, n."""
    c = F.col
    p = samples.select("region_id", c("sample_id").alias("a"), c("x").alias("ax"), c("y").alias("ay"))
    q = samples.select("region_id", c("sample_id").alias("b"), c("x").alias("bx"), c("y").alias("by"))
    full = edges.join(p, ["region_id", "a"]).join(q, ["region_id", "b"]).join(hole.select("region_id", *[c(v).alias(f"o{v}") for v in ("x1", "y1", "x2", "y2")]), "region_id")
    hit = full.filter(segments_cross(c("ax"), c("ay"), c("bx"), c("by"), c("ox1"), c("oy1"), c("ox2"), c("oy2"))).select("region_id", "a", "b").distinct()
    return edges.select("region_id").distinct().join(hit.groupBy("region_id").agg(F.count("*").alias("n")), "region_id", "left").select("region_id", F.coalesce("n", F.lit(0).cast("bigint")).alias("n"))


def graph_links_across(samples: DataFrame, hole: DataFrame, kind: str = "spg") -> DataFrame:
    """``links_across`` of the shortest-path or the Gabriel graph (kind spg or gabriel) without the graph's other edges: region_id, n.

    One kernel a region, of any size; samples are points of their own, as the graphs need them.  A region of one sample has no edge and no row.
    """
    importable(samples.sparkSession)
    ties = {"spg": "keep", "gabriel": None}[kind]

    def run(key: tuple, own: pd.DataFrame, void: pd.DataFrame) -> pd.DataFrame:
        x, y = own.x.to_numpy(), own.y.to_numpy()
        o = soft.Obstacles(*[void[c].to_numpy() for c in ("x1", "y1", "x2", "y2")])
        n = [len(tiles.edges_across(x, y, o, ties))] if len(x) > 1 else []
        return pd.DataFrame({"region_id": np.full(len(n), key[0], np.int64), "n": np.array(n, np.int64)})

    both = samples.select("region_id", "x", "y").groupBy("region_id").cogroup(hole.select("region_id", "x1", "y1", "x2", "y2").groupBy("region_id"))
    return both.applyInPandas(run, "region_id bigint, n bigint")


def outlier_quality(truth: DataFrame, kept: DataFrame) -> DataFrame:
    """Precision, recall and F1 of removal against planted outliers (truth: region_id, sample_id, is_outlier; kept: region_id, sample_id)."""
    both = truth.join(kept.select("region_id", "sample_id").distinct().withColumn("kept", F.lit(True)), ["region_id", "sample_id"], "left")
    gone = F.col("kept").isNull()
    n = both.groupBy("region_id").agg(F.sum((gone & F.col("is_outlier")).cast("int")).alias("tp"), F.sum((gone & ~F.col("is_outlier")).cast("int")).alias("fp"), F.sum((~gone & F.col("is_outlier")).cast("int")).alias("fn"))
    share = lambda a, b: F.when(a + b > 0, a / (a + b)).otherwise(1.0)
    out = n.withColumn("precision", share(F.col("tp"), F.col("fp"))).withColumn("recall", share(F.col("tp"), F.col("fn")))
    return out.withColumn("f1", F.when(F.col("precision") + F.col("recall") > 0, 2 * F.col("precision") * F.col("recall") / (F.col("precision") + F.col("recall"))).otherwise(0.0))


def kept_share(samples: DataFrame, edges: DataFrame) -> DataFrame:
    """Share of samples that still have an edge, and whether the region collapsed (below one hundredth)."""
    n = samples.groupBy("region_id").agg(F.countDistinct("sample_id").alias("n"))
    m = edges.select("region_id", F.explode(F.array("a", "b")).alias("v")).groupBy("region_id").agg(F.countDistinct("v").alias("m"))
    out = n.join(m, "region_id", "left").withColumn("kept_share", F.coalesce("m", F.lit(0)) / F.col("n"))
    return out.select("region_id", "kept_share", (F.col("kept_share") < 0.01).alias("collapsed"))


def areas(faces: DataFrame) -> DataFrame:
    """Area of the kept faces and of holes by region."""
    kept = F.col("status").isin("kept", "rejoined")
    return faces.groupBy("region_id").agg((F.sum(F.when(kept, F.col("area2")).otherwise(0)) / 2).alias("yolk_area"), (F.sum(F.when(F.col("status").isin("hole", "small_part", "dropped_part"), F.col("area2")).otherwise(0)) / 2).alias("hole_area"), F.sum((F.col("status") == "hole").cast("int")).alias("holes"))


def parts(cells: DataFrame) -> DataFrame:
    """Connected parts of raster cells (sharing a side), for the yolk alone and with the white: region_id, yolk_parts, all_parts."""

    def count(df: DataFrame, name: str) -> DataFrame:
        own = df.select("region_id", "gx", "gy").withColumn("v", F.col("gx").cast("bigint") * 4_000_000_000 + F.col("gy"))
        links = None
        for i, j in ((1, 0), (0, 1)):
            step = own.select("region_id", (F.col("gx") + i).alias("gx"), (F.col("gy") + j).alias("gy"), F.col("v").alias("a")).join(own.withColumnRenamed("v", "b"), ["region_id", "gx", "gy"]).select("region_id", "a", "b")
            links = step if links is None else links.unionByName(step)
        label = components(links, keys=("region_id",))
        whole = own.join(label, ["region_id", "v"], "left").withColumn("component", F.coalesce("component", "v"))
        return whole.groupBy("region_id").agg(F.countDistinct("component").alias(name))

    return count(cells.filter("class = 'yolk'"), "yolk_parts").join(count(cells.filter("class <> 'outside'"), "all_parts"), "region_id", "full")


def parts_of_outlines(samples: DataFrame, tau_h: float, delta: float, size: float) -> DataFrame:
    """``parts`` of the raster of each region's shortest-path outline (strict ties, holes by the area rule), one kernel a region from its samples on.

    Neither edges nor cells are exchanged.  Regions must fit one task (``proximity.MAX_REGION``).
    """
    importable(samples.sparkSession)
    packed = samples.groupBy("region_id").agg(F.collect_list(F.struct("x", "y")).alias("p"))
    flat = packed.select("region_id", *[F.col(f"p.{c}").cast("array<bigint>").alias(c) for c in ("x", "y")])

    def count(x: np.ndarray, y: np.ndarray) -> tuple[int | None, int | None]:
        f = subdivision.trace(x, y, planar.shortest_path_graph(x, y, 2.0, "strict"))
        rim = subdivision.boundary(f, subdivision.plain_holes(f, tau_h) == "kept")
        ends = (x[f.tail[rim]], y[f.tail[rim]], x[f.head[rim]], y[f.head[rim]])
        yolk = raster.inner_cells(*ends, size)
        return raster.parts(yolk) or None, raster.parts(raster.distinct(np.concatenate([yolk, raster.near_cells(*ends, delta, size)]))) or None

    def run(batches):  # noqa: ANN001, ANN202
        for batch in batches:
            x, y = batch.column("x"), batch.column("y")
            n = [count(x[k].values.to_numpy(), y[k].values.to_numpy()) for k in range(batch.num_rows)]
            out = [pa.array([v[k] for v in n], pa.int64()) for k in (0, 1)]
            yield pa.RecordBatch.from_arrays([batch.column("region_id"), *out], names=["region_id", "yolk_parts", "all_parts"])

    return flat.mapInArrow(run, "region_id bigint, yolk_parts bigint, all_parts bigint").filter("all_parts is not null")


def hole_found(classified_centre: DataFrame) -> DataFrame:
    """Share of points of a known void that a result wrongly covers: region_id, yolk_share, white_share."""
    return classified_centre.groupBy("region_id").agg(F.avg((F.col("class") == "yolk").cast("double")).alias("yolk_share"), F.avg((F.col("class") == "white").cast("double")).alias("white_share"))


def overlap(first: DataFrame, second: DataFrame, on: tuple[str, ...] = ("region_id", "gx", "gy")) -> DataFrame:
    """Intersection over union of the yolk cells of two results by region."""
    a, b = first.filter("class = 'yolk'").select(*on).distinct(), second.filter("class = 'yolk'").select(*on).distinct()
    both = a.intersect(b).groupBy("region_id").agg(F.count("*").alias("i"))
    either = a.union(b).distinct().groupBy("region_id").agg(F.count("*").alias("u"))
    return either.join(both, "region_id", "left").select("region_id", (F.coalesce("i", F.lit(0)) / F.col("u")).alias("iou"))


def roughness(segments: DataFrame) -> DataFrame:
    """Mean absolute turning angle and perimeter squared by area of each region's rings."""
    w = W.partitionBy("region_id", "ring_id").orderBy("seq")
    whole = w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    c = F.col
    s = segments.withColumn("ax", (c("x2") - c("x1")).cast("double")).withColumn("ay", (c("y2") - c("y1")).cast("double"))
    s = s.withColumn("bx", F.coalesce(F.lead("ax").over(w), F.first("ax").over(whole))).withColumn("by", F.coalesce(F.lead("ay").over(w), F.first("ay").over(whole)))
    s = s.withColumn("turn", F.abs(F.atan2(c("ax") * c("by") - c("ay") * c("bx"), c("ax") * c("bx") + c("ay") * c("by"))))
    out = s.groupBy("region_id").agg(F.avg("turn").alias("mean_turn"), F.sum(F.sqrt(c("ax") * c("ax") + c("ay") * c("ay"))).alias("perimeter"), (F.sum(c("x1") * c("y2") - c("x2") * c("y1")) / 2).alias("area"), F.count("*").alias("vertices"))
    return out.withColumn("compactness", c("perimeter") * c("perimeter") / c("area"))


def outline_ratio(segments: DataFrame, samples: DataFrame, obstacles: DataFrame | None = None) -> DataFrame:
    """Outline edges by samples and obstacles together."""
    n = samples.groupBy("region_id").agg(F.count("*").alias("n"))
    e = segments.groupBy("region_id").agg(F.count("*").alias("edges"))
    out = e.join(n, "region_id")
    if obstacles is not None:
        out = out.join(obstacles.groupBy("region_id").agg(F.count("*").alias("m")), "region_id", "left")
    m = F.coalesce("m", F.lit(0)) if obstacles is not None else F.lit(0)
    return out.select("region_id", (F.col("edges") / (F.col("n") + m)).alias("ratio"))


def crispness(segments: DataFrame, obstacles: DataFrame, eps: float) -> DataFrame:
    """Share of boundary vertices within eps of an obstacle."""
    from vagueregion.functions import point_segment_distance

    o = obstacles.select("region_id", *[F.col(v).alias(f"o{v}") for v in ("x1", "y1", "x2", "y2")])
    d = point_segment_distance(F.col("x1"), F.col("y1"), F.col("ox1"), F.col("oy1"), F.col("ox2"), F.col("oy2"))
    near = segments.select("region_id", "x1", "y1").distinct().join(o, "region_id").groupBy("region_id", "x1", "y1").agg(F.min(d).alias("d"))
    return near.groupBy("region_id").agg(F.avg((F.col("d") <= eps).cast("double")).alias("crisp_share"))


def stretch(distances: DataFrame, samples: DataFrame) -> DataFrame:
    """Mean ratio of graph distance to straight distance over pairs (distances: region_id, u, v, d of unsquared lengths).

    Samples go to every task: there are far fewer than pairs, which are not exchanged then.
    """
    c = F.col
    p = samples.select("region_id", c("sample_id").alias("u"), c("x").alias("ux"), c("y").alias("uy"))
    q = samples.select("region_id", c("sample_id").alias("v"), c("x").alias("vx"), c("y").alias("vy"))
    straight = F.sqrt(((c("ux") - c("vx")) * (c("ux") - c("vx")) + (c("uy") - c("vy")) * (c("uy") - c("vy"))).cast("double"))
    return distances.filter("u < v").join(F.broadcast(p), ["region_id", "u"]).join(F.broadcast(q), ["region_id", "v"]).filter(straight > 0).groupBy("region_id").agg(F.avg(c("d") / straight).alias("stretch"))


def euler(traced: DataFrame, edges: DataFrame) -> DataFrame:
    """V - E + F of each region's plane graph (1 + its components when it is plane)."""
    f = traced.groupBy("region_id").agg(F.countDistinct("face").alias("f"))
    v = edges.select("region_id", F.explode(F.array("a", "b")).alias("v")).groupBy("region_id").agg(F.countDistinct("v").alias("v"))
    e = edges.groupBy("region_id").agg(F.count("*").alias("e"))
    return v.join(e, "region_id").join(f, "region_id").select("region_id", (F.col("v") - F.col("e") + F.col("f")).alias("euler"))

"""Distance to a region, and its egg-yolk, crisp and fuzzy readings."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, functions as F

from vagueregion.functions import point_segment_distance
from vagueregion.session import importable


def distance(points: DataFrame, boundary: DataFrame) -> DataFrame:
    """Points (region_id, point_id, x, y) with ``inside`` (crossing parity, exact) and ``dist`` (0 inside and on the boundary).

    A join on the region; a region has few boundary edges beside its samples.
    """
    seg = boundary.select("region_id", "x1", "y1", "x2", "y2")
    c = F.col
    up = (c("y1") > c("y")) != (c("y2") > c("y"))
    cross = (c("x2") - c("x1")) * (c("y") - c("y1")) - (c("x") - c("x1")) * (c("y2") - c("y1"))
    hit = up & (cross != 0) & ((cross > 0) == (c("y2") > c("y1")))
    near = points.join(seg, "region_id").groupBy("region_id", "point_id", "x", "y").agg((F.sum(hit.cast("int")) % 2 == 1).alias("inside"), F.min(point_segment_distance(c("x"), c("y"), c("x1"), c("y1"), c("x2"), c("y2"))).alias("rim"))
    return near.select("region_id", "point_id", "x", "y", "inside", F.when(F.col("inside"), 0.0).otherwise(F.col("rim")).alias("dist"))


def distance_tiled(points: DataFrame, boundary: DataFrame, reach: float) -> DataFrame:
    """The same up to ``reach`` (null beyond), by grid cells: for boundaries too long to meet every point."""
    seg = boundary.select("region_id", "x1", "y1", "x2", "y2")
    size = F.lit(float(reach))
    span = lambda a, b: F.sequence(F.floor((F.least(a, b) - reach) / size), F.floor((F.greatest(a, b) + reach) / size))
    spread = seg.withColumn("cx", F.explode(span(F.col("x1"), F.col("x2")))).withColumn("cy", F.explode(span(F.col("y1"), F.col("y2"))))
    at = points.withColumn("cx", F.floor(F.col("x") / size)).withColumn("cy", F.floor(F.col("y") / size))
    near = at.join(spread, ["region_id", "cx", "cy"]).groupBy("region_id", "point_id").agg(F.min(point_segment_distance(*[F.col(v) for v in ("x", "y", "x1", "y1", "x2", "y2")])).alias("rim"))
    # parity counts the edges to the right in the same row of cells: bins along y alone
    rows = seg.filter("y1 <> y2").withColumn("cy", F.explode(F.sequence(F.floor(F.least("y1", "y2") / size), F.floor(F.greatest("y1", "y2") / size))))
    c = F.col
    up = (c("y1") > c("y")) != (c("y2") > c("y"))
    cross = (c("x2") - c("x1")) * (c("y") - c("y1")) - (c("x") - c("x1")) * (c("y2") - c("y1"))
    parity = at.join(rows, ["region_id", "cy"]).filter(up & (cross != 0) & ((cross > 0) == (c("y2") > c("y1")))).groupBy("region_id", "point_id").count().select("region_id", "point_id", (F.col("count") % 2 == 1).alias("odd"))
    both = points.join(near, ["region_id", "point_id"], "left").join(parity, ["region_id", "point_id"], "left")
    inside = F.coalesce("odd", F.lit(False))
    return both.select("region_id", "point_id", "x", "y", inside.alias("inside"), F.when(inside, 0.0).when(F.col("rim") <= reach, F.col("rim")).alias("dist"))


def classify(measured: DataFrame, delta: float | Column) -> DataFrame:
    """yolk inside or on the boundary, white up to delta, else outside (also where dist is null: beyond reach)."""
    d = F.col("dist")
    return measured.withColumn("class", F.when(d == 0, "yolk").when(d <= delta, "white").otherwise("outside"))


def membership(measured: DataFrame, delta: float | Column) -> DataFrame:
    """Fuzzy membership: 1 inside, falling linearly to 0 at delta."""
    return measured.withColumn("membership", F.when(F.col("dist").isNull(), 0.0).otherwise(F.greatest(F.lit(0.0), 1 - F.col("dist") / delta)))


def represent(measured: DataFrame, kind: str, delta: float) -> DataFrame:
    """crisp (in or out), eggyolk (three classes) or fuzzy (membership)."""
    if kind == "crisp":
        return measured.withColumn("class", F.when(F.col("dist") == 0, "inside").otherwise("outside"))
    return classify(measured, delta) if kind == "eggyolk" else membership(measured, delta)


def contains(points: DataFrame, boundary: DataFrame, region_id: int) -> DataFrame:
    """Records inside the certain part of one region."""
    one = points.withColumn("region_id", F.lit(region_id).cast("bigint"))
    return distance(one, boundary.filter(F.col("region_id") == region_id)).filter("dist = 0")


def rasterize(boundary: DataFrame, delta: float, size: float) -> DataFrame:
    """Cells (centres) within delta of a boundary or inside it, with class: the form whose size depends on the outline alone.

    Cells near the boundary come from its segments; the inside is filled row by row between crossings.
    """
    s, c = F.lit(float(size)), F.col
    span = lambda a, b: F.sequence(F.floor((F.least(a, b) - delta) / s), F.floor((F.greatest(a, b) + delta) / s))
    near = boundary.withColumn("gx", F.explode(span(c("x1"), c("x2")))).withColumn("gy", F.explode(span(c("y1"), c("y2"))))
    mid = lambda g: (c(g) + 0.5) * s
    near = near.withColumn("d", point_segment_distance(mid("gx"), mid("gy"), c("x1"), c("y1"), c("x2"), c("y2"))).groupBy("region_id", "gx", "gy").agg(F.min("d").alias("d")).filter(c("d") <= delta)
    rows = boundary.filter("y1 <> y2").withColumn("gy", F.explode(F.sequence(F.floor(F.least("y1", "y2") / s), F.floor(F.greatest("y1", "y2") / s))))
    rows = rows.filter((c("y1") > mid("gy")) != (c("y2") > mid("gy"))).withColumn("at", c("x1") + (mid("gy") - c("y1")) * (c("x2") - c("x1")) / (c("y2") - c("y1")))
    runs = rows.groupBy("region_id", "gy").agg(F.sort_array(F.collect_list("at")).alias("xs"))
    ok = F.transform(F.sequence(F.lit(0), F.floor(F.size("xs") / 2).cast("int") - 1), lambda k: F.when(F.ceil(F.get("xs", k * 2) / s - 0.5) <= F.floor(F.get("xs", k * 2 + 1) / s - 0.5), F.sequence(F.ceil(F.get("xs", k * 2) / s - 0.5), F.floor(F.get("xs", k * 2 + 1) / s - 0.5))).otherwise(F.array().cast("array<bigint>")))
    inner = runs.select("region_id", F.explode(F.flatten(ok)).alias("gx"), "gy").withColumn("yolk", F.lit(True))
    both = near.join(inner, ["region_id", "gx", "gy"], "full")
    return both.select("region_id", "gx", "gy", F.when(F.col("yolk"), "yolk").otherwise("white").alias("class"))


def offset(rings: DataFrame, delta: float, arc_steps: int = 32) -> DataFrame:
    """Outline pieces of the Minkowski sum with a disk: for each boundary segment, its capsule as a closed ring.

    Their union with the polygon is the offset region; arcs are inscribed, off by at most delta * (1 - cos(pi / arc_steps)).
    """
    importable(rings.sparkSession)

    def run(frames):
        turn = np.linspace(0, math.pi, arc_steps // 2 + 1)
        for frame in frames:
            out = []
            for r in frame.itertuples(index=False):
                base = math.atan2(r.y2 - r.y1, r.x2 - r.x1)
                first, second = base + math.pi / 2 + turn, base - math.pi / 2 + turn
                out.append([{"x": float(r.x1 + delta * math.cos(a)), "y": float(r.y1 + delta * math.sin(a))} for a in first] + [{"x": float(r.x2 + delta * math.cos(a)), "y": float(r.y2 + delta * math.sin(a))} for a in second])
            yield pd.DataFrame({"region_id": frame.region_id, "ring_id": frame.ring_id, "seq": frame.seq, "ring": out})

    from .regions import segments

    return segments(rings).mapInPandas(run, "region_id bigint, ring_id bigint, seq int, ring array<struct<x:double,y:double>>")


def delta_by_face(traced: DataFrame, faces: DataFrame, bounds: DataFrame, scale: float) -> DataFrame:
    """Boundary edges with an offset of their own: ``scale`` times the square root of the kept face beside them."""
    own = traced.select("region_id", "tail", "head", "face").join(faces.select("region_id", "face", "area2"), ["region_id", "face"])
    return bounds.join(own, ["region_id", "tail", "head"]).withColumn("delta", scale * F.sqrt(F.abs(F.col("area2")) / 2))


def delta_by_density(samples: DataFrame, bounds: DataFrame, k: int, scale: float) -> DataFrame:
    """Boundary edges with an offset of ``scale`` times the k-th neighbour distance of their tail."""
    from .proximity import knn

    far = knn(samples, k).groupBy("region_id", F.col("a").alias("tail")).agg(F.sqrt(F.max("w").cast("double")).alias("d"))
    return bounds.join(far, ["region_id", "tail"]).withColumn("delta", scale * F.col("d")).drop("d")

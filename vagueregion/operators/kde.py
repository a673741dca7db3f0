"""Gaussian kernel density over samples, with and without soft obstacles, and its egg-yolk by two cuts."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, functions as F

from vagueregion.functions import gauss
from vagueregion.kernels import planar, soft
from vagueregion.session import importable


def density(locations: DataFrame, samples: DataFrame, r: float, norm: str = "printed", cutoff: float | None = None, weight: str | None = None) -> DataFrame:
    """Adds c, the density at each location (region_id, point_id, x, y).

    Without a cut-off every location meets every sample of its region; with one (in radii) they meet by grid cells, and c
    is low by at most the kernel's value there.  ``weight`` names a column of samples (such as mult) that counts them.
    """
    s = samples.select("region_id", F.col("x").alias("sx"), F.col("y").alias("sy"), (F.col(weight) if weight else F.lit(1)).alias("wt"))
    d = F.sqrt(((F.col("x") - F.col("sx")) * (F.col("x") - F.col("sx")) + (F.col("y") - F.col("sy")) * (F.col("y") - F.col("sy"))).cast("double"))
    n = s.groupBy("region_id").agg(F.sum("wt").alias("n"))
    if cutoff is None:
        near = locations.join(s, "region_id")
    else:
        size = F.lit(float(cutoff * r))
        offs = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)]))
        at = s.withColumn("o", offs).withColumn("cx", F.floor(F.col("sx") / size) + F.col("o.i")).withColumn("cy", F.floor(F.col("sy") / size) + F.col("o.j")).drop("o")
        near = locations.withColumn("cx", F.floor(F.col("x") / size)).withColumn("cy", F.floor(F.col("y") / size)).join(at, ["region_id", "cx", "cy"]).filter(d <= size)
    summed = near.groupBy("region_id", "point_id").agg(F.sum(gauss(d, r, norm) * F.col("wt")).alias("k"))
    return locations.join(summed, ["region_id", "point_id"], "left").join(n, "region_id").withColumn("c", F.coalesce(F.col("k") / F.col("n"), F.lit(0.0))).drop("k", "n")


def grid_nodes(samples: DataFrame, r: float, nx: int = 100, ny: int = 100, pad: float = 3.0) -> DataFrame:
    """A regular grid over each region's bounding box padded by ``pad`` radii: region_id, point_id, gx, gy, x, y, dx, dy."""
    box = samples.groupBy("region_id").agg((F.min("x") - pad * r).alias("x0"), (F.max("x") + pad * r).alias("x1"), (F.min("y") - pad * r).alias("y0"), (F.max("y") + pad * r).alias("y1"))
    step = box.withColumn("dx", (F.col("x1") - F.col("x0")) / (nx - 1)).withColumn("dy", (F.col("y1") - F.col("y0")) / (ny - 1))
    each = step.withColumn("gx", F.explode(F.sequence(F.lit(0), F.lit(nx - 1)))).withColumn("gy", F.explode(F.sequence(F.lit(0), F.lit(ny - 1))))
    return each.select("region_id", (F.col("gx") * ny + F.col("gy")).cast("bigint").alias("point_id"), "gx", "gy", (F.col("x0") + F.col("gx") * F.col("dx")).alias("x"), (F.col("y0") + F.col("gy") * F.col("dy")).alias("y"), "dx", "dy", "x0", "y0")


def grid(samples: DataFrame, r: float, nx: int = 100, ny: int = 100, pad: float = 3.0, cutoff: float | None = None) -> DataFrame:
    """The density on a regular grid."""
    return density(grid_nodes(samples, r, nx, ny, pad), samples, r, cutoff=cutoff)


def interpolate(points: DataFrame, field: DataFrame) -> DataFrame:
    """Bilinear value c of a grid at points (0 outside): region_id, point_id, x, y, c."""
    frame = field.groupBy("region_id").agg(F.first("x0").alias("x0"), F.first("y0").alias("y0"), F.first("dx").alias("dx"), F.first("dy").alias("dy"), F.max("gx").alias("mx"), F.max("gy").alias("my"))
    c = F.col
    at = points.join(frame, "region_id").withColumn("u", (c("x") - c("x0")) / c("dx")).withColumn("v", (c("y") - c("y0")) / c("dy"))
    at = at.withColumn("i", F.least(F.floor("u"), c("mx") - 1)).withColumn("j", F.least(F.floor("v"), c("my") - 1)).withColumn("fu", c("u") - c("i")).withColumn("fv", c("v") - c("j"))
    corner = F.explode(F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b")) for a in (0, 1) for b in (0, 1)]))
    four = at.withColumn("k", corner).withColumn("gx", (c("i") + c("k.a")).cast("int")).withColumn("gy", (c("j") + c("k.b")).cast("int"))
    share = F.when(c("k.a") == 1, c("fu")).otherwise(1 - c("fu")) * F.when(c("k.b") == 1, c("fv")).otherwise(1 - c("fv"))
    value = four.join(field.select("region_id", "gx", "gy", c("c").alias("node")), ["region_id", "gx", "gy"], "left")
    inside = (c("u") >= 0) & (c("v") >= 0) & (c("u") <= c("mx")) & (c("v") <= c("my"))
    return value.groupBy("region_id", "point_id", "x", "y").agg(F.sum(F.when(inside, share * F.coalesce("node", F.lit(0.0))).otherwise(0.0)).alias("c"))


def eggyolk(field: DataFrame, alpha: float, beta: float) -> DataFrame:
    """yolk where c is at least beta, white from alpha on, else outside."""
    if alpha > beta:
        raise ValueError("alpha must not exceed beta")
    return field.withColumn("class", F.when(F.col("c") >= beta, "yolk").when(F.col("c") >= alpha, "white").otherwise("outside"))


def cuts_by_share(at_samples: DataFrame, outer: float = 0.95, inner: float = 0.5) -> DataFrame:
    """Levels per region that cover these shares of its samples: region_id, alpha, beta."""
    return at_samples.groupBy("region_id").agg(F.percentile("c", 1 - outer).alias("alpha"), F.percentile("c", 1 - inner).alias("beta"))


def density_context(locations: DataFrame, samples: DataFrame, obstacles: DataFrame, r: float, kappa: float) -> DataFrame:
    """The density with the length of the best path plus kappa for each crossing in place of the distance; adds c."""
    importable(samples.sparkSession)
    tagged = locations.select("region_id", F.col("point_id").alias("id"), F.col("x").cast("double"), F.col("y").cast("double"), F.lit(0).alias("kind"))
    both = tagged.unionByName(samples.select("region_id", F.col("sample_id").alias("id"), F.col("x").cast("double"), F.col("y").cast("double"), F.lit(1).alias("kind")))

    def run(key: tuple, own: pd.DataFrame, segments: pd.DataFrame) -> pd.DataFrame:
        o = soft.Obstacles(*[segments[v].to_numpy(np.int64) for v in ("x1", "y1", "x2", "y2")], None if segments.kappa.isna().all() else segments.kappa.fillna(1.0).to_numpy(float))
        q, s = own[own.kind == 0], own[own.kind == 1]
        out = np.zeros(len(q))
        known = soft.frame(s.x.to_numpy(), s.y.to_numpy(), o) if len(o.x1) else None
        for lo in range(0, len(q), 512):
            part = q.iloc[lo : lo + 512]
            d = soft.additive_distances(part.x.to_numpy(), part.y.to_numpy(), s.x.to_numpy(), s.y.to_numpy(), o, kappa, known)
            out[lo : lo + 512] = (0.3989422804014327 / r * np.exp(-((d / r) ** 2) / 2)).sum(axis=1) / max(1, len(s))
        return pd.DataFrame({"region_id": np.full(len(q), key[0]), "point_id": q.id.to_numpy(), "c": out})

    priced = obstacles if "kappa" in obstacles.columns else obstacles.withColumn("kappa", F.lit(None).cast("double"))
    made = both.groupBy("region_id").cogroup(priced.select("region_id", "x1", "y1", "x2", "y2", "kappa").groupBy("region_id")).applyInPandas(run, "region_id bigint, point_id bigint, c double")
    return locations.join(made, ["region_id", "point_id"])


def mesh(samples: DataFrame, obstacles: DataFrame, r: float, nx: int = 20, ny: int = 20) -> DataFrame:
    """Triangles over the grid and the obstacles, with every obstacle a chain of triangle edges: region_id, tri, x0, y0, ... y2.

    Obstacles are split in halves until each piece is an edge of the Delaunay triangulation.
    """
    importable(samples.sparkSession)

    def run(key: tuple, own: pd.DataFrame, segments: pd.DataFrame) -> pd.DataFrame:
        pad = int(3 * r)
        gx, gy = np.meshgrid(np.linspace(own.x.min() - pad, own.x.max() + pad, nx).astype(np.int64), np.linspace(own.y.min() - pad, own.y.max() + pad, ny).astype(np.int64))
        points = {(int(a), int(b)) for a, b in zip(gx.ravel(), gy.ravel(), strict=True)}
        pieces = [((int(s.x1), int(s.y1)), (int(s.x2), int(s.y2))) for s in segments.itertuples() if (s.x1, s.y1) != (s.x2, s.y2)]
        for _ in range(24):
            points |= {p for s in pieces for p in s}
            at = sorted(points)
            index = {p: k for k, p in enumerate(at)}
            x, y = np.array([p[0] for p in at]), np.array([p[1] for p in at])
            faces, edges = planar.delaunay(x, y)
            have = set(map(tuple, edges.tolist()))
            split = []
            for a, b in pieces:
                i, j = sorted((index[a], index[b]))
                mid = ((a[0] + b[0]) // 2, (a[1] + b[1]) // 2)
                split += [(a, b)] if (i, j) in have or mid in (a, b) else [(a, mid), (mid, b)]
            if len(split) == len(pieces):
                break
            pieces = split
        frame = pd.DataFrame({"tri": np.arange(len(faces))})
        for k in range(3):
            frame[f"x{k}"], frame[f"y{k}"] = x[faces[:, k]], y[faces[:, k]]
        frame.insert(0, "region_id", np.full(len(frame), key[0]))
        return frame

    cols = ", ".join(f"x{k} bigint, y{k} bigint" for k in range(3))
    return samples.select("region_id", "x", "y").groupBy("region_id").cogroup(obstacles.select("region_id", "x1", "y1", "x2", "y2").groupBy("region_id")).applyInPandas(run, f"region_id bigint, tri bigint, {cols}")


def interpolate_mesh(points: DataFrame, triangles: DataFrame) -> DataFrame:
    """Barycentric value at points from triangles with corner values c0, c1, c2; points on shared edges take the lowest triangle."""
    c = F.col
    area = (c("x1") - c("x0")) * (c("y2") - c("y0")) - (c("x2") - c("x0")) * (c("y1") - c("y0"))
    a = (c("x1") - c("x")) * (c("y2") - c("y")) - (c("x2") - c("x")) * (c("y1") - c("y"))
    b = (c("x2") - c("x")) * (c("y0") - c("y")) - (c("x0") - c("x")) * (c("y2") - c("y"))
    u, v = a / area, b / area
    hit = points.join(triangles, "region_id").withColumn("u", u).withColumn("v", v).filter("u >= 0 and v >= 0 and u + v <= 1")
    return hit.groupBy("region_id", "point_id").agg(F.min_by(c("u") * c("c0") + c("v") * c("c1") + (1 - c("u") - c("v")) * c("c2"), "tri").alias("c"))


def contours(field: DataFrame, level: float) -> DataFrame:
    """Segments of the level line, cell by cell (marching squares, saddles parted by the mean): region_id, gx, gy, x1, y1, x2, y2."""
    c = F.col
    node = lambda i, j, n: field.select("region_id", (c("gx") - i).alias("gx"), (c("gy") - j).alias("gy"), c("c").alias(n))
    cell = field.select("region_id", "gx", "gy", "x", "y", "dx", "dy", c("c").alias("c00"))
    for i, j, n in ((1, 0, "c10"), (1, 1, "c11"), (0, 1, "c01")):
        cell = cell.join(node(i, j, n), ["region_id", "gx", "gy"])
    lv = F.lit(float(level))
    bit = lambda n, w: F.when(c(n) >= lv, w).otherwise(0)
    mean = (c("c00") + c("c10") + c("c11") + c("c01")) / 4
    cell = cell.withColumn("case", bit("c00", 1) + bit("c10", 2) + bit("c11", 4) + bit("c01", 8)).filter("case not in (0, 15)").withColumn("high", mean >= lv)
    cut = lambda a, b: (lv - c(a)) / (c(b) - c(a))
    side = {
        "S": F.struct((c("x") + cut("c00", "c10") * c("dx")).alias("x"), c("y").cast("double").alias("y")),
        "E": F.struct((c("x") + c("dx")).alias("x"), (c("y") + cut("c10", "c11") * c("dy")).alias("y")),
        "N": F.struct((c("x") + cut("c01", "c11") * c("dx")).alias("x"), (c("y") + c("dy")).alias("y")),
        "W": F.struct(c("x").cast("double").alias("x"), (c("y") + cut("c00", "c01") * c("dy")).alias("y")),
    }
    pair = lambda *names: F.array(*[F.struct(side[a].alias("p"), side[b].alias("q")) for a, b in names])
    #: Sides joined for each pattern of corners at or above the level (inside on the left).
    table = {1: (("S", "W"),), 2: (("E", "S"),), 3: (("E", "W"),), 4: (("N", "E"),), 6: (("N", "S"),), 7: (("N", "W"),), 8: (("W", "N"),), 9: (("S", "N"),), 11: (("E", "N"),), 12: (("W", "E"),), 13: (("S", "E"),), 14: (("W", "S"),)}
    lines = F.when((c("case") == 5) & c("high"), pair(("S", "E"), ("N", "W"))).when(c("case") == 5, pair(("S", "W"), ("N", "E"))).when((c("case") == 10) & c("high"), pair(("E", "N"), ("W", "S"))).when(c("case") == 10, pair(("E", "S"), ("W", "N")))
    for k, names in table.items():
        lines = lines.when(c("case") == k, pair(*names))
    return cell.select("region_id", "gx", "gy", F.explode(lines).alias("s")).select("region_id", "gx", "gy", c("s.p.x").alias("x1"), c("s.p.y").alias("y1"), c("s.q.x").alias("x2"), c("s.q.y").alias("y2"))

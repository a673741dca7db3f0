"""Polygon smoothing by corner cutting, as array functions on rings."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from vagueregion.functions import segments_cross


def chaikin(rings: DataFrame, rounds: int = 1) -> DataFrame:
    """Each round replaces a corner by the points a quarter and three quarters along its edges (ring: array of x, y)."""
    out = rings
    for _ in range(rounds):
        out = out.withColumn("ring", F.transform("ring", lambda p: F.struct(p["x"].cast("double").alias("x"), p["y"].cast("double").alias("y"))))
        out = out.withColumn("__after", F.concat(F.slice("ring", 2, F.greatest(F.size("ring") - 1, F.lit(0))), F.slice("ring", 1, 1)))
        mix = lambda p, q, a: F.struct((p["x"] * (1 - a) + q["x"] * a).alias("x"), (p["y"] * (1 - a) + q["y"] * a).alias("y"))
        out = out.withColumn("ring", F.flatten(F.zip_with("ring", "__after", lambda p, q: F.array(mix(p, q, 0.25), mix(p, q, 0.75))))).drop("__after")
    return out


def context_safe(rings: DataFrame, obstacles: DataFrame) -> DataFrame:
    """One round of corner cutting that leaves corners whose cut would cross an obstacle: region_id, ring_id, seq, x, y."""
    c = F.col
    n = F.size("ring")
    each = rings.select("region_id", "ring_id", "ring", F.posexplode("ring").alias("seq", "p"))
    q, r = F.get("ring", F.pmod(c("seq") + 1, n)), F.get("ring", F.pmod(c("seq") + n - 1, n))
    cut = each.select("region_id", "ring_id", "seq", c("p.x").alias("x"), c("p.y").alias("y"), (c("p.x") * 0.75 + r["x"] * 0.25).alias("x1"), (c("p.y") * 0.75 + r["y"] * 0.25).alias("y1"), (c("p.x") * 0.75 + q["x"] * 0.25).alias("x2"), (c("p.y") * 0.75 + q["y"] * 0.25).alias("y2"))
    o = obstacles.select("region_id", *[c(v).alias(f"o{v}") for v in ("x1", "y1", "x2", "y2")])
    hit = cut.join(o, "region_id").filter(segments_cross(c("x1"), c("y1"), c("x2"), c("y2"), c("ox1"), c("oy1"), c("ox2"), c("oy2"))).select("region_id", "ring_id", "seq").distinct().withColumn("held", F.lit(True))
    both = cut.join(hit, ["region_id", "ring_id", "seq"], "left")
    points = F.when(c("held"), F.array(F.struct(c("x").cast("double").alias("x"), c("y").cast("double").alias("y")))).otherwise(F.array(F.struct("x1", "y1").cast("struct<x:double,y:double>"), F.struct("x2", "y2").cast("struct<x:double,y:double>")))
    return both.select("region_id", "ring_id", "seq", F.posexplode(points).alias("part", "p")).select("region_id", "ring_id", (c("seq") * 2 + c("part")).alias("seq"), "p.x", "p.y")

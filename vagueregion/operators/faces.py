"""Faces of plane graphs by windows and pointer doubling: half-edges, labels, areas, dual, boundary.

A half-edge is named by the struct of its tail and head, a face by its lowest half-edge: any 64-bit ids will do.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window as W, functions as F

from vagueregion.session import stored


def name(tail: str, head: str) -> Column:
    """The name of a half-edge."""
    return F.struct(F.col(tail).alias("tail"), F.col(head).alias("head"))


def half_edges(edges: DataFrame, samples: DataFrame) -> DataFrame:
    """region_id, he, tail, head, tx, ty, hx, hy, next: the next half-edge along the face to the left."""
    p = samples.select("region_id", F.col("sample_id").alias("a"), F.col("x").alias("ax"), F.col("y").alias("ay"))
    q = samples.select("region_id", F.col("sample_id").alias("b"), F.col("x").alias("bx"), F.col("y").alias("by"))
    e = edges.select("region_id", "a", "b").join(p, ["region_id", "a"]).join(q, ["region_id", "b"])
    there = e.select("region_id", F.col("a").alias("tail"), F.col("b").alias("head"), F.col("ax").alias("tx"), F.col("ay").alias("ty"), F.col("bx").alias("hx"), F.col("by").alias("hy"))
    back = e.select("region_id", F.col("b").alias("tail"), F.col("a").alias("head"), F.col("bx").alias("tx"), F.col("by").alias("ty"), F.col("ax").alias("hx"), F.col("ay").alias("hy"))
    angle = F.atan2((F.col("hy") - F.col("ty")).cast("double"), (F.col("hx") - F.col("tx")).cast("double"))
    around = W.partitionBy("region_id", "tail").orderBy(angle)
    whole = around.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    # the neighbour before, in counter-clockwise order around the tail; the first follows the last
    turned = there.unionByName(back).withColumn("before", F.coalesce(F.lag("head").over(around), F.last("head").over(whole)))
    named = turned.withColumn("he", name("tail", "head"))
    # half-edge u->v goes on with v->w, w the neighbour of v before u
    onward = named.select("region_id", F.col("head").alias("u"), F.col("tail").alias("v"), "before").select("region_id", name("u", "v").alias("he"), name("v", "before").alias("next"))
    return named.drop("before").join(onward, ["region_id", "he"])


def trace(half: DataFrame, max_rounds: int = 48) -> DataFrame:
    """Half-edges with their face: the lowest name on the cycle, by pointer doubling."""
    state = stored(half.select("region_id", "he", F.least("he", "next").alias("label"), F.col("next").alias("jump")), "faces")
    for _ in range(max_rounds):
        far = state.select("region_id", F.col("he").alias("jump"), F.col("label").alias("label2"), F.col("jump").alias("jump2"))
        following = stored(state.join(far, ["region_id", "jump"]).select("region_id", "he", F.least("label", "label2").alias("label"), F.col("jump2").alias("jump"), (F.col("label2") < F.col("label")).alias("moved")), "faces")
        settled = following.filter("moved").isEmpty()
        state = following.drop("moved")
        if settled:
            return half.join(state.select("region_id", "he", F.col("label").alias("face")), ["region_id", "he"])
    raise RuntimeError("face tracing did not settle")


def areas(traced: DataFrame) -> DataFrame:
    """region_id, face, size (half-edges), area2 (twice the signed area), is_outer."""
    cross = F.col("tx") * F.col("hy") - F.col("hx") * F.col("ty")
    out = traced.groupBy("region_id", "face").agg(F.count("*").alias("size"), F.sum(cross).alias("area2"))
    return out.withColumn("is_outer", F.col("area2") <= 0)


def dual(traced: DataFrame, faces: DataFrame) -> DataFrame:
    """Pairs of bounded faces that share an edge: region_id, f, g (f < g)."""
    inner = faces.filter("not is_outer").select("region_id", "face")
    own = traced.join(inner, ["region_id", "face"], "left_semi").select("region_id", "he", "tail", "head", F.col("face").alias("f"))
    twin = own.select("region_id", name("head", "tail").alias("he"), F.col("f").alias("g"))
    return own.join(twin, ["region_id", "he"]).filter("f < g").select("region_id", "f", "g").distinct()


def boundary(traced: DataFrame, kept: DataFrame) -> DataFrame:
    """Directed boundary edges of the union of kept faces (region_id, face), inside on the left: region_id, tail, head, x1, y1, x2, y2."""
    own = traced.join(kept.select("region_id", "face"), ["region_id", "face"], "left_semi")
    twin = own.select("region_id", name("head", "tail").alias("he"))
    return own.join(twin, ["region_id", "he"], "left_anti").select("region_id", "tail", "head", F.col("tx").alias("x1"), F.col("ty").alias("y1"), F.col("hx").alias("x2"), F.col("hy").alias("y2"))


def fill(faces: DataFrame) -> DataFrame:
    """The faces of a region without holes: all bounded ones."""
    return faces.filter("not is_outer").select("region_id", "face", "area2")

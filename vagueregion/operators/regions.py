"""From filtered graphs to regions: faces with status, polygons with holes, one kernel a region."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, functions as F

from vagueregion.kernels import subdivision
from vagueregion.session import importable


def _graph(own: pd.DataFrame, points: pd.DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    points = points.sort_values("sample_id")
    ids = points.sample_id.to_numpy()
    edges = np.stack([np.searchsorted(ids, own.a), np.searchsorted(ids, own.b)], axis=1) if len(own) else np.zeros((0, 2), np.int64)
    return ids, points.x.to_numpy(), points.y.to_numpy(), edges


def _cogrouped(edges: DataFrame, samples: DataFrame, kernel, schema: str) -> DataFrame:
    importable(edges.sparkSession)

    def run(key: tuple, own: pd.DataFrame, points: pd.DataFrame) -> pd.DataFrame:
        out = kernel(*_graph(own, points))
        out.insert(0, "region_id", np.full(len(out), key[0], np.int64))
        return out

    return edges.select("region_id", "a", "b").groupBy("region_id").cogroup(samples.select("region_id", "sample_id", "x", "y").groupBy("region_id")).applyInPandas(run, schema)


def _status(f: subdivision.Faces, tau_h: float | None, min_faces: int, adjacency: str) -> np.ndarray:
    if tau_h and adjacency == "plain":
        return subdivision.plain_holes(f, tau_h)
    if tau_h and adjacency == "graph":
        return subdivision.graph_holes(f, tau_h, min_faces)
    return subdivision.holes(f, tau_h, min_faces, adjacency) if tau_h else np.where(f.bounded(), "kept", "outer").astype(object)


def face_status(edges: DataFrame, samples: DataFrame, tau_h: float | None, min_faces: int = 3, adjacency: str = "edge") -> DataFrame:
    """region_id, face (tail and head of its lowest half-edge), size, area2, status; without tau_h all bounded faces stay.

    ``adjacency`` says when faces hang together: by a shared edge, already by a vertex (then a ring that is one sample
    thin at places stays in one part), or along edges of the graph (then one that is an edge thin does, too); ``plain`` is
    the area rule alone, which lets parts fall asunder.
    """

    def kernel(ids: np.ndarray, x: np.ndarray, y: np.ndarray, e: np.ndarray) -> pd.DataFrame:
        f = subdivision.trace(x, y, e)
        order = np.lexsort((f.head, f.tail, f.face))  # ids ascend with their numbers
        lowest = order[np.searchsorted(f.face[order], np.arange(f.count))]
        return pd.DataFrame({"tail": ids[f.tail[lowest]], "head": ids[f.head[lowest]], "size": np.bincount(f.face, minlength=f.count), "area2": f.area2, "status": _status(f, tau_h, min_faces, adjacency)})

    made = _cogrouped(edges, samples, kernel, "region_id bigint, tail bigint, head bigint, size bigint, area2 bigint, status string")
    return made.select("region_id", F.struct("tail", "head").alias("face"), "size", "area2", "status")


def polygons(edges: DataFrame, samples: DataFrame, tau_h: float | None, min_faces: int = 3, adjacency: str = "edge") -> DataFrame:
    """region_id, ring_id, role (shell or hole), part (ring of the shell it belongs to), area2, ring (points in order)."""

    def kernel(ids: np.ndarray, x: np.ndarray, y: np.ndarray, e: np.ndarray) -> pd.DataFrame:
        f = subdivision.trace(x, y, e)
        found = subdivision.rings(f, np.isin(_status(f, tau_h, min_faces, adjacency), ["kept", "rejoined"]))
        area = [subdivision.ring_area2(x, y, r) for r in found]
        shells = sorted((k for k in range(len(found)) if area[k] > 0), key=lambda k: area[k])
        part = []
        for k, r in enumerate(found):
            holder = k
            if area[k] <= 0:
                mid = (np.array([x[r[0]] + x[r[1]]]) / 2, np.array([y[r[0]] + y[r[1]]]) / 2)
                for s in shells:
                    q = np.array(found[s])
                    z = np.roll(q, -1)
                    if subdivision.inside(*mid, x[q], y[q], x[z], y[z])[0] or set(r) <= set(found[s]):
                        holder = s
                        break
            part.append(holder)
        rows = [[{"x": int(x[v]), "y": int(y[v])} for v in r] for r in found]
        return pd.DataFrame({"ring_id": np.arange(len(found)), "role": ["shell" if a > 0 else "hole" for a in area], "part": part, "area2": area, "ring": rows}).astype({"ring_id": "int64"})

    return _cogrouped(edges, samples, kernel, "region_id bigint, ring_id bigint, role string, part bigint, area2 bigint, ring array<struct<x:bigint,y:bigint>>")


def segments(rings: DataFrame) -> DataFrame:
    """Boundary segments of polygon rings: region_id, ring_id, seq, x1, y1, x2, y2, role."""
    n = F.size("ring")
    each = rings.select("region_id", "ring_id", "role", "ring", F.posexplode("ring").alias("seq", "p"))
    after = F.get("ring", F.pmod(F.col("seq") + 1, n))
    return each.select("region_id", "ring_id", "seq", F.col("p.x").alias("x1"), F.col("p.y").alias("y1"), after["x"].alias("x2"), after["y"].alias("y2"), "role")


def as_wkt(rings: DataFrame) -> DataFrame:
    """One MULTIPOLYGON a region: region_id, wkt, coordinates (nested arrays for GeoJSON)."""
    closed = F.concat("ring", F.slice("ring", 1, 1))
    points = F.concat(F.lit("("), F.array_join(F.transform(closed, lambda p: F.concat_ws(" ", p["x"].cast("string"), p["y"].cast("string"))), ", "), F.lit(")"))
    by_part = rings.withColumn("text", points).groupBy("region_id", "part").agg(F.array_sort(F.collect_list(F.struct(F.when(F.col("role") == "shell", 0).otherwise(1).alias("o"), "ring_id", "text"))).alias("r"))
    one = F.concat(F.lit("("), F.array_join(F.transform("r", lambda r: r["text"]), ", "), F.lit(")"))
    parts = by_part.withColumn("text", one).groupBy("region_id").agg(F.array_sort(F.collect_list(F.struct("part", "text"))).alias("p"))
    return parts.select("region_id", F.concat(F.lit("MULTIPOLYGON ("), F.array_join(F.transform("p", lambda p: p["text"]), ", "), F.lit(")")).alias("wkt"))

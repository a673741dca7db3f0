"""The shortest-path graph: edges that are themselves a shortest path under |pq|**t.

``shortest_path_graph`` runs a kernel a region, or for a region of any size
several tasks that each decide a share of its edges.  ``budgeted_search``, in
relational form, decides each candidate edge by joins: both ends spread
over the candidate graph, each as far as half the edge's own weight and one
edge beyond; a meeting below the weight drops the edge, exhaustion keeps it.
The criterion isn't local, so nothing but exhaustion confirms an edge.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from vagueregion.kernels import planar, tiles
from vagueregion.session import importable, stored

from .proximity import EDGE, dealt, gabriel_shares, per_region

WEIGHTED = "region_id bigint, a bigint, b bigint, w double"


def shortest_path_graph(samples: DataFrame, t: float = 2.0, ties: str = "keep", strategy: str = "auto") -> DataFrame:
    """region_id, a, b, w with w the squared length (for t other than 2 its power).

    ``strategy``: kernel (one task a region), tiled (several tasks a region), or auto (tiled if any region exceeds a task's bound).
    """
    if strategy not in ("auto", "kernel", "tiled"):
        raise ValueError(f"unknown strategy {strategy}")
    if strategy == "auto":
        from .proximity import MAX_REGION

        most = samples.groupBy("region_id").count().agg(F.max("count").alias("n")).first().n or 0
        strategy = "tiled" if most > MAX_REGION and t == 2 else "kernel"
    if strategy == "tiled":
        if t != 2:
            raise ValueError("the tiled form has t = 2")
        return _by_shares(gabriel_shares(samples), ties)

    def kernel(ids: np.ndarray, x: np.ndarray, y: np.ndarray) -> pd.DataFrame:
        edges = planar.shortest_path_graph(x, y, t, ties)
        a, b = ids[edges[:, 0]], ids[edges[:, 1]]
        w = planar.squared(x, y, edges)
        return pd.DataFrame({"a": np.minimum(a, b), "b": np.maximum(a, b), "w": w if t == 2 or math.isinf(t) else w.astype(float) ** (t / 2)})

    return per_region(samples, kernel, EDGE if t == 2 or math.isinf(t) else WEIGHTED)


def _by_shares(shares: DataFrame, ties: str) -> DataFrame:
    """Shortest-path edges of Gabriel graphs (``gabriel_shares``): each task searches a region's whole graph from a share of its edges."""
    whole = stored(stored(shares, "spg-shares").groupBy("region_id").agg(F.max("n").alias("n"), F.collect_list(F.struct("a", "b", "w")).alias("e")), "spg-regions")
    flat = dealt(whole, F.col("n")).select("region_id", "part", "parts", *[F.flatten(f"e.{c}").alias(c) for c in ("a", "b", "w")])

    def run(batches):  # noqa: ANN001, ANN202
        for batch in batches:
            for k in range(batch.num_rows):
                a, b, w = (batch.column(c)[k].values.to_numpy() for c in ("a", "b", "w"))
                part, parts, region = (batch.column(c)[k].as_py() for c in ("part", "parts", "region_id"))
                ids, ends = np.unique(np.concatenate([a, b]), return_inverse=True)
                edges = np.stack(np.split(ends, 2), axis=1)
                near = tiles.Near(len(ids), edges, w)
                for lo in range(len(a) * part // parts, hi := len(a) * (part + 1) // parts, 50_000):
                    own = slice(lo, min(lo + 50_000, hi))
                    keep = tiles.shortest(near, edges[own], w[own], ties)
                    yield pa.RecordBatch.from_pydict({"region_id": np.full(int(keep.sum()), region, np.int64), "a": a[own][keep], "b": b[own][keep], "w": w[own][keep]})

    return flat.mapInArrow(run, EDGE)


def both_ways(edges: DataFrame) -> DataFrame:
    """Directed rows region_id, u, v, w of an undirected edge list."""
    return edges.select("region_id", F.col("a").alias("u"), F.col("b").alias("v"), "w").unionByName(edges.select("region_id", F.col("b").alias("u"), F.col("a").alias("v"), "w"))


#: Distances that one task of a closure finds.
DISTANCES_A_TASK = 4_000_000


def closure_joined(edges: DataFrame, bounded: bool = False) -> DataFrame:
    """All-pairs shortest distances (region_id, u, v, d) by a search from every vertex, several tasks a region.

    ``bounded`` stops a search at the dearest edge of its source: enough to decide the source's own edges.
    """
    importable(edges.sparkSession)
    kind = edges.schema["w"].dataType.simpleString()
    packed = edges.groupBy("region_id").agg(F.collect_list(F.struct("a", "b", "w")).alias("e"))
    m = F.size("e").cast("double")
    packed = stored(packed.withColumn("parts", F.greatest(F.lit(1.0), F.ceil(m * m / 4 / DISTANCES_A_TASK)).cast("int")), "closure-regions")
    tasks = packed.agg(F.sum("parts").alias("n")).first().n or 1
    dealt = packed.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).repartition(min(int(tasks), 4000), "region_id", "part")
    flat = dealt.select("region_id", "part", "parts", *[F.col(f"e.{c}").alias(c) for c in ("a", "b", "w")])

    def run(batches):  # noqa: ANN001, ANN202
        for batch in batches:
            for k in range(batch.num_rows):
                a, b, w = (batch.column(c)[k].values.to_numpy() for c in ("a", "b", "w"))
                part, parts, region = (batch.column(c)[k].as_py() for c in ("part", "parts", "region_id"))
                ids, ends = np.unique(np.concatenate([a, b]), return_inverse=True)
                near = planar.neighbours(len(ids), np.stack(np.split(ends, 2), axis=1), w)
                u, v, d = [], [], []
                for source in range(part, len(ids), parts):
                    found = planar.reached(near, source, max(e[1] for e in near[source]) if bounded else None)
                    found.pop(source)
                    u.append(np.full(len(found), source))
                    v.append(np.fromiter(found.keys(), np.int64, len(found)))
                    d.append(np.fromiter(found.values(), w.dtype, len(found)))
                    if sum(map(len, v)) > 200_000 or source + parts >= len(ids):
                        yield pa.RecordBatch.from_pydict({"region_id": np.full(sum(map(len, v)), region, np.int64), "u": ids[np.concatenate(u)], "v": ids[np.concatenate(v)], "d": np.concatenate(d)})
                        u, v, d = [], [], []

    return flat.mapInArrow(run, f"region_id bigint, u bigint, v bigint, d {kind}")


def by_closure(edges: DataFrame) -> DataFrame:
    """Candidate edges whose weight is their graph distance, by ``closure_joined``."""
    d = closure_joined(edges, bounded=True).select("region_id", F.col("u").alias("a"), F.col("v").alias("b"), "d").filter("a < b")
    return edges.join(d, ["region_id", "a", "b"]).filter(F.col("w") <= F.col("d")).select("region_id", "a", "b", "w")


def hop_witness(edges: DataFrame) -> DataFrame:
    """Candidates without a cheaper path of two edges: a cheap first drop before the search."""
    two = both_ways(edges)
    p = two.select("region_id", F.col("u").alias("a"), F.col("v").alias("m"), F.col("w").alias("w1"))
    q = two.select("region_id", F.col("u").alias("m"), F.col("v").alias("b"), F.col("w").alias("w2"))
    path = p.join(q, ["region_id", "m"]).filter("a < b").groupBy("region_id", "a", "b").agg(F.min(F.col("w1") + F.col("w2")).alias("d"))
    return edges.join(path, ["region_id", "a", "b"], "left").filter("d is null or w <= d").select("region_id", "a", "b", "w")


def budgeted_search(candidates: DataFrame, ties: str = "keep", max_rounds: int = 400) -> DataFrame:
    """Decide every candidate edge by searches from both of its ends within its own weight."""
    edges = stored(hop_witness(candidates), "search-edges")
    graph = both_ways(edges)
    over = (lambda d: d < F.col("w")) if ties == "keep" else (lambda d: d <= F.col("w"))
    key = ["region_id", "a", "b"]
    start = edges.select(*key, "w", F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("a").alias("node")), F.struct(F.lit(1).alias("side"), F.col("b").alias("node")))).alias("s"))
    reached = stored(start.select(*key, "w", "s.side", "s.node", F.lit(0).cast(edges.schema["w"].dataType).alias("d"), F.lit(True).alias("fresh")), "search")
    dropped = None
    for _ in range(max_rounds):
        front = reached.filter("fresh").alias("f")
        step = front.join(graph.withColumnsRenamed({"w": "step", "u": "node"}), ["region_id", "node"])
        own = ((F.col("node") == F.col("a")) & (F.col("v") == F.col("b"))) | ((F.col("node") == F.col("b")) & (F.col("v") == F.col("a")))
        # a side goes on while it is within half the budget; the edge that crosses the middle is its last
        moved = step.filter(~own & (F.col("d") * 2 <= F.col("w"))).select(*key, F.col("f.w").alias("w"), "side", F.col("v").alias("node"), (F.col("d") + F.col("step")).alias("d")).filter(over(F.col("d")))
        both = reached.withColumn("fresh", F.lit(False)).unionByName(moved.withColumn("fresh", F.lit(True)))
        # of a node's rows the lowest distance; it is fresh only if no older row is as low
        best = both.groupBy(*key, "w", "side", "node").agg(F.min(F.struct("d", "fresh")).alias("m")).select(*key, "w", "side", "node", "m.d", "m.fresh")
        best = stored(best, "search")
        meet = best.groupBy(*key, "w", "node").agg(F.sum("d").alias("d"), F.count("*").alias("sides")).filter((F.col("sides") == 2) & over(F.col("d"))).select(*key).distinct()
        meet = stored(meet, "search-met")
        dropped = meet if dropped is None else dropped.unionByName(meet)
        reached = best.join(meet, key, "left_anti")
        if reached.filter("fresh").isEmpty():
            return edges.join(dropped.distinct(), key, "left_anti")
        reached = stored(reached, "search")
    raise RuntimeError("the search did not settle")


#: Edges of a region up to which one task searches it from its roots.
MAX_EDGES = 1_000_000


def rooted(edges: DataFrame, roots: DataFrame) -> DataFrame:
    """Edges on shortest paths from given roots (region_id, node): directed towards the root's far side, ties kept.

    A search a region; a region of over MAX_EDGES edges relaxes by joins instead, round by round.
    """
    edges = stored(edges.select("region_id", "a", "b", "w"), "rooted-edges")
    size = edges.groupBy("region_id").count()
    large = [r.region_id for r in size.filter(F.col("count") > MAX_EDGES).select("region_id").collect()]
    if not large:
        return _rooted_kernel(edges, roots)
    here = F.col("region_id").isin(large)
    return _rooted_joined(edges.filter(here), roots.filter(here)).unionByName(_rooted_kernel(edges.filter(~here), roots.filter(~here)))


def _rooted_kernel(edges: DataFrame, roots: DataFrame) -> DataFrame:
    importable(edges.sparkSession)

    def run(key: tuple, frame: pd.DataFrame, starts: pd.DataFrame) -> pd.DataFrame:
        a, b, w = frame.a.to_numpy(), frame.b.to_numpy(), frame.w.to_numpy()
        ids, ends = np.unique(np.concatenate([a, b]), return_inverse=True)
        p, q = np.split(ends, 2)
        near = planar.neighbours(len(ids), np.stack([p, q], axis=1), w)
        keep = np.zeros(len(frame), bool)
        far = np.int64(-1) if np.issubdtype(w.dtype, np.integer) else np.inf
        for root in np.unique(starts.node.to_numpy()).tolist():
            at = int(np.searchsorted(ids, root))
            if at == len(ids) or ids[at] != root:
                continue
            d = np.full(len(ids), far, w.dtype)
            found = planar.reached(near, at)
            d[np.fromiter(found.keys(), np.int64, len(found))] = np.fromiter(found.values(), w.dtype, len(found))
            seen = np.isin(np.arange(len(ids)), np.fromiter(found.keys(), np.int64, len(found)))
            keep |= seen[p] & seen[q] & ((d[p] + w == d[q]) | (d[q] + w == d[p]))
        return frame.loc[keep, ["region_id", "a", "b", "w"]]

    kind = edges.schema["w"].dataType.simpleString()
    return edges.groupBy("region_id").cogroup(roots.groupBy("region_id")).applyInPandas(run, f"region_id bigint, a bigint, b bigint, w {kind}")


def _rooted_joined(edges: DataFrame, roots: DataFrame) -> DataFrame:
    graph = both_ways(edges)
    d = stored(roots.select("region_id", F.col("node").alias("root"), "node", F.lit(0).cast(edges.schema["w"].dataType).alias("d")), "rooted")
    while True:
        step = d.join(graph.withColumnRenamed("u", "node"), ["region_id", "node"]).select("region_id", "root", F.col("v").alias("node"), (F.col("d") + F.col("w")).alias("d"))
        following = stored(d.unionByName(step).groupBy("region_id", "root", "node").agg(F.min("d").alias("d")), "rooted")
        if following.join(d, ["region_id", "root", "node", "d"], "left_anti").isEmpty():
            break
        d = following
    far = d.select("region_id", "root", F.col("node").alias("u"), F.col("d").alias("du")).join(graph, ["region_id", "u"]).join(d.select("region_id", "root", F.col("node").alias("v"), F.col("d").alias("dv")), ["region_id", "root", "v"])
    return far.filter(F.col("du") + F.col("w") == F.col("dv")).select("region_id", F.least("u", "v").alias("a"), F.greatest("u", "v").alias("b"), "w").distinct()


def explain_dropped(candidates: DataFrame) -> DataFrame:
    """Candidate edges that are no shortest path, with the cheaper path: region_id, a, b, w, d, path (sample ids)."""

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        ids = np.unique(np.concatenate([frame.a, frame.b]))
        edges = np.stack([np.searchsorted(ids, frame.a), np.searchsorted(ids, frame.b)], axis=1)
        w = frame.w.to_numpy()
        near = planar.neighbours(len(ids), edges, w)
        rows = []
        for (p, q), own in zip(edges.tolist(), w.tolist(), strict=True):
            found = _path(near, p, q, own)
            if found:
                rows.append((key[0], int(ids[p]), int(ids[q]), own, found[0], [int(ids[v]) for v in found[1]]))
        return pd.DataFrame(rows, columns=["region_id", "a", "b", "w", "d", "path"])

    kind = candidates.schema["w"].dataType.simpleString()
    return candidates.select("region_id", "a", "b", "w").groupBy("region_id").applyInPandas(run, f"region_id bigint, a bigint, b bigint, w {kind}, d {kind}, path array<bigint>")


def _path(near: list[list[tuple[int, float]]], p: int, q: int, budget: float) -> tuple[float, list[int]] | None:
    import heapq

    best, back, heap = {p: 0}, {p: -1}, [(0, p)]
    while heap:
        d, v = heapq.heappop(heap)
        if v == q:
            path = [v]
            while back[path[-1]] >= 0:
                path.append(back[path[-1]])
            return (d, path[::-1]) if d < budget else None
        if d > best[v]:
            continue
        for u, w in near[v]:
            if d + w <= budget and d + w < best.get(u, math.inf):
                best[u], back[u] = d + w, v
                heapq.heappush(heap, (d + w, u))
    return None

"""Proximity graphs of many regions at once, and of one region of any size.

Grouped forms run one kernel a region (``applyInPandas``); joined forms are
plain joins on grid cells, tiled ones take several tasks a region.  All
give the same edges: region_id, a, b (a < b), w (squared length).
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window as W, functions as F

from vagueregion.functions import distance2, in_disk
from vagueregion.kernels import planar, tiles
from vagueregion.session import importable, stored

EDGE = "region_id bigint, a bigint, b bigint, w bigint"
#: Samples of a region up to which one task handles it.
MAX_REGION = 50_000


class RegionTooLarge(ValueError):
    """A region exceeds what one task may hold; use the tiled form."""


def per_region(samples: DataFrame, kernel: Callable[[np.ndarray, np.ndarray, np.ndarray], pd.DataFrame], schema: str, columns: tuple[str, ...] = ("sample_id", "x", "y"), limit: int = MAX_REGION) -> DataFrame:
    """Run a kernel on each region's columns (ordered by the first); its frame gets region_id put in front."""
    importable(samples.sparkSession)

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        if len(frame) > limit:
            raise RegionTooLarge(f"region {key[0]} has {len(frame)} rows; at most {limit} fit one task")
        frame = frame.sort_values(columns[0], kind="stable")
        out = kernel(*[frame[c].to_numpy() for c in columns])
        out.insert(0, "region_id", np.full(len(out), key[0]))
        return out

    return samples.select("region_id", *columns).groupBy("region_id").applyInPandas(run, schema)


def _frame(ids: np.ndarray, x: np.ndarray, y: np.ndarray, edges: np.ndarray) -> pd.DataFrame:
    a, b = ids[edges[:, 0]], ids[edges[:, 1]]
    return pd.DataFrame({"a": np.minimum(a, b), "b": np.maximum(a, b), "w": planar.squared(x, y, edges)})


def graph(samples: DataFrame, kind: str = "gabriel", **options: float) -> DataFrame:
    """gabriel, delaunay (with tied chords), beta (lune-based skeleton, option beta >= 1) or mst, one kernel a region.

    The Gabriel graph of regions of over MAX_REGION samples comes from several tasks a region (``gabriel_tiled``).
    """
    if kind == "gabriel":
        large = [r.region_id for r in samples.groupBy("region_id").count().filter(F.col("count") > MAX_REGION).select("region_id").collect()]
        if large:
            samples, here = stored(samples.select("region_id", "sample_id", "x", "y"), "gabriel-samples"), F.col("region_id").isin(large)
            return _graph(samples.filter(~here), kind, options).unionByName(gabriel_tiled(samples.filter(here)))
    return _graph(samples, kind, options)


def _graph(samples: DataFrame, kind: str, options: dict[str, float]) -> DataFrame:
    def kernel(ids: np.ndarray, x: np.ndarray, y: np.ndarray) -> pd.DataFrame:
        if kind == "gabriel":
            edges = planar.gabriel(x, y)
        elif kind == "delaunay":
            edges = planar.delaunay(x, y)[1]
        elif kind == "beta":
            edges = planar.gabriel(x, y)
            edges = edges[planar.lune_empty(x, y, edges, options.get("beta", 1.0))]
        elif kind == "mst":
            edges = planar.shortest_path_graph(x, y, np.inf)
        else:
            raise ValueError(f"unknown graph {kind}")
        return _frame(ids, x, y, edges)

    return per_region(samples, kernel, EDGE)


def delaunay_triangles(samples: DataFrame) -> DataFrame:
    """Triangles of one Delaunay triangulation a region, vertices ascending."""

    def kernel(ids: np.ndarray, x: np.ndarray, y: np.ndarray) -> pd.DataFrame:
        return pd.DataFrame(np.sort(ids[planar.delaunay(x, y)[0]], axis=1), columns=["v0", "v1", "v2"])

    return per_region(samples, kernel, "region_id bigint, v0 bigint, v1 bigint, v2 bigint")


def _ends(samples: DataFrame, name: str, *more: str) -> DataFrame:
    return samples.select("region_id", F.col("sample_id").alias(name), *[F.col(c).alias(f"{name}{c}") for c in ("x", "y", *more)])


#: Pairs of samples that one task of the complete graph makes.
PAIRS_A_TASK = 10_000_000


def complete_graph(samples: DataFrame) -> DataFrame:
    """All pairs of a region, however many: each row of an array of its samples meets the later ones, in several tasks a region.

    Rows are made where they are written, so nothing but the samples is exchanged.
    """
    n = F.size("p")
    packed = samples.groupBy("region_id").agg(F.array_sort(F.collect_list(F.struct("sample_id", "x", "y"))).alias("p"))
    packed = stored(packed.withColumn("parts", F.greatest(F.lit(1.0), F.ceil(n.cast("double") * n / 2 / PAIRS_A_TASK)).cast("int")), "complete")
    tasks = packed.agg(F.sum("parts").alias("n")).first().n or 1
    dealt = packed.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).repartition(min(int(tasks), 4000), "region_id", "part")
    flat = dealt.select("region_id", "part", "parts", *[F.col(f"p.{c}").cast("array<bigint>").alias(c) for c in ("sample_id", "x", "y")])
    importable(samples.sparkSession)

    def run(batches):  # noqa: ANN001, ANN202
        for batch in batches:
            for k in range(batch.num_rows):
                ids, x, y = (batch.column(c)[k].values.to_numpy() for c in ("sample_id", "x", "y"))
                step = max(1, 250_000 // max(1, len(ids)))
                part, parts, region = (batch.column(c)[k].as_py() for c in ("part", "parts", "region_id"))
                for lo in range(part * step, len(ids), parts * step):
                    hi = min(lo + step, len(ids))
                    i, j = np.triu_indices(hi - lo, 1, len(ids) - lo)
                    i, j = i + lo, j + lo
                    if len(i):
                        yield pa.RecordBatch.from_pydict({"region_id": np.full(len(i), region, np.int64), "a": ids[i], "b": ids[j], "w": (x[i] - x[j]) ** 2 + (y[i] - y[j]) ** 2})

    return flat.mapInArrow(run, EDGE)


def gabriel_joined(samples: DataFrame) -> DataFrame:
    """The Gabriel graph as an anti-join on witnesses, in relational form.

    A pair whose disk holds a sample is no edge, so the pairs that meet the witnesses are those left by sectors alone
    (``sector_neighbours``, which loses none).  Witnesses are first the sector neighbours of a pair's ends, then the samples
    in the cells that a pair's disk touches.
    """
    c = F.col
    found = sector_neighbours(samples)
    first = c("p") < c("q")
    turned = lambda u, v, n: F.when(first, c(u)).otherwise(c(v)).alias(n)
    listed = found.select("region_id", turned("p", "q", "a"), turned("q", "p", "b"), turned("px", "qx", "ax"), turned("py", "qy", "ay"), turned("qx", "px", "bx"), turned("qy", "py", "by"))
    pairs = listed.groupBy(listed.columns).count().filter("count = 2").drop("count")
    near = found.select(c("region_id").alias("rr"), "p", c("qx").alias("rx"), c("qy").alias("ry"))
    inside = in_disk(c("ax"), c("ay"), c("bx"), c("by"), c("rx"), c("ry"))
    for end in ("a", "b"):
        pairs = pairs.join(near.hint("merge"), (c("region_id") == c("rr")) & (c(end) == c("p")) & inside, "left_anti")
    return _without_witness(stored(pairs, "gabriel-left"), samples, 4).select("region_id", "a", "b", distance2(c("ax"), c("ay"), c("bx"), c("by")).alias("w"))


def threshold_graph(samples: DataFrame, max_len: float) -> DataFrame:
    """Pairs at most ``max_len`` apart: an equi-join on grid cells of that size and their neighbours."""
    at = samples.withColumn("cx", F.floor(F.col("x") / F.lit(float(max_len)))).withColumn("cy", F.floor(F.col("y") / F.lit(float(max_len))))
    near = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)]))
    p = at.select("region_id", "cx", "cy", F.col("sample_id").alias("a"), F.col("x").alias("ax"), F.col("y").alias("ay"))
    q = at.withColumn("o", near).select("region_id", (F.col("cx") + F.col("o.i")).alias("cx"), (F.col("cy") + F.col("o.j")).alias("cy"), F.col("sample_id").alias("b"), F.col("x").alias("bx"), F.col("y").alias("by"))
    w = distance2(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by"))
    return p.join(q, ["region_id", "cx", "cy"]).filter(F.col("a") < F.col("b")).select("region_id", "a", "b", w.alias("w")).filter(F.col("w") <= F.lit(int(max_len * max_len)))


def knn(samples: DataFrame, k: int) -> DataFrame:
    """The k nearest of each sample (ties by id) as directed rows region_id, a, b, w, rank; rings of grid cells until k are sure.

    A cell side is set so that a cell holds about k samples; a sample is done when k candidates lie within the distance
    that its scanned rings cover.  Only the rest goes on to twice the rings.
    """
    at = stored(_cells(samples, k), "knn-cells")
    q = at.select("region_id", "cx", "cy", F.col("sample_id").alias("b"), F.col("x").alias("bx"), F.col("y").alias("by"))
    todo, done, rings = at, None, 1
    while True:
        span = F.sequence(F.lit(-rings), F.lit(rings))
        p = todo.withColumn("i", F.explode(span)).withColumn("j", F.explode(span))
        p = p.select("region_id", (F.col("cx") + F.col("i")).alias("cx"), (F.col("cy") + F.col("j")).alias("cy"), F.col("sample_id").alias("a"), F.col("x").alias("ax"), F.col("y").alias("ay"), "s", "n", "side")
        w = distance2(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by"))
        ranked = p.join(q, ["region_id", "cx", "cy"]).filter("a <> b").withColumn("w", w).withColumn("rank", F.row_number().over(W.partitionBy("region_id", "a").orderBy("w", "b"))).filter(F.col("rank") <= k)
        covered = rings * F.col("s")
        sure = (F.col("w") < covered * covered) | (covered > F.col("side"))
        full = ranked.withColumn("ok", F.sum(F.when(sure, 1).otherwise(0)).over(W.partitionBy("region_id", "a")) >= F.least(F.lit(k), F.col("n") - 1))
        full = stored(full, "knn-ring")
        now = full.filter("ok").select("region_id", "a", "b", "w", "rank")
        done = now if done is None else done.unionByName(now)
        left = todo.join(now.select("region_id", F.col("a").alias("sample_id")).distinct(), ["region_id", "sample_id"], "left_anti").filter("n > 1")
        todo = stored(left, "knn-left")
        if todo.isEmpty():
            return done
        rings *= 2


#: Samples of a region that one task handles; regions of more get a number of tasks that grows with the root, as each takes a copy of the region.
SAMPLES_A_TASK = 30_000


def dealt(packed: DataFrame, n: Column) -> DataFrame:
    """Rows of regions of n samples, one for each of their tasks (part of parts)."""
    share = n.cast("double") / SAMPLES_A_TASK
    packed = packed.withColumn("parts", F.greatest(F.lit(1.0), F.ceil(F.when(share > 1, 2 * F.sqrt(share)).otherwise(1))).cast("int"))
    tasks = packed.agg(F.sum("parts").alias("n")).first().n or 1
    return packed.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).repartition(min(int(tasks), 4000), "region_id", "part")


def gabriel_shares(samples: DataFrame) -> DataFrame:
    """The Gabriel graph as rows region_id, n (samples of the region) and arrays a, b, w, one row a task."""
    importable(samples.sparkSession)
    packed = samples.groupBy("region_id").agg(F.array_sort(F.collect_list(F.struct("sample_id", "x", "y"))).alias("p"))
    packed = stored(packed.select("region_id", *[F.col(f"p.{c}").cast("array<bigint>").alias(c) for c in ("sample_id", "x", "y")]), "gabriel-regions")
    flat = dealt(packed, F.size("sample_id")).select("region_id", "part", "parts", "sample_id", "x", "y")

    def run(batches):  # noqa: ANN001, ANN202
        for batch in batches:
            for k in range(batch.num_rows):
                ids, x, y = (batch.column(c)[k].values.to_numpy() for c in ("sample_id", "x", "y"))
                part, parts, region = (batch.column(c)[k].as_py() for c in ("part", "parts", "region_id"))
                e = np.concatenate([np.zeros((0, 2), np.int64), *tiles.Gabriel(x, y).edges(part, parts)])
                out = [pa.array([v], pa.list_(pa.int64())) for v in (ids[e[:, 0]], ids[e[:, 1]], planar.squared(x, y, e))]
                yield pa.RecordBatch.from_arrays([pa.array([region], pa.int64()), pa.array([len(ids)], pa.int64()), *out], names=["region_id", "n", "a", "b", "w"])

    return flat.mapInArrow(run, "region_id bigint, n bigint, a array<bigint>, b array<bigint>, w array<bigint>")


def gabriel_tiled(samples: DataFrame) -> DataFrame:
    """The Gabriel graph of regions of any size, several tasks a region (``kernels.tiles``)."""
    return gabriel_shares(samples).select("region_id", F.explode(F.arrays_zip("a", "b", "w")).alias("e")).select("region_id", "e.a", "e.b", "e.w")


def _without_witness(pairs: DataFrame, samples: DataFrame, per_cell: int) -> DataFrame:
    """Pairs whose open disk holds no sample: an anti-join on the grid cells that the disk may touch."""
    c = F.col
    q = stored(_cells(samples, per_cell), "witness-cells")
    size = q.select("region_id", "s").distinct()
    reach = F.sqrt(distance2(c("ax"), c("ay"), c("bx"), c("by")).cast("double")) / 2
    span = lambda u, v: F.sequence(F.floor(((c(u) + c(v)) / 2 - reach) / c("s")), F.floor(((c(u) + c(v)) / 2 + reach) / c("s")))
    asked = pairs.join(size, "region_id").withColumn("cx", F.explode(span("ax", "bx"))).withColumn("cy", F.explode(span("ay", "by")))
    witness = q.select(c("region_id").alias("rr"), c("cx").alias("rcx"), c("cy").alias("rcy"), c("x").alias("rx"), c("y").alias("ry"))
    here = (c("region_id") == c("rr")) & (c("cx") == c("rcx")) & (c("cy") == c("rcy"))
    # what explode makes is never broadcast: its size is not known before it is made
    hit = asked.hint("merge").join(witness, here & in_disk(c("ax"), c("ay"), c("bx"), c("by"), c("rx"), c("ry")), "left_semi")
    return pairs.join(hit.select("region_id", "a", "b").distinct().hint("merge"), ["region_id", "a", "b"], "left_anti")


def _cells(samples: DataFrame, per_cell: int) -> DataFrame:
    """Samples with the grid cell (cx, cy) of side s that they lie in; a cell holds about ``per_cell`` of its region."""
    stats = samples.groupBy("region_id").agg(F.count("*").alias("n"), F.greatest(F.max("x") - F.min("x"), F.max("y") - F.min("y"), F.lit(1)).alias("side"))
    sized = samples.join(stats, "region_id").withColumn("s", F.greatest(F.lit(1.0), F.col("side") / F.sqrt(F.greatest(F.lit(1.0), F.col("n") / per_cell))))
    return sized.withColumn("cx", F.floor(F.col("x") / F.col("s"))).withColumn("cy", F.floor(F.col("y") / F.col("s"))).select("region_id", "sample_id", "x", "y", "n", "s", "side", "cx", "cy")


def _sector(dx: Column, dy: Column) -> Column:
    """One of eight sectors of 45 degrees, by signs and order of the differences (exact)."""
    flip = F.when(F.abs(dy) > F.abs(dx), 4).otherwise(0)
    return flip + F.when(dx < 0, 2).otherwise(0) + F.when(dy < 0, 1).otherwise(0)


def _sector_meets(k: Column, low: tuple[Column, Column], high: tuple[Column, Column]) -> Column:
    """Whether a box of differences (lowest and highest dx, dy) may hold one of sector k."""
    least = [F.when(v > 0, v).when(u < 0, -u).otherwise(0) for v, u in ((low[0], high[0]), (low[1], high[1]))]
    most = [F.greatest(F.abs(u), F.abs(v)) for u, v in zip(low, high, strict=True)]
    side = lambda bit, u, v: F.when(k.bitwiseAND(bit) > 0, u < 0).otherwise(v >= 0)
    return F.when(k >= 4, most[1] > least[0]).otherwise(most[0] >= least[1]) & side(2, low[0], high[0]) & side(1, low[1], high[1])


#: A sample looks for sector neighbours this many grid cells far, on one grid after the other.
RINGS = 2


def sector_neighbours(samples: DataFrame, per_cell: int = 1) -> DataFrame:
    """For each sample p and each of eight sectors: all samples q up to sqrt(2) times the nearest one's distance (p, px, py, q, qx, qy).

    A sector is settled when the cells looked at cover its reach, or the whole region.  Samples with sectors that are not
    go on to a grid of cells twice as wide, and there to the cells alone that such a sector meets: nobody looks at more than
    a fixed number of cells a grid, however far its neighbours are.
    """
    c = F.col
    cells = stored(_cells(samples, per_cell), "sector-cells")
    todo = cells.withColumn("open", F.sequence(F.lit(0), F.lit(7)))
    done, level = None, 0
    while True:
        s = c("s") * float(2**level)
        span = F.explode(F.sequence(F.lit(-RINGS), F.lit(RINGS)))
        p = todo.select("region_id", c("sample_id").alias("p"), c("x").alias("px"), c("y").alias("py"), "s", "side", "open", F.shiftright("cx", level).alias("ix"), F.shiftright("cy", level).alias("iy"))
        p = p.withColumn("i", span).withColumn("j", span).withColumn("cx", c("ix") + c("i")).withColumn("cy", c("iy") + c("j")).drop("i", "j", "ix", "iy")
        if level:  # a coordinate unit more on every side, for rounding
            low = (c("cx") * s - c("px") - 1, c("cy") * s - c("py") - 1)
            high = ((c("cx") + 1) * s - c("px") + 1, (c("cy") + 1) * s - c("py") + 1)
            p = p.withColumn("open", F.filter("open", lambda k: _sector_meets(k, low, high))).filter(F.size("open") > 0)
        q = cells.select("region_id", F.shiftright("cx", level).alias("cx"), F.shiftright("cy", level).alias("cy"), c("sample_id").alias("q"), c("x").alias("qx"), c("y").alias("qy"))
        # what explode makes is never broadcast: its size is not known before it is made
        seen = p.hint("merge").join(q, ["region_id", "cx", "cy"]).filter("p <> q").withColumn("sector", _sector(c("qx") - c("px"), c("qy") - c("py"))).filter(F.array_contains("open", c("sector")))
        seen = seen.withColumn("d", distance2(c("px"), c("py"), c("qx"), c("qy")))
        seen = seen.withColumn("least", F.min("d").over(W.partitionBy("region_id", "p", "sector"))).filter("d <= 2 * least")
        covered = float(RINGS) * s
        whole = covered > c("side")
        now = stored(seen.filter(whole | (2 * c("least") < covered * covered)).select("region_id", "p", "px", "py", "sector", "q", "qx", "qy"), "sector-ring")
        done = now if done is None else done.unionByName(now)
        settled = now.groupBy("region_id", c("p").alias("sample_id")).agg(F.collect_set("sector").alias("shut"))
        left = todo.filter(~whole).join(settled.hint("merge"), ["region_id", "sample_id"], "left").withColumn("open", F.array_except("open", F.coalesce("shut", F.array().cast("array<int>"))))
        todo = stored(left.filter(F.size("open") > 0).drop("shut"), "sector-left")
        if todo.isEmpty():
            return done.drop("sector")
        level += 1

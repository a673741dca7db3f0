"""Outlier filters on edge lengths, leaf stripping, and the guards around them."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window as W, functions as F

from vagueregion.kernels import outliers
from vagueregion.session import importable, stored


def length(w: str = "w") -> Column:
    """Euclidean length from a squared one."""
    return F.sqrt(F.col(w).cast("double"))


def dynamic_mean(rows: DataFrame, tau: float, value: Column | None = None, order: tuple[str, ...] = ("a", "b"), flag: bool = False) -> DataFrame:
    """Keep the largest set of a region whose values are at most tau times their own mean.

    The set is a prefix of the ascending order, so one window does it: one task a region.  Whole numbers are compared exactly.
    """
    if tau <= 1:
        raise ValueError("tau must be above 1")
    value = length() if value is None else value
    w = W.partitionBy("region_id").orderBy("__v", *order).rowsBetween(W.unboundedPreceding, 0)
    ranked = rows.withColumn("__v", value).withColumn("__k", F.count("*").over(w)).withColumn("__s", F.sum("__v").over(w))
    ok = F.col("__v") * F.col("__k") <= F.lit(tau) * F.col("__s")
    last = F.max(F.when(ok, F.col("__k"))).over(W.partitionBy("region_id"))
    out = ranked.withColumn("keep", F.col("__k") <= last).drop("__v", "__k", "__s")
    return out if flag else out.filter("keep").drop("keep")


def dynamic_mean_rounds(rows: DataFrame, tau: float, value: Column | None = None, max_rounds: int = 200) -> DataFrame:
    """The same set by threshold descent: aggregates alone, for regions that no task could sort.

    From no bound at all, the bound falls to tau times the mean of what it admits until nothing more goes.
    """
    if tau <= 1:
        raise ValueError("tau must be above 1")
    live = rows.withColumn("__v", length() if value is None else value)
    bound = stored(live.groupBy("region_id").agg((F.avg("__v") * tau).alias("bound"), F.count("*").alias("n")), "mean-bound")
    for _ in range(max_rounds):
        inside = live.join(bound.select("region_id", "bound"), "region_id").filter(F.col("__v") <= F.col("bound"))
        following = stored(inside.groupBy("region_id").agg((F.avg("__v") * tau).alias("bound"), F.count("*").alias("n")), "mean-bound")
        if following.join(bound, ["region_id", "n"], "left_anti").isEmpty():
            return inside.drop("__v", "bound")
        bound = following
    raise RuntimeError("the descent did not settle")


def static_mean(edges: DataFrame, tau: float) -> DataFrame:
    """One pass against the mean of all edges of the region."""
    mean = F.avg("__v").over(W.partitionBy("region_id"))
    return edges.withColumn("__v", length()).withColumn("__m", mean).filter(F.col("__v") <= tau * F.col("__m")).drop("__v", "__m")


def connected_mean(edges: DataFrame, samples: DataFrame, tau: float, min_samples: int) -> DataFrame:
    """The dynamic mean filter that keeps each region connected, giving up parts of fewer than ``min_samples`` samples."""
    if tau <= 1:
        raise ValueError("tau must be above 1")
    importable(edges.sparkSession)
    mult = F.col("mult") if "mult" in samples.columns else F.lit(1)

    def run(key: tuple, own: pd.DataFrame, points: pd.DataFrame) -> pd.DataFrame:
        if not len(own):
            return own
        ids = np.unique(np.concatenate([own.a, own.b]))
        weight = dict(zip(points.sample_id, points.mult, strict=True))
        index = np.stack([np.searchsorted(ids, own.a), np.searchsorted(ids, own.b)], axis=1)
        keep, _ = outliers.connected_mean(len(ids), index, np.sqrt(own.w.to_numpy(float)), np.array([weight.get(i, 1) for i in ids]), tau, min_samples)
        return own[keep]

    points = samples.select("region_id", "sample_id", mult.cast("bigint").alias("mult"))
    kind = edges.select("region_id", "a", "b", "w")
    return kind.groupBy("region_id").cogroup(points.groupBy("region_id")).applyInPandas(run, kind.schema)


def strip_leaves(edges: DataFrame, max_rounds: int = 10_000) -> DataFrame:
    """Edges left when all with an end of degree one go, again and again: the 2-core, by joins."""
    state = edges
    for _ in range(max_rounds):
        ends = state.select("region_id", F.col("a").alias("v")).unionByName(state.select("region_id", F.col("b").alias("v")))
        loose = ends.groupBy("region_id", "v").count().filter("count = 1").select("region_id", "v")
        left = state.join(loose.withColumnRenamed("v", "a"), ["region_id", "a"], "left_anti").join(loose.withColumnRenamed("v", "b"), ["region_id", "b"], "left_anti")
        left = stored(left.select(*edges.columns), "leaves")
        if loose.isEmpty():
            return left
        state = left
    raise RuntimeError("leaf stripping did not settle")


def two_core(edges: DataFrame) -> DataFrame:
    """The same by one kernel a region."""
    importable(edges.sparkSession)

    def run(key: tuple, own: pd.DataFrame) -> pd.DataFrame:
        ids = np.unique(np.concatenate([own.a, own.b]))
        return own[outliers.two_core(len(ids), np.stack([np.searchsorted(ids, own.a), np.searchsorted(ids, own.b)], axis=1))]

    return edges.groupBy("region_id").applyInPandas(run, edges.schema)


def with_min_share(edges: DataFrame, samples: DataFrame, tau: float, min_samples: int, share: float = 0.5, ladder: tuple[float, ...] = (1.0, 1.25, 1.5, 2.0, 3.0, 5.0)) -> DataFrame:
    """The connected filter at the lowest step of a ladder of tau that keeps this share of each region's samples; adds tau."""
    todo, out = edges, None
    total = samples.groupBy("region_id").agg(F.countDistinct("sample_id").alias("n"))
    for k, step in enumerate(ladder):
        kept = stored(connected_mean(todo, samples, tau * step, min_samples), "share-try")
        ends = kept.select("region_id", F.explode(F.array("a", "b")).alias("v")).groupBy("region_id").agg(F.countDistinct("v").alias("m"))
        good = total.join(ends, "region_id").filter(F.col("m") >= share * F.col("n")).select("region_id")
        if k == len(ladder) - 1:
            good = todo.select("region_id").distinct()
        now = kept.join(good, "region_id", "left_semi").withColumn("tau", F.lit(tau * step))
        out = now if out is None else out.unionByName(now)
        todo = todo.join(good, "region_id", "left_anti")
    return out


_FILTERS: dict[str, Callable[..., DataFrame]] = {"dynamic_mean": dynamic_mean, "static_mean": static_mean, "connected_mean": connected_mean, "strip_leaves": strip_leaves}


def register(name: str, function: Callable[..., DataFrame]) -> None:
    """Make a filter of one's own available by name."""
    _FILTERS[name] = function


def by_name(name: str) -> Callable[..., DataFrame]:
    return _FILTERS[name]


def coarse_knn_distance(samples: DataFrame, k: int, factor: float) -> DataFrame:
    """A coarse filter before any graph: samples whose k-th neighbour is at most ``factor`` times as far as their region's mean."""
    from .proximity import knn

    far = knn(samples, k).groupBy("region_id", F.col("a").alias("sample_id")).agg(F.max(length()).alias("__d"))
    mean = F.avg("__d").over(W.partitionBy("region_id"))
    ok = far.withColumn("__m", mean).filter(F.col("__d") <= factor * F.col("__m")).select("region_id", "sample_id")
    return samples.join(ok, ["region_id", "sample_id"], "left_semi")

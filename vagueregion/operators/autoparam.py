"""Parameters from the data, and sweeps over settings."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window as W, functions as F

from .context import kappa_from_faces

__all__ = ["bandwidth", "kappa_from_faces", "sweep_tau", "tau_from_variance"]


def tau_from_variance(edges: DataFrame, low: float = 2.0, high: float = 5.0) -> DataFrame:
    """A filter factor by region from the variation of its edge lengths: even lengths allow a strict factor."""
    length = F.sqrt(F.col("w").cast("double"))
    cv = edges.groupBy("region_id").agg((F.stddev_pop(length) / F.avg(length)).alias("cv"))
    return cv.select("region_id", F.least(F.lit(high), F.lit(low) + F.col("cv")).alias("tau"))


def bandwidth(samples: DataFrame) -> DataFrame:
    """A kernel radius by region: standard distance by n to the power one sixth."""
    s = samples.groupBy("region_id").agg(F.sqrt(F.var_pop("x") + F.var_pop("y")).alias("sd"), F.count("*").alias("n"))
    return s.select("region_id", (F.col("sd") * F.pow(F.col("n").cast("double"), F.lit(-1 / 6))).alias("r"))


def sweep_tau(edges: DataFrame, samples: DataFrame, taus: tuple[float, ...]) -> DataFrame:
    """Kept edges and share of samples for each region and filter factor, all settings in one window."""
    setting = F.explode(F.array(*[F.lit(float(t)) for t in taus]))
    w = W.partitionBy("region_id", "tau").orderBy("v", "a", "b").rowsBetween(W.unboundedPreceding, 0)
    ranked = edges.withColumn("v", F.sqrt(F.col("w").cast("double"))).withColumn("tau", setting).withColumn("k", F.count("*").over(w)).withColumn("s", F.sum("v").over(w))
    last = F.max(F.when(F.col("v") * F.col("k") <= F.col("tau") * F.col("s"), F.col("k"))).over(W.partitionBy("region_id", "tau"))
    kept = ranked.withColumn("n", last).filter("k <= n")
    n = samples.groupBy("region_id").agg(F.countDistinct("sample_id").alias("all"))
    ends = kept.select("region_id", "tau", F.explode(F.array("a", "b")).alias("e")).groupBy("region_id", "tau").agg(F.countDistinct("e").alias("m"), (F.count("*") / 2).cast("bigint").alias("edges"))
    return ends.join(n, "region_id").select("region_id", "tau", "edges", (F.col("m") / F.col("all")).alias("kept_share"))

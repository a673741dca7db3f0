"""Sample sets: validity, quantising, duplicates."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

#: Largest coordinate for which all predicates stay exact.
BOUND = 1 << 28


def clean(samples: DataFrame, box: tuple[int, int, int, int] | None = None) -> DataFrame:
    """Rows with a region and finite coordinates within the exactness bound, optionally inside a box."""
    ok = F.col("region_id").isNotNull() & F.col("x").between(-BOUND, BOUND) & F.col("y").between(-BOUND, BOUND)
    out = samples.filter(ok)
    return out if box is None else out.filter(F.col("x").between(box[0], box[2]) & F.col("y").between(box[1], box[3]))


def quantise(df: DataFrame, x: str, y: str, unit: float = 1.0) -> DataFrame:
    """Double coordinates to whole units; NaN and infinity become null (and are dropped by clean)."""
    fit = lambda c: F.when(~F.isnan(c) & (F.abs(c) < F.lit(BOUND * unit)), F.round(F.col(c) / unit).cast("bigint"))
    return df.withColumn("x", fit(x)).withColumn("y", fit(y))


def dedupe(samples: DataFrame) -> DataFrame:
    """One row a region and point: lowest id, number of samples there."""
    return samples.groupBy("region_id", "x", "y").agg(F.min("sample_id").alias("sample_id"), F.count("*").alias("mult")).select("region_id", "sample_id", "x", "y", "mult")

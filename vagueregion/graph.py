"""Connected components by star contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from vagueregion.session import stored


class NotConverged(RuntimeError):
    """A loop reached its round cap."""


def components(edges: DataFrame, a: str = "a", b: str = "b", keys: tuple[str, ...] = (), max_rounds: int = 40) -> DataFrame:
    """Component label (its lowest vertex) of every vertex of an edge list, apart for each value of ``keys``.

    Star contraction: in turn every vertex hands its higher, then its lower neighbours to its lowest one, until all
    edges lead to the lowest vertex.  Rows never outgrow the edges, and the number of rounds is logarithmic in practice.
    The lowest neighbours, one row a vertex after map-side minima, are written before they meet the edges: both sides of
    that join are then plain exchanges, which adaptive execution splits where one vertex has very many edges.
    """
    k = list(keys)
    flat = edges.select(*k, F.least(a, b).alias("lo"), F.greatest(a, b).alias("hi")).distinct()
    state = stored(flat, "star")

    def low_of(sides: DataFrame) -> DataFrame:
        return stored(sides.groupBy(*k, "v").agg(F.min("u").alias("m")), "star-low")

    for _ in range(max_rounds):
        both = state.select(*k, F.col("lo").alias("v"), F.col("hi").alias("u")).unionByName(state.select(*k, F.col("hi").alias("v"), F.col("lo").alias("u")))
        low = low_of(both).withColumn("m", F.least("m", "v"))
        # higher neighbours go to the lowest of the closed neighbourhood
        large = both.join(low, [*k, "v"]).filter("u > v").select(*k, F.col("m").alias("lo"), F.col("u").alias("hi")).filter("lo < hi").distinct()
        # lower neighbours and the vertex itself go to the lowest
        down = large.select(*k, F.col("hi").alias("v"), F.col("lo").alias("u"))
        small_low = low_of(down)
        joined = down.join(small_low, [*k, "v"])
        small = joined.filter("u <> m").select(*k, F.col("m").alias("lo"), F.col("u").alias("hi")).unionByName(small_low.select(*k, F.col("m").alias("lo"), F.col("v").alias("hi"))).filter("lo < hi").distinct()
        following = stored(small, "star")
        same = following.exceptAll(state).isEmpty() and state.exceptAll(following).isEmpty()
        state = following
        if same:
            break
    else:
        raise NotConverged(f"components: more than {max_rounds} rounds")
    return state.select(*k, F.col("hi").alias("v"), F.col("lo").alias("component")).unionByName(state.select(*k, F.col("lo").alias("v"), F.col("lo").alias("component")).distinct())

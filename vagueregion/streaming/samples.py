"""Structured streaming over event files.

A new sample can take edges away, so the graph is not monotone: each trigger
works out anew the regions whose samples changed.  The density is a sum over
samples, so its grid simply adds up.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.streaming.query import StreamingQuery

from vagueregion.functions import diamond_x, diamond_y, gauss
from vagueregion.plans import facade

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def sample_stream(spark: SparkSession, folder: str, delay: str = "1 hour", files: int = 1) -> DataFrame:
    """Samples (region_id, sample_id, x, y, ts) from event files that arrive in a folder; late ones go, repeated ids count once."""
    events = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))
    once = events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])
    second = (F.hour("ts") * 3600 + F.minute("ts") * 60 + F.second("ts")).cast("bigint")
    rad = F.lit(20000).cast("bigint") + F.floor(F.col("value") * 100)
    return once.select(F.col("user_id").alias("region_id"), F.col("event_id").alias("sample_id"), diamond_x(second, 86400, rad).alias("x"), diamond_y(second, 86400, rad).alias("y"), "ts")


def windowed_counts(samples: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    """Samples and bounding box of each region in tumbling (or sliding) windows; append mode emits closed ones."""
    return samples.groupBy(F.window("ts", width, slide), "region_id").agg(F.count("*").alias("n"), F.min("x").alias("minx"), F.max("x").alias("maxx"), F.min("y").alias("miny"), F.max("y").alias("maxy"))


def region_stream(samples: DataFrame, store: str, checkpoint: str, emit: Callable[[DataFrame, int], None], params: facade.RegionParams = facade.RegionParams()) -> StreamingQuery:
    """Keep all samples in ``store`` and delineate the regions that a batch touched; ``emit`` gets their status rows.

    A batch writes its own partition of the store, so a batch that is run again replaces it.
    """

    def step(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        batch.select("region_id", "sample_id", "x", "y").write.mode("overwrite").parquet(f"{store}/batch={number}")
        dirty = batch.select("region_id").distinct()
        every = spark.read.parquet(store).filter(F.col("batch") <= number).drop("batch")
        emit(facade.delineate(every.join(dirty, "region_id", "left_semi"), params).status, number)

    return samples.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def kde_state(samples: DataFrame, nodes: DataFrame, r: float) -> DataFrame:
    """Running sums of kernels at static grid nodes (region_id, point_id, x, y) and sample counts; c = k / n."""
    at = nodes.select("region_id", "point_id", F.col("x").alias("gx"), F.col("y").alias("gy"))
    d = F.sqrt(((F.col("x") - F.col("gx")) * (F.col("x") - F.col("gx")) + (F.col("y") - F.col("gy")) * (F.col("y") - F.col("gy"))).cast("double"))
    return samples.join(at, "region_id").groupBy("region_id", "point_id").agg(F.sum(gauss(d, r)).alias("k"), F.count("*").alias("n")).withColumn("c", F.col("k") / F.col("n"))

"""Point maps and obstacles that give the given tables the shapes of the experiments."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window as W, functions as F

from vagueregion.functions import diamond_x, diamond_y
from vagueregion.sources import read_table

_POINT = ["region_id", "sample_id", "x", "y"]


def _points(df: DataFrame, region: Column, ident: Column, x: Column, y: Column, *more: Column) -> DataFrame:
    return df.select(region.cast("bigint").alias("region_id"), ident.cast("bigint").alias("sample_id"), x.cast("bigint").alias("x"), y.cast("bigint").alias("y"), *more)


def blob(spark: SparkSession, sf: str) -> DataFrame:
    """Compact point clouds without a hole: the first two coordinates of unit vectors."""
    e = F.col("embedding")
    at = lambda k: F.floor(e[k].cast("double") * 10000)
    return _points(read_table(spark, sf, "embeddings"), F.col("label"), F.col("vec_id"), at(0), at(1))


def _second() -> Column:
    return (F.hour("ts") * 3600 + F.minute("ts") * 60 + F.second("ts")).cast("bigint")


def ring(spark: SparkSession, sf: str, outliers: bool = False) -> DataFrame:
    """Rings around a large void; with ``outliers`` every tenth error event is thrown four times as far (column is_outlier)."""
    rad = F.lit(20000).cast("bigint") + F.floor(F.col("value") * 100)
    far = (F.col("event_type") == "error") & (F.col("event_id") % 10 == 0)
    rad = F.when(far, rad * 4).otherwise(rad) if outliers else rad
    return _points(read_table(spark, sf, "events"), F.col("user_id"), F.col("event_id"), diamond_x(_second(), 86400, rad), diamond_y(_second(), 86400, rad), *([far.alias("is_outlier")] if outliers else []))


def coast(spark: SparkSession, sf: str) -> DataFrame:
    """Rings of strongly varying density; regions are the event types in alphabetical order."""
    events = read_table(spark, sf, "events")
    code = events.select("event_type").distinct().select("event_type", F.dense_rank().over(W.orderBy("event_type")).alias("code"))
    s = F.floor(_second() * _second() / F.lit(86400.0))
    rad = F.lit(30000).cast("bigint") + F.floor(F.col("value") * 10)
    return _points(events.join(F.broadcast(code), "event_type"), F.col("code"), F.col("event_id"), diamond_x(s, 86400, rad), diamond_y(s, 86400, rad))


def lake(spark: SparkSession, sf: str) -> DataFrame:
    """Elongated shores: rings stretched threefold along y."""
    s = (F.dayofyear("o_orderdate") - 1).cast("bigint")
    rad = F.lit(20000).cast("bigint") + F.floor(F.col("o_totalprice") / 100)
    return _points(read_table(spark, sf, "orders"), F.col("o_custkey") % 50, F.col("o_orderkey"), diamond_x(s, 366, rad), diamond_y(s, 366, rad) * 3)


def _spread(df: DataFrame, key: str) -> Column:
    n = df.agg(F.count("*").alias("n")).first().n
    return F.floor((F.col(key) * 15000).cast("double") / F.lit(float(max(n, 1))))


def scatter(spark: SparkSession, sf: str) -> DataFrame:
    """Uniform scatter by nation."""
    df = read_table(spark, sf, "customer")
    return _points(df, F.col("c_nationkey"), F.col("c_custkey"), _spread(df, "c_custkey"), F.floor("c_acctbal"))


def tiny(spark: SparkSession, sf: str) -> DataFrame:
    """Very small regions."""
    df = read_table(spark, sf, "supplier")
    return _points(df, F.col("s_nationkey") % 5, F.col("s_suppkey"), _spread(df, "s_suppkey"), F.floor("s_acctbal"))


def grid(spark: SparkSession, sf: str) -> DataFrame:
    """A full lattice with many coincident rows: ties and multiplicity."""
    x, y = F.col("l_quantity").cast("bigint"), F.floor(F.col("l_extendedprice") / 1000).cast("bigint")
    return _points(read_table(spark, sf, "lineitem"), F.ascii("l_returnflag"), x * 1000 + y, x, y)


def lattice(spark: SparkSession, sf: str) -> DataFrame:
    """A lattice along one axis; regions are brands in alphabetical order."""
    part = read_table(spark, sf, "part")
    code = part.select("p_brand").distinct().select("p_brand", F.dense_rank().over(W.orderBy("p_brand")).alias("code"))
    return _points(part.join(F.broadcast(code), "p_brand"), F.col("code"), F.col("p_partkey"), F.col("p_size") * 20, F.floor((F.col("p_retailprice") - 900) * 10))


def text(spark: SparkSession, sf: str) -> DataFrame:
    """Positive samples from text: documents that hold a trigger word, placed by their id; labels give trust."""
    docs = read_table(spark, sf, "documents").filter(F.lower("text").rlike(r"(^|[ \n])(the|der|la|le|los)([ \n]|$)") & F.col("lang").isNotNull())
    code = F.when(F.col("lang") == "de", 1).when(F.col("lang") == "en", 2).when(F.col("lang") == "es", 3).otherwise(4)
    trust = read_table(spark, sf, "labels").select("doc_id", F.col("quality").cast("double").alias("trust")).dropDuplicates(["doc_id"])
    placed = _points(docs, code, F.col("doc_id"), (F.col("doc_id") * 7919) % 10007, (F.col("doc_id") * 104729) % 10009)
    return placed.join(trust.withColumnRenamed("doc_id", "sample_id"), "sample_id", "left").select(*_POINT, "trust")


SAMPLES = {"blob": blob, "ring": ring, "coast": coast, "lake": lake, "scatter": scatter, "tiny": tiny, "grid": grid, "lattice": lattice}


def _segments(regions: DataFrame, *segments: tuple[Column, Column, Column, Column]) -> DataFrame:
    listed = F.array(*[F.struct(F.lit(k).cast("bigint").alias("obs_id"), *[F.coalesce(v).cast("bigint").alias(n) for v, n in zip(s, ("x1", "y1", "x2", "y2"), strict=True)]) for k, s in enumerate(segments)])
    return regions.select("region_id", F.explode(listed).alias("s")).select("region_id", "s.*")


def obstacles_cross(samples: DataFrame) -> DataFrame:
    """Two borders through the middle of each region's bounding box: context that doesn't matter."""
    box = samples.groupBy("region_id").agg(*[f(c).alias(f.__name__ + c) for c in "xy" for f in (F.min, F.max)])
    box = box.withColumn("cx", F.floor((F.col("minx") + F.col("maxx")) / 2)).withColumn("cy", F.floor((F.col("miny") + F.col("maxy")) / 2))
    c = F.col
    return _segments(box, (c("minx"), c("cy"), c("maxx"), c("cy")), (c("cx"), c("miny"), c("cx"), c("maxy")))


def _diamond(radius: int) -> list[tuple[Column, Column, Column, Column]]:
    corners = [(radius, 0), (0, radius), (-radius, 0), (0, -radius)]
    return [tuple(F.lit(v) for v in (*corners[k], *corners[(k + 1) % 4])) for k in range(4)]


def obstacles_ring(samples: DataFrame) -> DataFrame:
    """A ring road around the void and a river across."""
    river = tuple(F.lit(v) for v in (-60000, 0, 60000, 0))
    return _segments(samples.select("region_id").distinct(), *_diamond(19000), river)


def obstacles_shore(samples: DataFrame) -> DataFrame:
    """The coast line on both sides of the samples."""
    return _segments(samples.select("region_id").distinct(), *_diamond(29000), *_diamond(36000))


def obstacles_chain(tiny_samples: DataFrame) -> DataFrame:
    """Polylines through every few points of the small regions, moved off the samples."""
    w = W.partitionBy("region_id").orderBy("sample_id")
    ranked = tiny_samples.withColumn("r", F.row_number().over(w) - 1).withColumn("n", F.count("*").over(W.partitionBy("region_id")))
    kept = ranked.filter(F.col("r") % F.ceil(F.col("n") / 13) == 0)
    led = kept.withColumn("x2", F.lead("x").over(w)).withColumn("y2", F.lead("y").over(w)).withColumn("obs_id", F.row_number().over(w) - 1).filter("x2 is not null")
    return led.select("region_id", F.col("obs_id").cast("bigint").alias("obs_id"), (F.col("x") + 37).alias("x1"), (F.col("y") + 53).alias("y1"), (F.col("x2") + 37).alias("x2"), (F.col("y2") + 53).alias("y2"))

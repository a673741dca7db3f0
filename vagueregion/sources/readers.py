"""Scans with fixed schemas, text acquisition, and sinks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

POINT_SCHEMA = "region_id bigint, sample_id bigint, x bigint, y bigint"
OBSTACLE_SCHEMA = "region_id bigint, obs_id bigint, x1 bigint, y1 bigint, x2 bigint, y2 bigint, kappa double"


def read_table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """One of the given tables; columns and filters used later are pushed into the scan."""
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_points(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = POINT_SCHEMA) -> DataFrame:
    """Points from parquet, orc, csv (with header), json lines, or a text file of WKT points ``id;POINT (x y)``."""
    if fmt == "wkt":
        return _wkt(spark, path).select(F.lit(0).cast("bigint").alias("region_id"), "sample_id", *[_number("body", k).alias(c) for k, c in ((0, "x"), (1, "y"))])
    reader = spark.read.schema(schema)
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)


def read_obstacles(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Obstacle segments; ``wkt`` reads lines ``id;LINESTRING (x y, x y)`` and ``geojson`` one LineString feature a line."""
    if fmt == "wkt":
        return _wkt(spark, path).select(F.lit(0).cast("bigint").alias("region_id"), F.col("sample_id").alias("obs_id"), *[_number("body", k).alias(c) for k, c in enumerate(("x1", "y1", "x2", "y2"))], F.lit(None).cast("double").alias("kappa"))
    if fmt == "geojson":
        shape = "struct<id:bigint,geometry:struct<coordinates:array<array<double>>>>"
        at = lambda i, j: F.col("f.geometry.coordinates")[i][j].cast("bigint")
        rows = spark.read.text(path).select(F.from_json("value", shape).alias("f"))
        return rows.select(F.lit(0).cast("bigint").alias("region_id"), F.col("f.id").alias("obs_id"), at(0, 0).alias("x1"), at(0, 1).alias("y1"), at(1, 0).alias("x2"), at(1, 1).alias("y2"), F.lit(None).cast("double").alias("kappa"))
    reader = spark.read.schema(OBSTACLE_SCHEMA)
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)


def _wkt(spark: SparkSession, path: str) -> DataFrame:
    line = F.split("value", ";", 2)
    return spark.read.text(path).select(line[0].cast("bigint").alias("sample_id"), line[1].alias("body"))


def _number(column: str, k: int) -> Column:
    return F.regexp_extract_all(F.col(column), F.lit(r"(-?\d+(?:\.\d+)?)"), 1)[k].cast("double").cast("bigint")


def from_table(spark: SparkSession, name: str, **options: str) -> DataFrame:
    """A catalog table, or one behind JDBC when a url is given."""
    return spark.read.format("jdbc").options(dbtable=name, **options).load() if "url" in options else spark.table(name)


def project(df: DataFrame, lon: str, lat: str, lon0: float, lat0: float) -> DataFrame:
    """Longitude and latitude to whole metres in the local plane around (lon0, lat0), equirectangular."""
    per_degree = 111_319.49079327358
    return df.withColumn("x", F.round((F.col(lon) - lon0) * per_degree * F.cos(F.radians(F.lit(lat0)))).cast("bigint")).withColumn("y", F.round((F.col(lat) - lat0) * per_degree).cast("bigint"))


def page_text(pages: DataFrame, html: str = "html") -> DataFrame:
    """Pages with their text: scripts, styles and tags removed, blanks joined."""
    bare = F.regexp_replace(F.regexp_replace(F.col(html), r"(?is)<(script|style)\b.*?</\1>", " "), r"(?s)<[^>]*>", " ")
    return pages.withColumn("text", F.btrim(F.regexp_replace(bare, r"\s+", " ")))


def mentions(docs: DataFrame, phrase: str, places: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Words that follow a trigger word, grounded through a gazetteer (word, place_id, x, y): positive samples from text."""
    found = docs.select(key, F.explode(F.regexp_extract_all(F.lower(text), F.lit(rf"\b{phrase} (\w+)"), 1)).alias("word"))
    return found.join(places, "word")


def write_regions(regions: DataFrame, path: str, fmt: str = "parquet", buckets: int = 64) -> None:
    """Parquet partitioned by a bucket of the region, or WKT / GeoJSON text."""
    if fmt == "parquet":
        regions.withColumn("bucket", F.pmod("region_id", F.lit(buckets))).write.partitionBy("bucket").parquet(path)
    elif fmt == "wkt":
        regions.select(F.concat_ws(";", F.col("region_id").cast("string"), "wkt")).write.text(path)
    else:
        feature = F.struct(F.lit("Feature").alias("type"), F.struct("region_id").alias("properties"), F.struct(F.lit("Polygon").alias("type"), "coordinates").alias("geometry"))
        regions.select(F.to_json(feature)).write.text(path)

"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from vagueregion import catalog
from vagueregion.operators import eggyolk, faces, filters, kde, points, proximity, regions, spg
from vagueregion.plans import facade, workloads as w
from vagueregion.session import importable, stored


def _samples(spark: SparkSession, sf: str, kind: str) -> DataFrame:
    return points.dedupe(points.clean(w.SAMPLES[kind](spark, sf)))


def _kde_coast(spark: SparkSession, sf: str) -> DataFrame:
    return kde.grid(_samples(spark, sf, "coast"), 3000.0, 100, 100, cutoff=5.0)


def _holes_ring(spark: SparkSession, sf: str) -> DataFrame:
    own = stored(_samples(spark, sf, "ring"), "ring")
    kept = filters.two_core(filters.dynamic_mean(spg.shortest_path_graph(own, ties="strict"), 3.0))
    return regions.face_status(kept, own, 6.0)


def _classify_ring(spark: SparkSession, sf: str) -> DataFrame:
    own = stored(_samples(spark, sf, "ring"), "ring")
    rings = regions.polygons(spg.shortest_path_graph(own, ties="strict"), own, 6.0)
    return eggyolk.classify(eggyolk.distance(own.withColumnRenamed("sample_id", "point_id"), regions.segments(rings)), 4000.0)


HEADLINE: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "gabriel_ring_all": lambda s, d: proximity.graph(_samples(s, d, "ring"), "gabriel"),
    "spg_ring_all": lambda s, d: spg.shortest_path_graph(_samples(s, d, "ring")),
    "spg_scatter": lambda s, d: spg.shortest_path_graph(_samples(s, d, "scatter")),
    "spg_lake_all": lambda s, d: spg.shortest_path_graph(_samples(s, d, "lake")),
    "spg_coast_20000_a_region": lambda s, d: spg.shortest_path_graph(_samples(s, d, "coast")),
    "delineate_ring_all": lambda s, d: facade.delineate(_samples(s, d, "ring")).status,
    "holes_ring_all": _holes_ring,
    "classify_ring_all": _classify_ring,
    "kde_grid_coast": _kde_coast,
    "faces_relational_blob": lambda s, d: faces.areas(catalog._traced(catalog.blob)(s, d)),
    "context_spg_tiny": lambda s, d: catalog.queries()["context_spg_tiny"](s, d),
}


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    importable(spark)
    queries = dict(HEADLINE)
    names = os.environ.get("BENCH_QUERIES")
    seconds: dict[str, float] = {}
    proximity.graph(_samples(spark, sf, "tiny"), "gabriel").count()  # start the workers
    for name, query in queries.items():
        if names and name not in names.split(","):
            continue
        began = time.time()
        query(spark, sf).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.time() - began, 3)
    print(json.dumps({"metric": "headline_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()

"""Session helpers: shared intermediate storage and worker imports."""

from __future__ import annotations

import os
import shutil
import tempfile
import uuid
from functools import lru_cache
from pathlib import Path

from pyspark import SparkContext
from pyspark.sql import DataFrame, SparkSession

_ROOT = str(Path(__file__).resolve().parent.parent)


@lru_cache(maxsize=1)
def _own_folder() -> str:
    return tempfile.mkdtemp(prefix="vagueregion-")


def is_local(spark: SparkSession) -> bool:
    """Whether driver and executors are one process, so that they share every folder."""
    master = spark.sparkContext.master
    return master == "local" or master.startswith("local[")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or in local mode one of our own where it is unset."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named and not is_local(spark):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return (named or f"file://{_own_folder()}").rstrip("/")


def shared_path(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder."""
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, name: str) -> DataFrame:
    """``df`` written to the shared folder and read back: lineage ends, every executor can read it again."""
    spark = df.sparkSession
    path = shared_path(spark, name)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


@lru_cache(maxsize=8)
def _ship(context: SparkContext) -> None:
    """Send the package to the executors, once an application."""
    folder = tempfile.mkdtemp(prefix="vagueregion-ship-")
    archive = shutil.make_archive(f"{folder}/vagueregion", "zip", _ROOT, "vagueregion")
    context.addPyFile(archive)


def importable(spark: SparkSession) -> None:
    """Let Python workers import this package: from where the driver found it, and on a cluster from a copy sent to them."""
    if not is_local(spark):
        _ship(spark.sparkContext)
    env = spark.sparkContext.environment
    parts = [p for p in env.get("PYTHONPATH", "").split(os.pathsep) if p]
    if _ROOT not in parts:
        env["PYTHONPATH"] = os.pathsep.join([_ROOT, *parts])

"""Stored tables: indexes live in a folder that all executors share."""

from __future__ import annotations

import json
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """A new folder under spark.checkpoint.dir; a temporary one only where nothing is set and the master is local."""
    at = spark.sparkContext.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        at = tempfile.mkdtemp(prefix="focal-")
        spark.sparkContext.setCheckpointDir(at)
    return f"{at}/focal-{uuid.uuid4().hex}"


def saved(frame: DataFrame, path: str | None = None) -> DataFrame:
    """Writes and reads back: later steps don't recompute, and a lost executor costs nothing."""
    spark = frame.sparkSession
    at = path or shared_dir(spark)
    frame.write.mode("overwrite").parquet(at)
    return spark.read.schema(frame.schema).parquet(at)


def packed(frame: DataFrame) -> DataFrame:
    """saved() for tables that grow with the objects: denser files, and the shuffles of the write go with it."""
    spark, free = frame.sparkSession, "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    at, was = shared_dir(spark), frame.sparkSession.conf.get(free, None)
    spark.conf.set(free, "true")
    try:
        frame.write.option("compression", "zstd").parquet(at)
    finally:
        spark.conf.unset(free) if was is None else spark.conf.set(free, was)
    return spark.read.schema(frame.schema).parquet(at)


def write_manifest(spark: SparkSession, path: str, what: dict) -> None:
    spark.createDataFrame([(json.dumps(what),)], "manifest string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def read_manifest(spark: SparkSession, path: str) -> dict:
    return json.loads(spark.read.text(f"{path}/manifest").first()[0])

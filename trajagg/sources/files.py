"""Readers and writers beside the tables: CSV and JSON points, and file streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

POINTS = "traj_id long, x double, y double, t_us long, w double"
EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_points(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    """Points with the fixed schema (never inferred) from parquet, csv or json files."""
    reader = spark.read.schema(POINTS)
    return reader.option("header", True).csv(path) if kind == "csv" else reader.format(kind).load(path)


def write_points(points: DataFrame, path: str, kind: str = "parquet") -> None:
    rows = points.select("traj_id", "x", "y", "t_us", "w").write.mode("overwrite")
    (rows.option("header", True) if kind == "csv" else rows).format(kind).save(path)


def event_stream(spark: SparkSession, folder: str, files_per_batch: int = 1) -> DataFrame:
    """Events as they arrive as parquet files in a folder."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(folder)

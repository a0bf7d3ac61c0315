"""Readers and writers: tables, edge lists in text formats, and stores of snapshots by step."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

EDGES = "src STRING, dst STRING, weight DOUBLE"
CHANGES = "step INT, event_time TIMESTAMP, src STRING, dst STRING, weight DOUBLE, op STRING"


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A given table, its columns pruned to those named."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_edges(spark: SparkSession, path: str, kind: str = "csv", schema: str = EDGES) -> DataFrame:
    """Edges from csv, json, orc or parquet files; the schema is given, never inferred."""
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if kind == "csv" else reader.format(kind).load(path)


def write_edges(edges: DataFrame, path: str, kind: str = "csv") -> None:
    writer = edges.write.mode("overwrite")
    writer.option("header", True).csv(path) if kind == "csv" else writer.format(kind).save(path)


def write_snapshots(steps: DataFrame, path: str) -> None:
    """Edges by step, one folder for each, so that a step's reader opens its folder alone."""
    steps.repartition("step").write.mode("overwrite").partitionBy("step").parquet(path)


def read_snapshot(spark: SparkSession, path: str, step: int) -> DataFrame:
    return spark.read.schema("src STRING, dst STRING, weight DOUBLE, step INT").parquet(path).filter(f"step = {step}").drop("step")

"""Input tables with declared schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from hetgrid.schema import SOURCES


def table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A scan of one table, pruned to ``columns``; filters put on it reach the Parquet reader."""
    read = spark.read.schema(SOURCES[name]).parquet(f"{sf_dir}/{name}.parquet")
    return read.select(*columns) if columns else read

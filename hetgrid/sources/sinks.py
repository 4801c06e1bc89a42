"""Writers of grid functions and run records."""

from __future__ import annotations

from pyspark.sql import DataFrame


def grid(cells: DataFrame, path: str, partition_by: list[str] = ("epoch", "level")) -> None:
    """Parquet by epoch and level, clustered along the curve, so a curve interval reads few row groups."""
    keys = [c for c in partition_by if c in cells.columns]
    ranged = cells.repartitionByRange(*keys, "curve").sortWithinPartitions(*keys, "curve")
    ranged.write.mode("overwrite").partitionBy(*keys).parquet(path)


def bucketed(cells: DataFrame, name: str, buckets: int, by: str = "curve", path: str | None = None) -> None:
    """A table bucketed by the join key: state and weights bucketed alike join without a shuffle."""
    writer = cells.write.mode("overwrite").bucketBy(buckets, by).sortBy(by)
    (writer.option("path", path) if path else writer).saveAsTable(name)


def runs(records: DataFrame, path: str, fmt: str = "json") -> None:
    """Run records as csv, json or orc."""
    writer = records.write.mode("overwrite")
    (writer.option("header", True) if fmt == "csv" else writer).format(fmt).save(path)

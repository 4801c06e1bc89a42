"""Moving grid functions to their new owners."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

POINT_BYTES = 27 * 8


def plan(old: DataFrame, new: DataFrame, by: list[str] = ()) -> DataFrame:
    """Curve intervals that change hands: ``(by, curve_lo, curve_hi, source, target, grains)``.

    Both sides are interval lists with a row a processor, so the overlap join is over few rows.
    """
    a = old.select(*by, F.col("curve_lo").alias("_lo1"), F.col("curve_hi").alias("_hi1"), F.col("owner").alias("source"))
    b = new.select(*by, F.col("curve_lo").alias("_lo2"), F.col("curve_hi").alias("_hi2"), F.col("owner").alias("target"))
    met = a.join(b, list(by)) if by else a.join(F.broadcast(b))
    met = met.where("_lo1 <= _hi2 and _lo2 <= _hi1 and source <> target")
    low, high = F.greatest("_lo1", "_lo2"), F.least("_hi1", "_hi2")
    return met.select(*by, low.alias("curve_lo"), high.alias("curve_hi"), "source", "target", (high - low + 1).alias("grains"))


def volume(moves: DataFrame, by: list[str] = (), points_per_grain: int = 1, point_bytes: int = POINT_BYTES) -> DataFrame:
    """Points, bytes and pairs of processors of a migration plan."""
    grains = F.sum("grains").cast("long")
    return moves.groupBy(*by).agg(
        (grains * points_per_grain).alias("points"), (grains * points_per_grain * point_bytes).alias("bytes"), F.count_distinct("source", "target").alias("pairs")
    )


def moved_grains(old: DataFrame, new: DataFrame, keys: list[str]) -> DataFrame:
    """The same for owner maps that are not contiguous: grains whose owner differs."""
    both = old.withColumnRenamed("owner", "source").join(new.withColumnRenamed("owner", "target"), keys)
    return both.where("source <> target")


def migrate(points: DataFrame, owners: DataFrame, processors: int, keys: list[str]) -> DataFrame:
    """Points joined with their owners and laid out so that partition p holds what processor p owns.

    Adaptive coalescing has to be off while that layout is used.
    """
    return points.join(owners, keys).repartitionById(processors, "owner").sortWithinPartitions("curve")

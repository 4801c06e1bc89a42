"""Measures of balance, waiting, communication, migration and skew.

``loads`` has one row for each strategy (or other ``by`` columns) and processor that holds anything;
measures are over all P processors, empty ones included.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def proc_load(work: DataFrame, owners: DataFrame, by: list[str], on: list[str], weight: str = "load") -> DataFrame:
    """Load of each processor when the true weights are charged to an assignment."""
    return work.join(owners, on).groupBy(*by, "owner").agg(F.sum(weight).cast("long").alias("load"))


def summary(loads: DataFrame, by: list[str], processors: Column | int | str = "P") -> DataFrame:
    """Mean and deviation of compute load, mean wait, imbalance and spread, each over all processors.

    The squares are summed as integers, so the deviation does not depend on the order of rows.
    """
    p = F.lit(processors) if isinstance(processors, int) else F.col(processors) if isinstance(processors, str) else processors
    keys = [*dict.fromkeys([*by, *([processors] if isinstance(processors, str) else [])])]
    sums = loads.groupBy(*keys).agg(
        F.sum("load").cast("long").alias("_sum"),
        F.sum(F.col("load").cast("decimal(38,0)") * F.col("load")).cast("double").alias("_squares"),
        F.max("load").alias("_max"),
        F.min("load").alias("_min"),
        F.count("*").alias("_held"),
    )
    mean = F.col("_sum") / p
    low = F.when(F.col("_held") < p, F.lit(0).cast("long")).otherwise(F.col("_min"))
    return sums.select(
        *keys,
        F.round(mean, 6).alias("mu_comp"),
        F.round(F.sqrt(F.greatest(F.lit(0.0), F.col("_squares") / p - mean * mean)), 4).alias("sigma_comp"),
        F.col("_max").alias("max_load"),
        low.alias("min_load"),
        F.round(F.col("_max") - mean, 6).alias("mu_sync"),
        F.round(100 * (F.col("_max") / mean - 1), 6).alias("imbalance_pct"),
        F.round((F.col("_max") - low) / mean, 6).alias("spread"),
    )


def improvement(base: Column, other: Column) -> Column:
    """Percentage by which ``other`` undercuts ``base``."""
    return F.round(100 * (base - other) / base, 6)


def comp_comm_ratio(stats: DataFrame) -> DataFrame:
    """Mean compute over mean waiting; null where nobody waits."""
    return stats.withColumn("ratio", F.round(F.try_divide("mu_comp", "mu_sync"), 6))


def neighbours(cells: DataFrame, by: list[str] = ()) -> DataFrame:
    """Each pair of cells that share a side, once: an equi-join on the shifted coordinate."""
    here = cells.select(*by, "i", "j", F.col("owner").alias("a"))
    out = None
    for c in ("i", "j"):
        there = cells.select(*by, *[(F.col(x) - int(x == c)).alias(x) for x in ("i", "j")], F.col("owner").alias("b"))
        pairs = here.join(there, [*by, "i", "j"]).select(*by, "i", "j", F.lit(c).alias("axis"), "a", "b")
        out = pairs if out is None else out.unionByName(pairs)
    return out


def edge_cut(cells: DataFrame, by: list[str] = ()) -> DataFrame:
    """Neighbour pairs whose points have different owners."""
    pairs = neighbours(cells, by)
    return pairs.groupBy(*by).agg(F.sum((F.col("a") != F.col("b")).cast("long")).alias("cut"), F.count("*").alias("pairs"))


def halo_volume(cells: DataFrame, by: list[str] = ()) -> DataFrame:
    """For each owner the sides that it shares with other owners."""
    cut = neighbours(cells, by).where("a <> b")
    sides = cut.select(*by, F.explode(F.array("a", "b")).alias("owner"))
    return sides.groupBy(*by, "owner").agg(F.count("*").alias("halo"))


def patches(owners: DataFrame, top: int, by: list[str] = ()) -> DataFrame:
    """Blocks of each owner after sibling blocks with the same owner are merged.

    A block counts at the highest depth at which all its grains have one owner.  Every grain is summed
    into all blocks around it at once; a block that is whole counts unless the one around it is whole.
    """
    around = F.explode(F.sequence(F.lit(0), F.lit(top))).alias("depth")
    spread = owners.select(*by, "curve", "owner", around).withColumn("curve", F.expr("shiftright(curve, 2 * depth)"))
    blocks = spread.groupBy(*by, "depth", "curve").agg(F.min("owner").alias("owner"), F.max("owner").alias("_hi"))
    whole = blocks.where("owner = _hi").select(*by, "depth", "curve", "owner")
    # a whole block takes its four parts' places away: a part stands beside its parent's whole or torn state
    parent = whole.where(F.col("depth") > 0).select(*by, (F.col("depth") - 1).alias("depth"), F.explode(F.transform(F.sequence(F.lit(0), F.lit(3)), lambda q: 4 * F.col("curve") + q)).alias("curve"))
    top_most = whole.join(parent, [*by, "depth", "curve"], "left_anti")
    return top_most.groupBy(*by, "owner").agg(F.count("*").alias("patches"))


def weight_skew(cells: DataFrame, by: list[str] = ()) -> DataFrame:
    """Hottest over mean, coefficient of variation and quantiles of the point weights."""
    mean = F.avg("w")
    return cells.groupBy(*by).agg(
        F.count("*").alias("points"),
        F.max("w").alias("hottest"),
        F.round(F.max("w") / mean, 6).alias("hot_over_mean"),
        F.round(F.stddev_pop("w") / mean, 6).alias("cv"),
        F.percentile("w", F.lit(0.5)).alias("p50"),
        F.percentile("w", F.lit(0.99)).alias("p99"),
    )


def space_time_ratio(levels: DataFrame, factor: int = 2) -> DataFrame:
    """Points weighted by their steps over points: what refinement in time adds."""
    return levels.agg(
        F.sum("n_pts").cast("long").alias("points"),
        F.sum(F.col("n_pts") * F.pow(F.lit(factor), F.col("level")).cast("long")).cast("long").alias("updates"),
    ).withColumn("ratio", F.round(F.col("updates") / F.col("points"), 6))


def error_norms(u: DataFrame, reference: DataFrame, keys: list[str], value: str) -> DataFrame:
    """Mean absolute, root mean square and largest difference."""
    joined = u.join(reference.withColumnRenamed(value, "_ref"), keys)
    gap = F.abs(F.col(value) - F.col("_ref"))
    return joined.agg(F.avg(gap).alias("l1"), F.sqrt(F.avg(gap * gap)).alias("l2"), F.max(gap).alias("linf"))


def lorenz(loads: DataFrame, by: list[str]) -> DataFrame:
    """Cumulative share of the load from the lightest processor on."""
    order = Window.partitionBy(*by).orderBy("load", "owner")
    total = F.sum("load").over(Window.partitionBy(*by))
    return loads.select(*by, "owner", "load", F.row_number().over(order).alias("rank"), F.round(F.sum("load").over(order.rowsBetween(Window.unboundedPreceding, 0)) / total, 6).alias("share"))


def stale_ratio(predicted: DataFrame, actual: DataFrame, keys: list[str]) -> DataFrame:
    """Sum of absolute differences between predicted and actual loads over the actual sum."""
    both = predicted.withColumnRenamed("load", "_p").join(actual.withColumnRenamed("load", "_a"), keys, "full_outer")
    p, a = F.coalesce("_p", F.lit(0).cast("long")), F.coalesce("_a", F.lit(0).cast("long"))
    return both.agg(F.sum(F.abs(p - a)).cast("long").alias("gap"), F.sum(a).cast("long").alias("actual")).withColumn("ratio", F.round(F.col("gap") / F.col("actual"), 6))


def model_clock(load: Column, halo: Column, blocks: Column, per_load: float, per_halo: float, per_block: float) -> Column:
    """Time of a step under the model clock from the largest load, halo and block count of any processor."""
    return F.round(load * per_load + halo * per_halo + blocks * per_block, 6)

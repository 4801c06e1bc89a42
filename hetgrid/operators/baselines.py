"""What the weighted cut is compared with."""

from __future__ import annotations

import heapq
import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hetgrid.operators import balance


def uniform_curve(work: DataFrame, processors: list[int], by: list[str] = (), cost: str = "n_pts", rule: str = "prefix") -> DataFrame:
    """The same cut along the curve, blind to weights: every point costs the same."""
    return balance.assign(work, processors, rule, by, cost)


def tiling(processors: int) -> tuple[int, int]:
    """The most nearly square pair of factors, rows first."""
    rows = next(r for r in range(math.isqrt(processors), 0, -1) if processors % r == 0)
    return rows, processors // rows


def geometric(n: int, processors: int) -> Column:
    """Owner of cell (i, j): equal rectangles."""
    rows, columns = tiling(processors)
    return F.expr(f"cast((i * {rows}) div {n} * {columns} + (j * {columns}) div {n} as int)")


def scatter_hash(processors: int) -> Column:
    """Owner of a point by an arithmetic hash of its index, neighbours ignored."""
    return F.expr(f"cast(pmod((curve % 1000003) * 7919 + 104729, {processors}) as int)")


#: Ranges of weights whose totals are added up in one task.
RANGES = 256


def dealt_rank(points: DataFrame, weight: str = "w") -> DataFrame:
    """Rank by falling weight, ties by index, without one task that sorts all points.

    Points are counted by weight and bucket of the curve.  Counts are added up inside ranges of weights
    between approximate quantiles, and only the ranges' totals meet in one task; each weight then ranks
    its own points bucket by bucket, so that a weight that most points share is spread too.
    """
    rows = points.withColumn("_spot", F.shiftright("curve", balance.BUCKET_BITS))
    counts = rows.groupBy(F.col(weight).alias("_w"), "_spot").agg(F.count("*").alias("_n"))
    ends = points.agg(F.percentile_approx(weight, F.array(*[F.lit(k / RANGES) for k in range(1, RANGES)]), 10_000).alias("_ends"))
    heavier = F.size(F.filter("_ends", lambda e: e > F.col("_w")))
    counts = counts.join(F.broadcast(ends)).withColumn("_range", heavier).drop("_ends")
    totals = counts.groupBy("_range").agg(F.sum("_n").alias("_sum"))
    along = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select("_range", F.coalesce(F.sum("_sum").over(along), F.lit(0).cast("long")).alias("_before"))
    inside = Window.partitionBy("_range").orderBy(F.desc("_w"), "_spot").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.withColumn("_within", F.coalesce(F.sum("_n").over(inside), F.lit(0).cast("long"))).join(F.broadcast(totals), "_range")
    counts = counts.select("_w", F.col("_spot").alias("_at"), (F.col("_before") + F.col("_within")).alias("_ahead"))
    ranked = rows.withColumn("_r", F.row_number().over(Window.partitionBy(weight, "_spot").orderBy("curve")) - 1)
    joined = ranked.join(counts, (F.col(weight) == F.col("_w")) & (F.col("_spot") == F.col("_at")))
    return joined.withColumn("rank", F.col("_ahead") + F.col("_r")).drop("_spot", "_at", "_w", "_ahead", "_r")


def scatter_snake(points: DataFrame, processors: int, weight: str = "w") -> DataFrame:
    """Points dealt out by falling weight, forth and back over the processors."""
    turn = F.col("rank") % (2 * processors)
    owner = F.when(turn < processors, turn).otherwise(2 * processors - 1 - turn)
    return dealt_rank(points, weight).withColumn("owner", owner.cast("int")).drop("rank")


def longest_first(loads: np.ndarray, processors: int) -> np.ndarray:
    """Heaviest first to the least loaded processor, ties to the smaller number."""
    owners = np.empty(len(loads), np.int64)
    heap = [(0, p) for p in range(processors)]
    for k in np.lexsort((np.arange(len(loads)), -loads)):
        held, p = heapq.heappop(heap)
        owners[k] = p
        heapq.heappush(heap, (held + int(loads[k]), p))
    return owners


def scatter_lpt(work: DataFrame, processors: int, weight: str = "load") -> DataFrame:
    """Heaviest first over one small list; beyond ``MOST_SEQUENTIAL`` rows deal by snake instead."""

    def deal(group: pd.DataFrame) -> pd.DataFrame:
        if len(group) > balance.MOST_SEQUENTIAL:
            raise ValueError(f"{len(group)} rows in one list; deal by snake")
        group = group.sort_values("curve")
        return group.assign(owner=longest_first(group[weight].to_numpy(np.int64), processors).astype(np.int32))[["curve", "owner"]]

    return work.groupBy().applyInPandas(deal, "curve long, owner int")


def overdecompose(work: DataFrame, processors: int, factor: int) -> DataFrame:
    """Many more contiguous chunks than processors, given to the least loaded heaviest first.

    Only the chunk totals, ``factor * processors`` rows, are dealt in one task.
    """
    chunks = balance.assign_prefix(work, [factor * processors], weight="n_pts").select("curve", F.col("owner").alias("chunk"))
    totals = work.join(chunks, "curve").groupBy("chunk").agg(F.sum("load").cast("long").alias("load"))
    dealt = scatter_lpt(totals.withColumnRenamed("chunk", "curve"), processors).withColumnRenamed("curve", "chunk")
    return chunks.join(F.broadcast(dealt), "chunk").select("curve", "chunk", "owner")


def lockstep_cost(cells: DataFrame, by: list[str] = ()) -> DataFrame:
    """Cost if every point marches with the smallest step of all, against each with its own."""
    rows = cells.groupBy(*by).agg(F.count("*").alias("points"), F.max("w").alias("hottest"), F.sum("w").cast("long").alias("split"))
    rows = rows.withColumn("lockstep", F.col("points") * F.col("hottest"))
    return rows.withColumn("ratio", F.round(F.col("lockstep") / F.col("split"), 6))

"""Experiment workloads on the given tables; every function returns a DataFrame of measures.

One raster and one work list serve all strategies, processor counts and grain sizes of a workload.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hetgrid.operators import balance, baselines, lists, metrics, remap
from hetgrid.plans.shared import written
from hetgrid.sources import grids

#: Model clock: time a unit of load, a halo side and a block.
CLOCK = (1.0, 6.0, 40.0)


def keyed_grid(spark: SparkSession, d: str, name: str, bits: int) -> DataFrame:
    return lists.keyed(grids.GRIDS[name](spark, d, 1 << bits), bits)


def epoch_grid(spark: SparkSession, d: str, name: str, bits: int) -> DataFrame:
    cells = grids.g_move(spark, 1 << bits) if name == "g_move" else grids.EPOCH_GRIDS[name](spark, d, 1 << bits)
    return lists.keyed(cells, bits)


def loads_of(work: DataFrame, cuts: dict[str, DataFrame], by: list[str]) -> DataFrame:
    """True loads under each named assignment, ``(strategy, by, owner, load)``."""
    out = None
    keys = [c for c in by if c in work.columns]
    for name, owners in cuts.items():
        one = owners.join(work, [*keys, "curve"]).groupBy(*by, "owner").agg(F.sum("load").cast("long").alias("load"))
        one = one.select(F.lit(name).alias("strategy"), *by, "owner", "load")
        out = one if out is None else out.unionByName(one)
    return out


def side_by_side(work: DataFrame, processors: list[int], by: list[str] = ()) -> DataFrame:
    """``(strategy, by, P, owner, load)`` under the uniform and the weighted cut, both from one pass over the list."""
    sides = F.array(*[F.struct(F.lit(k).alias("strategy"), F.col(c).alias("weight")) for k, c in (("uniform", "n_pts"), ("weighted", "load"))])
    both = work.select(*by, "curve", "load", F.inline(sides))
    keys = ["strategy", *by]
    owners = balance.assign_prefix(both, processors, keys, "weight", ["load"])
    return owners.groupBy(*keys, "P", "owner").agg(F.sum("load").cast("long").alias("load"))


def balance_table(spark: SparkSession, d: str, name: str, bits: int, depth: int, processors: list[int]) -> DataFrame:
    """Uniform against weighted cut for each number of processors."""
    work = lists.work_list(keyed_grid(spark, d, name, bits), depth)
    return metrics.summary(side_by_side(work, processors), ["strategy"])


def texec(stats: DataFrame, keys: list[str], steps: int = 200) -> DataFrame:
    """Run times under the load part of the model clock, and the gain."""
    wide = stats.groupBy(*keys).pivot("strategy", ["uniform", "weighted"]).agg(F.first("max_load") * steps)
    return wide.withColumn("improvement_pct", metrics.improvement(F.col("uniform"), F.col("weighted")))


def strategy_matrix(spark: SparkSession, d: str, name: str = "g_emb", bits: int = 6, depth: int = 1, p: int = 16, rules: tuple[str, ...] = ("prefix", "lazy", "strict", "half", "optimal")) -> DataFrame:
    """All strategies side by side on one grid, which is rastered once and summed once."""
    cells = written(keyed_grid(spark, d, name, bits))
    work = written(lists.work_list(cells, depth))
    cuts = {"uniform": baselines.uniform_curve(work, [p])}
    for rule in rules:
        cuts[rule] = balance.assign(work, [p], rule)
    loads = loads_of(work, cuts, ["P"])
    points = {
        "geometric": cells.withColumn("owner", baselines.geometric(1 << bits, p)),
        "snake": baselines.scatter_snake(cells, p),
        "hash": cells.withColumn("owner", baselines.scatter_hash(p)),
    }
    for strategy, owned in points.items():
        one = owned.groupBy("owner").agg(F.sum("w").cast("long").alias("load"))
        loads = loads.unionByName(one.select(F.lit(strategy).alias("strategy"), F.lit(p).alias("P"), "owner", "load"))
    return metrics.summary(loads, ["strategy"])


def granularity(spark: SparkSession, d: str, name: str, bits: int, processors: list[int], depths: list[int]) -> DataFrame:
    """Balance against grain size, and the bound that the heaviest grain sets; every size is summed from the finest."""
    tree = written(lists.rolled_up(keyed_grid(spark, d, name, bits), depths))
    loads = side_by_side(tree, processors, ["depth"])
    stats = metrics.summary(loads, ["strategy", "depth"])
    heaviest = tree.groupBy("depth").agg(F.max("load").alias("heaviest"))
    stats = stats.join(F.broadcast(heaviest), "depth")
    bound = F.greatest(F.col("heaviest"), F.ceil("mu_comp").cast("long"))
    return stats.select("strategy", F.expr("shiftleft(1, depth)").alias("grain"), "P", "max_load", "imbalance_pct", bound.alias("lower_bound"))


def tradeoff(spark: SparkSession, d: str, name: str, bits: int, processors: list[int], depths: list[int], clock: tuple[float, float, float] = CLOCK) -> DataFrame:
    """Model time with load, halo and block terms against grain size: fine grains balance but communicate."""
    out = None
    cells = keyed_grid(spark, d, name, bits)
    for depth in depths:
        work = lists.work_list(cells, depth)
        cuts = {"uniform": baselines.uniform_curve(work, processors), "weighted": balance.assign(work, processors)}
        for strategy, owners in cuts.items():
            load = owners.join(work, "curve").groupBy("P", "owner").agg(F.sum("load").alias("load")).groupBy("P").agg(F.max("load").alias("load"))
            placed = cells.withColumn("_g", F.shiftright("curve", 2 * depth)).join(owners.withColumnRenamed("curve", "_g"), "_g")
            halo = metrics.halo_volume(placed, ["P"]).groupBy("P").agg(F.max("halo").alias("halo"))
            blocks = owners.groupBy("P", "owner").agg(F.count("*").alias("n")).groupBy("P").agg(F.max("n").alias("blocks"))
            one = load.join(halo, "P").join(blocks, "P")
            time = metrics.model_clock(F.col("load"), F.col("halo"), F.col("blocks"), *clock)
            one = one.select(F.lit(strategy).alias("strategy"), F.lit(1 << depth).alias("grain"), "P", F.col("load").cast("long").alias("load"), "halo", "blocks", time.alias("time"))
            out = one if out is None else out.unionByName(one)
    return out


def by_epoch(spark: SparkSession, d: str, name: str, bits: int, depth: int, p: int) -> DataFrame:
    """Each epoch under the uniform cut, weights of the same epoch, and weights of the one before."""
    work = lists.work_list(epoch_grid(spark, d, name, bits), depth, ["epoch"])
    now = balance.assign(work, [p], by=["epoch"])
    before = now.withColumn("epoch", F.col("epoch") + 1)
    later = work.where("epoch > 0")
    cuts = {"uniform": baselines.uniform_curve(later, [p], ["epoch"]), "current": now.where("epoch > 0"), "lag1": before}
    return metrics.summary(loads_of(later, cuts, ["epoch", "P"]), ["strategy", "epoch"])


def epoch_texec(spark: SparkSession, d: str, name: str, bits: int, depth: int, p: int, steps: int = 20) -> DataFrame:
    """Run time over all epochs, a regrid in front of each."""
    stats = by_epoch(spark, d, name, bits, depth, p)
    total = stats.groupBy("P").pivot("strategy", ["uniform", "current", "lag1"]).agg(F.sum("max_load") * steps)
    gain = [metrics.improvement(F.col("uniform"), F.col(c)).alias(f"{c}_pct") for c in ("current", "lag1")]
    return total.select("P", *[F.col(c).cast("long").alias(c) for c in ("uniform", "current", "lag1")], *gain)


def migration(spark: SparkSession, d: str, name: str, bits: int, depth: int, p: int) -> DataFrame:
    """Grains that change owner at each regrid of the weighted cut."""
    work = lists.work_list(epoch_grid(spark, d, name, bits), depth, ["epoch"])
    shares = balance.intervals(balance.assign(work, [p], by=["epoch"]), ["epoch"])
    moves = remap.plan(shares.withColumn("epoch", F.col("epoch") + 1), shares, ["epoch"])
    return remap.volume(moves, ["epoch"], points_per_grain=1 << 2 * depth)


def hierarchy(spark: SparkSession, d: str, bits: int, levels: int, depth: int) -> DataFrame:
    """Composite grains over ``g_emb``: heavy grains carry finer levels, whose weights are not yet known.

    ``(curve, levels)`` with levels as ``(level, n_pts, w)``; a level's points number four times those of
    the level below.
    """
    from hetgrid.operators import adapt, weights

    levelled = adapt.build(lists.work_list(keyed_grid(spark, d, "g_emb", bits), depth), levels)
    n = F.col("n_pts") * F.pow(F.lit(4), F.col("level")).cast("long")
    w = F.when(F.col("level") == 0, F.col("load"))
    rows = levelled.select("curve", "level", n.cast("long").alias("n_pts"), w.cast("long").alias("w"))
    return weights.interpolate(weights.levels_of(rows))


def levels_table(spark: SparkSession, d: str, bits: int, levels: int, depth: int, processors: list[int], factor: str = "split") -> DataFrame:
    """Uniform (level-aware) against weighted cut of a multi-level grid."""
    from hetgrid.operators import weights

    grains = hierarchy(spark, d, bits, levels, depth)
    work = grains.select("curve", weights.uniform_cost().alias("n_pts"), weights.block_load(factor).alias("load"))
    return metrics.summary(side_by_side(work, processors), ["strategy"])


def scaling(spark: SparkSession, bits: int, depth: int, processors: list[int]) -> DataFrame:
    """Largest loads of the weighted cut at n and at 2n points a side, rastered apart from one field.

    ``(P, at_n, at_2n, ratio, slope)``; the slope is the power of the points a side, 2 where four times
    the points take four times the time.
    """
    out = None
    for b, name in ((bits, "at_n"), (bits + 1, "at_2n")):
        work = lists.work_list(lists.keyed(grids.g_move(spark, 1 << b, 1), b), depth)
        most = side_by_side(work, processors).where("strategy = 'weighted'").groupBy("P").agg(F.max("load").alias(name))
        out = most if out is None else out.join(most, "P")
    ratio = F.col("at_2n") / F.col("at_n")
    return out.select("P", "at_n", "at_2n", F.round(ratio, 6).alias("ratio"), F.round(F.log2(ratio), 6).alias("slope"))

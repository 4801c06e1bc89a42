"""Global and local lists of blocks along the curve.

Grains carry ``curve``, the index of the block at the minimum dimension; the block ``d`` bisections
up has index ``curve >> 2 d``.  ``by`` names the columns that tell lists apart, such as an epoch.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hetgrid.functions.curve import ORDERS


def keyed(cells: DataFrame, bits: int, order: str = "hilbert") -> DataFrame:
    """Cells with their index along the curve."""
    return cells.withColumn("curve", ORDERS[order]("i", "j", bits))


def global_list(blocks: DataFrame, partitions: int | None = None) -> DataFrame:
    """All blocks in curve order, range-partitioned, so that each partition is a contiguous share."""
    ranged = blocks.repartitionByRange(partitions, "curve") if partitions else blocks.repartitionByRange("curve")
    return ranged.sortWithinPartitions("curve")


def local_list(blocks: DataFrame, assign: DataFrame, owner: int) -> DataFrame:
    """One processor's share of the global list; the interval bounds reach the scan as filters."""
    from hetgrid.operators.balance import own

    return own(blocks, assign).where(F.col("owner") == owner)


def bisect(blocks: DataFrame, least: int = 1) -> DataFrame:
    """The four children of each block ``(curve, size)``; blocks of the least size stay whole."""
    children = F.when(
        F.col("size") >= 2 * least,
        F.transform(F.sequence(F.lit(0), F.lit(3)), lambda q: F.struct((F.col("curve") * 4 + q).alias("curve"), F.expr("size div 2").alias("size"))),
    ).otherwise(F.array(F.struct("curve", "size")))
    rest = [c for c in blocks.columns if c not in ("curve", "size")]
    return blocks.select(*rest, F.inline(children))


def can_bisect(width: Column, height: Column, least: int, most_aspect: int = 2) -> Column:
    """Whether halving both sides keeps the minimum dimension and the aspect ratio."""
    halves = F.floor(width / 2), F.floor(height / 2)
    return (F.least(*halves) >= least) & (F.greatest(*halves) <= most_aspect * F.least(*halves))


def grains(blocks: DataFrame, depth: int) -> DataFrame:
    """Blocks taken apart ``depth`` times at once; a block of index b holds the indices from b << 2 depth on."""
    first = F.shiftleft(F.col("curve").cast("long"), 2 * depth)
    last = F.shiftleft(F.col("curve").cast("long") + 1, 2 * depth) - 1
    rest = [c for c in blocks.columns if c != "curve"]
    return blocks.select(*rest, F.explode(F.sequence(first, last)).alias("curve"))


def work_list(cells: DataFrame, depth: int, by: list[str] = (), weight: str = "w") -> DataFrame:
    """Points and load of each grain of ``4 ** depth`` cells; sums are partial in each task first."""
    grain = F.shiftright("curve", 2 * depth).alias("curve")
    return cells.groupBy(*by, grain).agg(F.count("*").alias("n_pts"), F.sum(weight).cast("long").alias("load"))


def pyramid(work: DataFrame, levels: int, by: list[str] = ()) -> DataFrame:
    """Loads of all enclosing blocks, each level summed from the one below; ``depth`` 0 are the grains."""
    level = work.select(*by, F.lit(0).alias("depth"), "curve", "n_pts", "load")
    out = level
    for d in range(1, levels + 1):
        level = level.groupBy(*by, F.shiftright("curve", 2).alias("curve")).agg(F.sum("n_pts").cast("long").alias("n_pts"), F.sum("load").cast("long").alias("load"))
        level = level.select(*by, F.lit(d).alias("depth"), "curve", "n_pts", "load")
        out = out.unionByName(level)
    return out


def rolled_up(cells: DataFrame, depths: list[int], by: list[str] = (), weight: str = "w") -> DataFrame:
    """Work lists of several grain sizes at once, ``(by, depth, curve, n_pts, load)``, in one pass over the points.

    Points come down to the finest of the sizes first, so that what is spread over the sizes is small.
    """
    finest = min(depths)
    fine = work_list(cells, finest, by, weight).select("*", F.explode(F.array(*map(F.lit, depths))).alias("depth"))
    block = F.expr(f"shiftright(curve, 2 * (depth - {finest}))").alias("curve")
    return fine.groupBy(*by, "depth", block).agg(F.sum("n_pts").cast("long").alias("n_pts"), F.sum("load").cast("long").alias("load"))


def pyramid_rollup(work: DataFrame, levels: int) -> DataFrame:
    """The same for one list by a single ROLLUP over the enclosing indices."""
    names = [f"a{d}" for d in range(levels, -1, -1)]
    wide = work.select(*[F.shiftright("curve", 2 * d).alias(f"a{d}") for d in range(levels, -1, -1)], "n_pts", "load")
    summed = wide.rollup(*names).agg(F.grouping_id().alias("gid"), F.sum("n_pts").cast("long").alias("n_pts"), F.sum("load").cast("long").alias("load"))
    depth = F.length(F.regexp_replace(F.conv(F.col("gid").cast("string"), 10, 2), "0", "")).cast("int")
    return summed.where(F.col(f"a{levels}").isNotNull()).select(depth.alias("depth"), F.coalesce(*reversed([F.col(n) for n in names])).alias("curve"), "n_pts", "load")


def classify(blocks: DataFrame) -> DataFrame:
    """``simple`` blocks have the base level only, ``composite`` ones every level above their footprint too."""
    return blocks.withColumn("kind", F.when(F.size("levels") == 1, "simple").otherwise("composite"))


def diff(previous: DataFrame, current: DataFrame, keys: list[str]) -> DataFrame:
    """``existing``, ``new`` and ``gone`` blocks of two lists; a key that is null equals another null."""
    old = previous.select(*keys, F.lit(True).alias("_old")).distinct()
    now = current.select(*[F.col(k).alias(f"_{k}") for k in keys], F.lit(True).alias("_now")).distinct()
    same = reduce(Column.__and__, [F.col(k).eqNullSafe(F.col(f"_{k}")) for k in keys])
    status = F.when(F.col("_old") & F.col("_now"), "existing").when(F.col("_now"), "new").otherwise("gone")
    return old.join(now, same, "full_outer").select(*[F.coalesce(k, f"_{k}").alias(k) for k in keys], status.alias("status"))


def local_work(work: DataFrame, owners: DataFrame, by: list[str] = ()) -> DataFrame:
    """Each owner's grains and loads."""
    return work.join(owners, [*by, "curve"]).select(*by, "owner", "curve", "n_pts", "load")


def global_work(parts: list[DataFrame]) -> DataFrame:
    """Local work lists one after another."""
    out = parts[0].drop("owner")
    for part in parts[1:]:
        out = out.unionByName(part.drop("owner"))
    return out

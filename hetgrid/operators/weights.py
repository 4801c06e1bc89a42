"""The workload function: attaching observed weights, weights of new refinements, loads over levels.

A composite grain carries ``levels``, an array of ``(level, n_pts, w)`` sorted by level, where ``w`` is
the summed weight of the level's points in the grain or null where the level is new.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: How a level's number scales its part of a load.
FACTORS = ("split", "subcycle", "none")


def attach(grains: DataFrame, observed: DataFrame, keys: list[str], default: int | None = 1) -> DataFrame:
    """Observed weights of existing blocks; a point never seen weighs ``default``, or stays unknown with None."""
    seen = grains.join(observed, keys, "left")
    return seen if default is None else seen.withColumn("w", F.coalesce("w", F.lit(default).cast("long")))


def levels_of(rows: DataFrame, by: list[str] = ()) -> DataFrame:
    """``(by, curve, level, n_pts, w)`` rows packed into one row a grain; few rows a grain, one for each level."""
    packed = F.array_sort(F.collect_list(F.struct("level", "n_pts", "w"))).alias("levels")
    return rows.groupBy(*by, "curve").agg(packed)


def interpolate(grains: DataFrame) -> DataFrame:
    """Fill new levels from coarse to fine with the mean weight of the next coarser level in the grain.

    The sum of a filled level is mean times count, rounded half up in integers; a grain whose base
    level is new weighs 1 a point.
    """
    none = F.array().cast("array<struct<level:int,n_pts:bigint,w:bigint>>")

    def step(done: Column, x: Column) -> Column:
        start = F.array(F.struct(x["level"].cast("int").alias("level"), x["n_pts"].cast("long").alias("n_pts"), F.coalesce(x["w"], x["n_pts"]).cast("long").alias("w")))
        below = F.get(done, F.size(done) - 1)
        twice = 2 * x["n_pts"] * below["w"] + below["n_pts"]
        mean = (twice - twice % (2 * below["n_pts"])).cast("decimal(38,0)") / (2 * below["n_pts"])
        w = F.coalesce(x["w"], mean.cast("long")).cast("long")
        more = F.concat(done, F.array(F.struct(x["level"].cast("int").alias("level"), x["n_pts"].cast("long").alias("n_pts"), w.alias("w"))))
        return F.when(F.size(done) == 0, start).otherwise(more)

    return grains.withColumn("levels", F.aggregate("levels", none, step))


def interpolate_cells(fine: DataFrame, coarse: DataFrame, factor: int = 2, reset: bool = False) -> DataFrame:
    """Variant by cell: a new point takes the weight of the coarse point under it, or 1 with ``reset``."""
    parent = coarse.select(F.col("i").alias("_pi"), F.col("j").alias("_pj"), F.col("w").alias("_pw"))
    up = fine.withColumn("_pi", F.expr(f"i div {factor}").cast("int")).withColumn("_pj", F.expr(f"j div {factor}").cast("int"))
    joined = up.join(parent, ["_pi", "_pj"], "left")
    new = F.lit(1).cast("long") if reset else F.coalesce("_pw", F.lit(1).cast("long"))
    return joined.withColumn("w", F.coalesce("w", new)).drop("_pi", "_pj", "_pw")


def interpolate_bilinear(fine: DataFrame, coarse: DataFrame, factor: int = 2) -> DataFrame:
    """Variant by cell: nine, three, three and one sixteenths of the four nearest coarse points, rounded half up.

    Beyond the rim the nearest coarse point stands in.
    """
    if factor != 2:
        raise ValueError("bilinear interpolation is written for a factor of 2")
    most = coarse.agg(F.max("i").alias("_mi"), F.max("j").alias("_mj"))
    rows = fine.join(F.broadcast(most))
    near = {c: F.expr(f"{c} div 2").cast("int") for c in "ij"}
    far = {c: F.least(F.col(f"_m{c}"), F.greatest(F.lit(0), near[c] + F.col(c) % 2 * 2 - 1)) for c in "ij"}
    parts = F.array(
        *[F.struct(a["i"].alias("_pi"), b["j"].alias("_pj"), F.lit(k).alias("_k")) for a, b, k in ((near, near, 9), (far, near, 3), (near, far, 3), (far, far, 1))]
    )
    parent = coarse.select(F.col("i").alias("_pi"), F.col("j").alias("_pj"), F.col("w").alias("_pw"))
    keys = ["i", "j", "w"]
    spread = rows.select(*keys, F.inline(parts)).join(parent, ["_pi", "_pj"])
    summed = spread.groupBy(*keys).agg(F.sum(F.col("_k") * F.col("_pw")).alias("_s"))
    return summed.select("i", "j", F.coalesce("w", F.expr("(2 * _s + 16) div 32")).cast("long").alias("w"))


def block_load(factor: str = "split", base: int = 2) -> Column:
    """Load of a grain over its levels.

    ``split``: the diffusive 1 of each point counts once for each of its level's steps, the pointwise
    rest once, since only diffusion recurses.  ``subcycle``: the whole weight counts for each step.
    ``none``: a plain sum.
    """
    if factor not in FACTORS:
        raise ValueError(f"no level factor {factor}")

    def one(x: Column) -> Column:
        steps = F.pow(F.lit(base), x["level"]).cast("long")
        if factor == "split":
            return steps * x["n_pts"] + (x["w"] - x["n_pts"])
        return steps * x["w"] if factor == "subcycle" else x["w"]

    return F.aggregate("levels", F.lit(0).cast("long"), lambda total, x: total + one(x))


def uniform_cost(base: int = 2) -> Column:
    """Cost of a grain when every point costs the same: points times steps of their level."""
    return F.aggregate("levels", F.lit(0).cast("long"), lambda total, x: total + x["n_pts"] * F.pow(F.lit(base), x["level"]).cast("long"))


def lagged(work: DataFrame, lag: int = 1) -> DataFrame:
    """Loads as they were ``lag`` epochs before; the first epochs have none and fall out."""
    return work.withColumn("epoch", F.col("epoch") + lag)


def smoothed(work: DataFrame, k: int) -> DataFrame:
    """Moving mean of the last ``k`` epochs' loads, rounded down."""
    window = Window.partitionBy("curve").orderBy("epoch").rowsBetween(-k + 1, 0)
    return work.withColumn("load", F.floor(F.avg("load").over(window)).cast("long"))


def last_known(sparse: DataFrame, epochs: DataFrame) -> DataFrame:
    """As-of join: the last weight of each cell at or before each epoch."""
    cells = sparse.select("curve").distinct()
    every = cells.join(F.broadcast(epochs))
    order = Window.partitionBy("curve").orderBy("epoch").rowsBetween(Window.unboundedPreceding, 0)
    joined = every.join(sparse, ["curve", "epoch"], "left")
    return joined.withColumn("w", F.last("w", ignorenulls=True).over(order)).where("w is not null")

"""The partitioning strategy as one plan, and simulation runs that regrid again and again.

A run has three phases between two regrids: the hierarchy follows the error estimate of the state, the
grid is cut and moved, and the steps cost what the points really cost.  The weighted strategy knows only
what it observed before the regrid; the uniform one knows points and their time steps.  What a period
costs does not depend on who computes it, so all periods are one plan and no driver loop.

Blocks of ``BLOCK`` points a side are the minimum dimension; grains of every size asked for are rolled up
from them in one pass.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hetgrid.operators import adapt, balance, lists, metrics, weights
from hetgrid.plans import sql
from hetgrid.plans.shared import written
from hetgrid.sources import grids

BLOCK, BLOCK_BITS = 4, 2
#: Jump between neighbours that asks for level 1; regrids; steps between two of them.
TOLERANCE, REGRIDS, STEPS = 3, 10, 20
#: Model clock: time a unit of load, a point on a shared side, a grain, and a point that changes owner.  The
#: price of a grain is fitted to one published cell, two levels with 64 processors and grains of 4, where both
#: strategies take about as long; all other cells follow.
CLOCK = (1, 6, 95, 2)
KEYS = ["strategy", "depth", "epoch"]
#: Published settings: bits of the base grid, levels, and the processors and grain sizes beside each other.
ONE_LEVEL = (8, 1, [8, 16, 32, 64, 128], [4, 8])
ONE_LEVEL_FINE = (9, 1, [8, 16, 32, 64, 128], [4, 8])
TWO_LEVELS = (9, 2, [64, 128], [4, 16, 32])
TWO_LEVELS_SWEEP = (9, 2, [8, 16, 32, 64, 128], [4])
THREE_LEVELS = (8, 3, [16, 64], [4, 16])


def composite_blocks(cells: DataFrame, bits: int, levels: int, by: list[str] = ("epoch",)) -> DataFrame:
    """``(by, curve, bi, bj, level, n_pts, w)``: every level of every block, with the true weight of its points.

    A finer level has four times the points of the level below, each as costly as the point under it.
    """
    by = list(by)
    place = [F.expr(f"min(i) div {BLOCK}").cast("int").alias("bi"), F.expr(f"min(j) div {BLOCK}").cast("int").alias("bj")]
    base = cells.groupBy(*by, F.shiftright("curve", 2 * BLOCK_BITS).alias("curve")).agg(F.sum("w").cast("long").alias("w"), *place)
    if levels == 1:
        found = base.withColumn("level", F.lit(0))
    else:
        found = base.join(adapt.error_levels(cells, 1 << bits, levels, TOLERANCE, BLOCK, by=by), [*by, "bi", "bj"])
    more = F.pow(F.lit(4), F.col("level")).cast("long")
    return found.select(*by, "curve", "bi", "bj", "level", (BLOCK * BLOCK * more).alias("n_pts"), (F.col("w") * more).alias("w"))


def work_of(blocks: DataFrame, observed: DataFrame, by: list[str], depths: list[int]) -> DataFrame:
    """The work list of one regrid, for each grain size: ``(depth, by, curve, gi, gj, cost, load, actual, blocks)``.

    Blocks that exist on both sides of the regrid keep their observed weight, new levels take the mean of
    the level below them, and a block never seen weighs 1 a point.  ``cost`` is what the uniform cut
    believes, ``load`` what the weighted one expects and ``actual`` what the period will cost.
    """
    known = observed.select(*by, "curve", "level", "w")
    fresh = blocks.withColumnRenamed("w", "_true")
    rows = weights.attach(fresh, known, [*by, "curve", "level"], default=None)
    steps = F.pow(F.lit(2), F.col("level")).cast("long")
    true = F.sum(steps * F.col("n_pts") + F.col("_true") - F.col("n_pts")).cast("long").alias("actual")
    packed = rows.groupBy(*by, "curve", "bi", "bj").agg(F.array_sort(F.collect_list(F.struct("level", "n_pts", "w"))).alias("levels"), true)
    filled = weights.interpolate(packed)
    each = filled.select(*by, "curve", "bi", "bj", weights.uniform_cost().alias("cost"), weights.block_load("split").alias("load"), "actual")
    spread = each.select("*", F.explode(F.array(*map(F.lit, depths))).alias("depth"))
    up = F.col("depth") - BLOCK_BITS
    spread = spread.withColumn("_up", F.pow(F.lit(2), up).cast("int"))
    grain = F.expr("curve div (cast(_up as bigint) * _up)").alias("curve")
    return spread.groupBy("depth", *by, grain, F.expr("cast(bi div _up as int)").alias("gi"), F.expr("cast(bj div _up as int)").alias("gj")).agg(
        *[F.sum(c).cast("long").alias(c) for c in ("cost", "load", "actual")]
    )


def weighted_curve(blocks: DataFrame, observed: DataFrame, processors: list[int], by: list[str], depths: list[int]) -> DataFrame:
    """The whole strategy at a regrid: attach, interpolate, sum over grains, cut, share out; ``(strategy, ...)``.

    The uniform cut of the same list stands beside the weighted one.  Returns ``(strategy, depth, by, P,
    curve, owner, gi, gj, actual)``.
    """
    work = work_of(blocks, observed, by, depths)
    sides = F.array(*[F.struct(F.lit(k).alias("strategy"), F.col(c).alias("weight")) for k, c in (("uniform", "cost"), ("weighted", "load"))])
    both = work.select("depth", *by, "curve", "gi", "gj", "actual", F.inline(sides))
    return balance.assign_prefix(both, processors, ["strategy", "depth", *by], "weight", ["gi", "gj", "actual"])


def periods(cells: DataFrame, bits: int, levels: int, processors: list[int], depths: list[int], never_again: bool = False) -> DataFrame:
    """Owners of all grains in every period of a run; with ``never_again`` also the uniform cut of the start kept throughout."""
    # read twice below, and what comes out several times: both are written, so no plan repeats them
    blocks = written(composite_blocks(cells, bits, levels))
    observed = blocks.withColumn("epoch", F.col("epoch") + 1)
    owned = weighted_curve(blocks, observed, processors, ["epoch"], depths)
    if never_again:
        first = owned.where("strategy = 'uniform' and epoch = 0").select("depth", "P", "curve", "owner")
        kept = owned.where("strategy = 'uniform'").drop("owner").join(first, ["depth", "P", "curve"]).withColumn("strategy", F.lit("uniform_once"))
        owned = owned.unionByName(kept)
    return written(owned)


def costs(owned: DataFrame) -> DataFrame:
    """``(strategy, depth, epoch, P, owner, load, halo, grains)`` of each processor and period.

    A shared side between two grains of different owners costs each of them the points along it.
    """
    by = [*KEYS, "P"]
    held = owned.groupBy(*by, "owner").agg(F.sum("actual").cast("long").alias("load"), F.count("*").alias("grains"))
    places = owned.select(*by, F.col("gi").alias("i"), F.col("gj").alias("j"), "owner")
    halo = metrics.halo_volume(places, by)
    joined = held.join(halo, [*by, "owner"], "left")
    side = F.pow(F.lit(2), F.col("depth")).cast("long")
    return joined.select(*by, "owner", "load", (F.coalesce("halo", F.lit(0).cast("long")) * side).alias("halo"), "grains")


def moved(owned: DataFrame) -> DataFrame:
    """``(strategy, depth, epoch, P, moved)``: points of the base grid that change owner at each regrid."""
    keys = [*KEYS, "P", "curve"]
    before = owned.select(*[F.col(c) + 1 if c == "epoch" else F.col(c) for c in keys], F.col("owner").alias("_was")).toDF(*keys, "_was")
    gone = owned.select(*keys, "owner").join(before, keys).where("owner <> _was")
    points = F.pow(F.lit(4), F.col("depth")).cast("long")
    return gone.groupBy(*KEYS, "P").agg(F.sum(points).cast("long").alias("moved"))


def totals(owned: DataFrame, steps: int = STEPS, clock: tuple[int, int, int, int] = CLOCK) -> DataFrame:
    """Run times under the model clock, ``(strategy, grain, P, time, load_time, wait, halo, moved)``.

    A step takes as long as its slowest processor; ``load_time`` has the load alone, ``wait`` is the time
    that a processor waits on average, and every regrid costs its moved points, shared by all processors.
    """
    a, h, g, m = clock
    each = costs(owned)
    own = F.col("load") * a + F.col("halo") * h + F.col("grains") * g
    by = [*KEYS, "P"]
    period = each.groupBy(*by).agg(F.max(own).alias("slowest"), F.max("load").alias("most"), F.sum(own).alias("_all"), F.max("halo").alias("halo"))
    rows = period.join(moved(owned), by, "left")
    points = F.coalesce("moved", F.lit(0).cast("long"))
    total = rows.groupBy("strategy", F.pow(F.lit(2), F.col("depth")).cast("int").alias("grain"), "P").agg(
        (F.sum("slowest") * steps).alias("_steps"), (F.sum("most") * steps * a).cast("long").alias("load_time"), (F.sum("_all") * steps).alias("_all"), F.sum("halo").cast("long").alias("halo"), F.sum(points).cast("long").alias("moved")
    )
    return total.select(
        "strategy", "grain", "P", F.round(F.col("_steps") + F.col("moved") * m / F.col("P"), 3).alias("time"), "load_time", F.round(F.col("_steps") - F.col("_all") / F.col("P"), 3).alias("wait"), "halo", "moved"
    )


def run(spark: SparkSession, bits: int, levels: int, processors: list[int], grain_sizes: list[int], never_again: bool = False, regrids: int = REGRIDS, clock: tuple[int, int, int, int] = CLOCK) -> DataFrame:
    """Moving hot spots under both strategies, for every number of processors and grain size."""
    cells = lists.keyed(grids.g_move(spark, 1 << bits, regrids + 1), bits)
    depths = [g.bit_length() - 1 for g in grain_sizes]
    return totals(periods(cells, bits, levels, processors, depths, never_again), clock=clock)


def gains(table: DataFrame) -> DataFrame:
    """``(grain, P, uniform, weighted, improvement_pct)`` of run times."""
    wide = table.groupBy("grain", "P").pivot("strategy", ["uniform", "weighted"]).agg(F.first("time"))
    return wide.withColumn("improvement_pct", metrics.improvement(F.col("uniform"), F.col("weighted")))


# ---------------------------------------------------------------- the same in SQL


def run_sql(bits: int, levels: int, processors: list[int], grain_sizes: list[int], never_again: bool = False, regrids: int = REGRIDS, clock: tuple[int, int, int, int] = CLOCK) -> dict[str, str]:
    """Parts whose last, ``totals``, has the columns of ``totals``."""
    n = 1 << bits
    near = {c: f"coalesce({f}(w) OVER (PARTITION BY epoch, {p} ORDER BY {o}), w)" for c, f, p, o in (("w_", "lag", "j", "i"), ("e_", "lead", "j", "i"), ("s_", "lag", "i", "j"), ("n_", "lead", "i", "j"))}
    parts = sql.keyed(sql.epoch_cells("g_move", n, regrids + 1), bits)
    parts["worst"] = f"SELECT epoch, curve >> {2 * BLOCK_BITS} AS curve, CAST(min(i) // {BLOCK} AS INT) AS bi, CAST(min(j) // {BLOCK} AS INT) AS bj, CAST(sum(w) AS BIGINT) AS w, max(err) AS err FROM (SELECT epoch, curve, i, j, w, greatest({', '.join(f'abs({x} - w)' for x in near.values())}) AS err FROM keyed) GROUP BY ALL"
    parts["lev0"] = "SELECT epoch, bi, bj FROM worst"
    for k in range(1, levels):
        parts[f"lev{k}"] = f"""SELECT epoch, bi, bj FROM lev{k - 1} SEMI JOIN (SELECT DISTINCT epoch, bi + a AS bi, bj + b AS bj FROM worst, (VALUES (-1), (0), (1)) x(a), (VALUES (-1), (0), (1)) y(b) WHERE err > {TOLERANCE * 2 ** (k - 1)}) g USING (epoch, bi, bj)"""
    parts["rows_"] = " UNION ALL ".join(f"SELECT epoch, curve, bi, bj, {k} AS level, {16 * 4**k}::BIGINT AS n_pts, w * {4**k} AS w FROM worst JOIN lev{k} USING (epoch, bi, bj)" for k in range(levels))
    parts["seen_"] = "SELECT r.*, o.w AS was FROM rows_ r LEFT JOIN rows_ o ON o.epoch + 1 = r.epoch AND o.curve = r.curve AND o.level = r.level"
    parts["fill0"] = "SELECT epoch, curve, bi, bj, level, n_pts, w, coalesce(was, n_pts) AS guess FROM seen_ WHERE level = 0"
    for k in range(1, levels):
        parts[f"fill{k}"] = f"SELECT s.epoch, s.curve, s.bi, s.bj, s.level, s.n_pts, s.w, coalesce(s.was, (2 * s.n_pts * f.guess + f.n_pts) // (2 * f.n_pts)) AS guess FROM seen_ s JOIN fill{k - 1} f USING (epoch, curve) WHERE s.level = {k}"
    filled = " UNION ALL ".join(f"SELECT * FROM fill{k}" for k in range(levels))
    sizes = ", ".join(f"({g.bit_length() - 1})" for g in grain_sizes)
    load = "CAST(sum((1 << level) * n_pts + {} - n_pts) AS BIGINT)"
    parts["work_"] = f"""SELECT depth, epoch, curve >> (2 * (depth - {BLOCK_BITS})) AS curve, bi >> (depth - {BLOCK_BITS}) AS gi, bj >> (depth - {BLOCK_BITS}) AS gj,
CAST(sum(n_pts * (1 << level)) AS BIGINT) AS cost, {load.format("guess")} AS load, {load.format("w")} AS actual FROM ({filled}), (VALUES {sizes}) d(depth) GROUP BY ALL"""
    over = "PARTITION BY depth, epoch, P"
    counts = ", ".join(f"({p})" for p in processors)
    parts["cut_"] = " UNION ALL ".join(f"SELECT '{k}' AS strategy, depth, epoch, P, curve, gi, gj, actual, {sql.middle(c, 'P', over)} AS owner FROM work_, (VALUES {counts}) p(P)" for k, c in (("uniform", "cost"), ("weighted", "load")))
    once = " UNION ALL SELECT 'uniform_once', c.depth, c.epoch, c.P, c.curve, c.gi, c.gj, c.actual, f.owner FROM cut_ c JOIN cut_ f ON f.strategy = 'uniform' AND f.epoch = 0 AND f.depth = c.depth AND f.P = c.P AND f.curve = c.curve WHERE c.strategy = 'uniform'"
    parts["owned"] = "SELECT * FROM cut_" + once * never_again
    keys = "strategy, depth, epoch, P"
    same = " AND ".join(f"a.{k} = b.{k}" for k in keys.split(", "))
    a, h, g, m = clock
    parts["sides"] = " UNION ALL ".join(f"SELECT a.strategy, a.depth, a.epoch, a.P, a.owner AS one, b.owner AS two FROM owned a JOIN owned b ON {same} AND a.gi + {di} = b.gi AND a.gj + {dj} = b.gj WHERE a.owner <> b.owner" for di, dj in ((1, 0), (0, 1)))
    parts["halos"] = f"SELECT {keys}, owner, count(*) AS halo FROM (SELECT {keys}, one AS owner FROM sides UNION ALL SELECT {keys}, two FROM sides) GROUP BY ALL"
    parts["held_"] = f"SELECT {keys}, owner, CAST(sum(actual) AS BIGINT) AS load, count(*) AS grains FROM owned GROUP BY ALL"
    parts["each_"] = f"SELECT *, load * {a} + halo * {h} + grains * {g} AS own FROM (SELECT {keys}, owner, load, grains, CAST(coalesce(halo, 0) * (1 << depth) AS BIGINT) AS halo FROM held_ LEFT JOIN halos USING ({keys}, owner))"
    parts["moved_"] = f"SELECT {keys.replace('strategy', 'a.strategy').replace('depth', 'a.depth').replace('epoch', 'a.epoch').replace(', P', ', a.P')}, CAST(sum(1 << (2 * a.depth)) AS BIGINT) AS moved FROM owned a JOIN owned b ON {same.replace('a.epoch = b.epoch', 'a.epoch = b.epoch + 1')} AND a.curve = b.curve WHERE a.owner <> b.owner GROUP BY ALL"
    parts["period"] = f"SELECT {keys}, max(own) AS slowest, max(load) AS most, sum(own) AS every, max(halo) AS halo FROM each_ GROUP BY ALL"
    parts["totals"] = f"""SELECT strategy, CAST(1 << depth AS INT) AS grain, P, round(CAST(sum(slowest) AS BIGINT) * {STEPS} + CAST(sum(coalesce(moved, 0)) AS BIGINT) * {m} / P, 3) AS time, CAST(sum(most) * {STEPS * a} AS BIGINT) AS load_time,
round(CAST(sum(slowest) AS BIGINT) * {STEPS} - CAST(sum(every) AS BIGINT) * {STEPS} / P, 3) AS wait, CAST(sum(halo) AS BIGINT) AS halo, CAST(sum(coalesce(moved, 0)) AS BIGINT) AS moved
FROM period LEFT JOIN moved_ USING ({keys}) GROUP BY strategy, depth, P"""
    return parts


COLUMNS = "strategy, grain, P, time, load_time, wait, halo, moved"
GAINS = "SELECT grain, P, u.time AS uniform, w.time AS weighted, round(100 * (u.time - w.time) / u.time, 6) AS improvement_pct FROM (SELECT * FROM totals WHERE strategy = 'uniform') u JOIN (SELECT * FROM totals WHERE strategy = 'weighted') w USING (grain, P)"
#: Queries by name, with their SQL.
QUERIES = {
    "run_one_level": (lambda s, d: run(s, *ONE_LEVEL, never_again=True), sql.with_(f"SELECT {COLUMNS} FROM totals", **run_sql(*ONE_LEVEL, never_again=True))),
    "run_one_level_512": (lambda s, d: gains(run(s, *ONE_LEVEL_FINE)), sql.with_(GAINS, **run_sql(*ONE_LEVEL_FINE))),
    "run_two_levels": (lambda s, d: run(s, *TWO_LEVELS), sql.with_(f"SELECT {COLUMNS} FROM totals", **run_sql(*TWO_LEVELS))),
    "run_two_levels_sweep": (lambda s, d: gains(run(s, *TWO_LEVELS_SWEEP)), sql.with_(GAINS, **run_sql(*TWO_LEVELS_SWEEP))),
    "run_three_levels": (lambda s, d: gains(run(s, *THREE_LEVELS)), sql.with_(GAINS, **run_sql(*THREE_LEVELS))),
}

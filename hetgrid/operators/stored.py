"""Weights kept across steps: stored along the curve, bucketed for joins, compared between regrids, counted on the way."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Observation, Window
from pyspark.sql import functions as F

from hetgrid.operators import balance, lists, metrics, remap
from hetgrid.plans import sql
from hetgrid.plans.shared import shared_dir
from hetgrid.sources import grids, sinks
from hetgrid.sources.tables import table

QUERIES: dict = {}
BITS, DEPTH, P = 6, 1, 16
N = 1 << BITS


def _add(name: str, oracle: str | None = None):
    def keep(f):
        QUERIES[name] = (f, oracle)
        return f

    return keep


def _moving(s) -> DataFrame:
    return lists.keyed(grids.g_move(s, N), BITS)


_keyed = sql.keyed(sql.epoch_cells("g_move", N), BITS)
_work = {**_keyed, "grains": f"SELECT epoch, curve >> {2 * DEPTH} AS curve, count(*) AS n_pts, CAST(sum(w) AS BIGINT) AS load FROM keyed GROUP BY ALL"}
_cut = {**_work, "owned": f"SELECT epoch, curve, n_pts, load, {sql.middle('load', str(P), 'PARTITION BY epoch')} AS owner FROM grains"}


def interval(stored: DataFrame, epoch: int, low: int, high: int) -> DataFrame:
    """One curve interval of one epoch of a stored grid: a partition, and of it the row groups that the interval meets."""
    return stored.where((F.col("epoch") == epoch) & F.col("curve").between(low, high))


@_add("stored_interval", sql.with_("SELECT epoch, curve, w FROM keyed WHERE epoch = 3 AND curve BETWEEN 1000 AND 1999", **_keyed))
def stored_interval(s, d):
    """Weights written by epoch and along the curve, and one processor's interval read back."""
    path = f"{shared_dir(s)}/hetgrid-weights-{uuid.uuid4().hex}"
    sinks.grid(_moving(s).select("epoch", "curve", "w"), path, ["epoch"])
    return interval(s.read.parquet(path), 3, 1000, 1999).select("epoch", "curve", "w")


@_add("bucketed_update", sql.with_("SELECT a.curve AS curve, a.w AS w, b.w - a.w AS change FROM keyed a JOIN keyed b ON a.curve = b.curve WHERE a.epoch = 0 AND b.epoch = 1 AND a.w <> b.w", **_keyed))
def bucketed_update(s, d):
    """State and weights bucketed alike by the curve: the join of every step needs no shuffle."""
    cells, names = _moving(s), []
    for epoch in (0, 1):
        names.append(f"hetgrid_{uuid.uuid4().hex}")
        sinks.bucketed(cells.where(F.col("epoch") == epoch).select("curve", "w"), names[-1], 8, path=f"{shared_dir(s)}/{names[-1]}")
    a, b = (s.table(name) for name in names)
    joined = a.hint("merge").join(b.withColumnRenamed("w", "_w"), "curve")
    return joined.where("w <> _w").select("curve", "w", (F.col("_w") - F.col("w")).alias("change"))


@_add(
    "diff_null_safe",
    "SELECT coalesce(a.k, b.k) AS level, CASE WHEN a.u IS NULL THEN 'new' WHEN b.u IS NULL THEN 'gone' ELSE 'existing' END AS status "
    "FROM (SELECT DISTINCT k, 1 AS u FROM (SELECT CASE WHEN event_type <> 'error' THEN CAST(floor(value / 5) AS INT) END AS k FROM events WHERE ts < TIMESTAMP '2024-01-16')) a "
    "FULL JOIN (SELECT DISTINCT k, 1 AS u FROM (SELECT CASE WHEN event_type <> 'error' THEN CAST(floor(value / 5) AS INT) END AS k FROM events WHERE ts >= TIMESTAMP '2024-01-16')) b ON a.k IS NOT DISTINCT FROM b.k",
)
def diff_null_safe(s, d):
    """Blocks without a level are one block, not as many as there are lists.

    An event's level is its value in fives; errors have none.  The lists are those of both halves of the month.
    """
    level = F.when(F.col("event_type") != "error", F.floor(F.col("value") / 5).cast("int")).alias("level")
    rows, middle = table(s, d, "events", ["ts", "event_type", "value"]), F.lit("2024-01-16 00:00:00").cast("timestamp_ntz")
    old, new = (rows.where(some).select(level) for some in (F.col("ts") < middle, F.col("ts") >= middle))
    return lists.diff(old, new, ["level"])


def _loads(s) -> DataFrame:
    work = lists.work_list(_moving(s), DEPTH, ["epoch"])
    return balance.assign_prefix(work.withColumn("_w", F.col("load")).drop("load").withColumnRenamed("_w", "load"), [P], ["epoch"], keep=["_w"]).groupBy("epoch", "owner").agg(F.sum("_w").cast("long").alias("load"))


@_add(
    "neighbour_gap",
    sql.with_("SELECT a.epoch, a.owner, CAST(b.load - a.load AS BIGINT) AS gap FROM loads a JOIN loads b ON a.epoch = b.epoch AND a.owner + 1 = b.owner", **_cut, loads="SELECT epoch, owner, sum(load) AS load FROM owned GROUP BY ALL"),
)
def neighbour_gap(s, d):
    """What neighbours on the curve would have to shift: each processor's load beside the next one's."""
    here = _loads(s)
    after = here.select("epoch", (F.col("owner") - 1).alias("owner"), F.col("load").alias("_next"))
    return here.join(after, ["epoch", "owner"]).select("epoch", "owner", (F.col("_next") - F.col("load")).alias("gap"))


@_add(
    "load_delta",
    sql.with_("SELECT epoch, owner, CAST(load AS BIGINT) AS load, CAST(load - lag(load) OVER (PARTITION BY owner ORDER BY epoch) AS BIGINT) AS delta FROM loads", **_cut, loads="SELECT epoch, owner, sum(load) AS load FROM owned GROUP BY ALL"),
)
def load_delta(s, d):
    """Each processor's load against the one before the regrid."""
    before = F.lag("load").over(Window.partitionBy("owner").orderBy("epoch"))
    return _loads(s).select("epoch", "owner", "load", (F.col("load") - before).alias("delta"))


@_add("observed_work", sql.with_("SELECT count(*) AS points, CAST(sum(w) AS BIGINT) AS load, CAST(max(w) AS BIGINT) AS hottest FROM keyed", **_keyed))
def observed_work(s, d):
    """Counters taken while the work list is made, without another pass over the points."""
    seen = Observation("work")
    cells = _moving(s).observe(seen, F.count(F.lit(1)).alias("points"), F.sum("w").cast("long").alias("load"), F.max("w").alias("hottest"))
    lists.work_list(cells, DEPTH, ["epoch"]).write.format("noop").mode("overwrite").save()
    return s.createDataFrame([tuple(seen.get[c] for c in ("points", "load", "hottest"))], "points long, load long, hottest long")


@_add(
    "moved_scattered",
    sql.with_(
        "SELECT a.epoch, count(*) AS moved FROM (SELECT epoch + 1 AS epoch, curve, owner FROM owned) a JOIN owned b ON a.epoch = b.epoch AND a.curve = b.curve WHERE a.owner <> b.owner GROUP BY 1", **_cut
    ),
)
def moved_scattered(s, d):
    """Grains that change owner at each regrid, from owner maps that need not be contiguous."""
    work = lists.work_list(_moving(s), DEPTH, ["epoch"])
    now = balance.assign(work, [P], by=["epoch"]).drop("P")
    before = now.withColumn("epoch", F.col("epoch") + 1)
    return remap.moved_grains(before, now, ["epoch", "curve"]).groupBy("epoch").agg(F.count("*").alias("moved"))


@_add(
    "local_and_global_work",
    sql.with_("SELECT owner, count(*) AS grains, CAST(sum(load) AS BIGINT) AS load, min(curve) AS first, max(curve) AS last FROM owned WHERE epoch = 0 GROUP BY 1", **_cut),
)
def local_and_global_work(s, d):
    """Two processors' halves of the local lists laid one after another are the global list; its shares by owner."""
    work = lists.work_list(_moving(s).where("epoch = 0"), DEPTH)
    owned = lists.local_work(work, balance.assign(work, [P]).drop("P"))
    halves = [owned.where(F.col("owner") % 2 == k) for k in (0, 1)]
    whole = lists.global_work(halves)
    return whole.join(owned.select("curve", "owner"), "curve").groupBy("owner").agg(F.count("*").alias("grains"), F.sum("load").cast("long").alias("load"), F.min("curve").alias("first"), F.max("curve").alias("last"))


@_add(
    "bisection_limits",
    sql.with_(
        "SELECT w AS width, h AS height, least(w // 2, h // 2) >= 4 AND greatest(w // 2, h // 2) <= 2 * least(w // 2, h // 2) AS splits FROM boxes",
        seen=sql.observed("g_val", 128),
        boxes="SELECT CAST(max(i) - min(i) + 1 AS INT) AS w, CAST(max(j) - min(j) + 1 AS INT) AS h FROM seen GROUP BY i // 32, j // 32",
    ),
)
def bisection_limits(s, d):
    """Which blocks may be halved on both sides under the minimum dimension and the aspect ratio.

    The blocks are the boxes around the cells of user and value that hold events, one in each tile of 32 cells a side.
    """
    side = [(F.max(c) - F.min(c) + 1).cast("int").alias(name) for c, name in (("i", "width"), ("j", "height"))]
    boxes = grids.events_seen(s, d, 128).groupBy(F.expr("i div 32"), F.expr("j div 32")).agg(*side)
    return boxes.select("width", "height", lists.can_bisect(F.col("width"), F.col("height"), 4).alias("splits"))


@_add(
    "imbalance_by_epoch",
    sql.with_(f"SELECT epoch, round(100 * (max(load) / (CAST(sum(load) AS BIGINT) / {P}) - 1), 6) AS imbalance_pct FROM loads GROUP BY 1", **_cut, loads="SELECT epoch, owner, CAST(sum(load) AS BIGINT) AS load FROM owned GROUP BY ALL"),
)
def imbalance_by_epoch(s, d):
    """Imbalance of the cut with the epoch's own weights: what grains alone leave over."""
    return metrics.summary(_loads(s), ["epoch"], P).select("epoch", "imbalance_pct")

"""Names of all queries of the grid engine and their DuckDB oracles."""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from hetgrid.functions import curve, sqlapi
from hetgrid.operators import adapt, balance, baselines, lists, metrics, relops, remap, stored, weights
from hetgrid.plans import dynamic, sql
from hetgrid.plans import experiments as x
from hetgrid.rd import levels, workloads
from hetgrid.sources import grids, hotspot
from hetgrid.streaming import events as stream
from hetgrid.streaming import tracker

QUERIES: dict = {}
ORACLES: dict[str, str] = {}

#: Grid of 2 ** BITS points a side, grains of 2 ** DEPTH a side, processors.
BITS, DEPTH, P = 6, 2, 16
N = 1 << BITS
SWEEP = [8, 16, 32, 64]


def add(name: str, query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def in_list(values) -> str:
    return ", ".join(f"({v})" for v in values)


# ---------------------------------------------------------------- rasters

RASTERS = {
    "raster_line": "g_line", "raster_qty": "g_qty", "raster_orders": "g_ord", "raster_embed": "g_emb", "layout_docs": "g_doc", "layout_pages": "g_page",
    "raster_conv": "g_conv", "raster_part": "g_part", "raster_cust": "g_cust", "layout_benchmark": "g_bench", "layout_labels": "g_lab",
}
for _name, _grid in RASTERS.items():
    add(_name, lambda s, d, g=_grid: grids.GRIDS[g](s, d, N), sql.with_("SELECT i, j, w FROM cells", **sql.cells(_grid, N)))
add("raster_events_epoch", lambda s, d: grids.g_evt(s, d, 32), sql.with_("SELECT epoch, i, j, w FROM cells", **sql.epoch_cells("g_evt", 32)))
add("raster_embed_epoch", lambda s, d: grids.g_emb_epochs(s, d, 32), sql.with_("SELECT epoch, i, j, w FROM cells", **sql.epoch_cells("g_emb", 32)))
add("moving_spots", lambda s, d: grids.g_move(s, N), sql.with_("SELECT epoch, i, j, w FROM cells", **sql.epoch_cells("g_move", N)))

# ---------------------------------------------------------------- curves

_curve = {"hc": sql.curve(7), "grid": sql.grid(128)}
_hilbert = "SELECT x AS i, y AS j, d AS curve FROM hc WHERE k = 7"


def _skeleton(s, d):
    return grids.skeleton(s, 128)


add(
    "hilbert_cells",
    lambda s, d: grids.events_seen(s, d, 128).select("i", "j", curve.hilbert("i", "j", 7).alias("curve")),
    sql.with_("SELECT s.i, s.j, h.d AS curve FROM seen s JOIN hc h ON h.k = 7 AND h.x = s.i AND h.y = s.j", hc=sql.curve(7), seen=sql.observed("g_val", 128)),
)
add(
    "hilbert_parent",
    lambda s, d: _skeleton(s, d).groupBy(curve.ancestor(curve.hilbert("i", "j", 7), 1).alias("parent")).agg(F.min("i").alias("lo_i"), F.min("j").alias("lo_j"), F.count("*").alias("children")),
    sql.with_("SELECT d >> 2 AS parent, min(x) AS lo_i, min(y) AS lo_j, count(*) AS children FROM hc WHERE k = 7 GROUP BY 1", **_curve),
)
add(
    "hilbert_inverse",
    lambda s, d: s.range(1 << 14).select(F.col("id").alias("curve"), *[c.cast("int").alias(n) for c, n in zip(curve.unhilbert("id", 7), "ij", strict=True)]),
    sql.with_("SELECT d AS curve, x AS i, y AS j FROM hc WHERE k = 7", **_curve),
)
add(
    "morton_cells",
    lambda s, d: _skeleton(s, d).withColumn("curve", curve.morton("i", "j", 7)),
    sql.with_(f"SELECT i, j, CAST({' + '.join(f'((i >> {b}) & 1) * {1 << 2 * b + 1} + ((j >> {b}) & 1) * {1 << 2 * b}' for b in range(7))} AS BIGINT) AS curve FROM grid", grid=sql.grid(128)),
)
add("rowmajor_cells", lambda s, d: _skeleton(s, d).withColumn("curve", curve.rowmajor("i", "j", 7)), sql.with_("SELECT i, j, CAST(i * 128 + j AS BIGINT) AS curve FROM grid", grid=sql.grid(128)))
add(
    "curve_path",
    lambda s, d: lists.keyed(grids.events_seen(s, d, 16), 4).select("curve", curve.path4("curve", 4).alias("path")),
    sql.with_(
        "SELECT c AS curve, concat(c // 64, c // 16 % 4, c // 4 % 4, c % 4) AS path FROM (SELECT h.d AS c FROM seen s JOIN hc h ON h.k = 4 AND h.x = s.i AND h.y = s.j)",
        seen=sql.observed("g_val", 16), hc=sql.curve(4),
    ),
)

# ---------------------------------------------------------------- lists

_emb = sql.grains(sql.cells("g_emb", N), BITS, DEPTH)


def emb_work(s, d, depth=DEPTH):
    return lists.work_list(x.keyed_grid(s, d, "g_emb", BITS), depth)


add("curve_list", lambda s, d: lists.global_list(x.keyed_grid(s, d, "g_line", 3)).select("curve", "i", "j", "w"), sql.with_("SELECT curve, i, j, w FROM keyed", **sql.keyed(sql.cells("g_line", 8), 3)))
add(
    "grain_count",
    lambda s, d: lists.grains(lists.keyed(grids.events_seen(s, d, 16), 4), 2).agg(F.count("*").alias("grains"), F.min("curve").alias("first"), F.max("curve").alias("last")),
    sql.with_(
        "SELECT count(*) AS grains, CAST(min(h.d * 16 + q) AS BIGINT) AS first, CAST(max(h.d * 16 + q) AS BIGINT) AS last FROM seen s JOIN hc h ON h.k = 4 AND h.x = s.i AND h.y = s.j, range(16) t(q)",
        seen=sql.observed("g_val", 16), hc=sql.curve(4),
    ),
)


def _sized_blocks(s, d):
    """Grains of user and value as blocks ``(curve, size)``: 4 points a side below the mean load, twice as many at it, at 2 and at 4 times it."""
    work = lists.work_list(x.keyed_grid(s, d, "g_val", BITS), DEPTH)
    every = work.agg(F.count("*").alias("n"), F.sum("load").alias("most"))
    heavy = F.col("load") * F.col("n")
    size = F.when(heavy < F.col("most"), 4).when(heavy < 2 * F.col("most"), 8).when(heavy < 4 * F.col("most"), 16).otherwise(32)
    return work.join(F.broadcast(every)).select("curve", size.alias("size"))


add(
    "bisect_blocks",
    lambda s, d: lists.bisect(_sized_blocks(s, d), 4),
    sql.with_(
        "SELECT CASE WHEN size >= 8 THEN c * 4 + q ELSE c END AS curve, CASE WHEN size >= 8 THEN size // 2 ELSE size END AS size FROM sized, range(4) u(q) WHERE size >= 8 OR q = 0",
        **sql.grains(sql.cells("g_val", N), BITS, DEPTH),
        sized="SELECT curve AS c, CAST(4 * (CASE WHEN load * n < most THEN 1 WHEN load * n < 2 * most THEN 2 WHEN load * n < 4 * most THEN 4 ELSE 8 END) AS INT) AS size FROM grains, (SELECT count(*) AS n, CAST(sum(load) AS BIGINT) AS most FROM grains)",
    ),
)
add("grain_loads", emb_work, sql.with_("SELECT curve, n_pts, load FROM grains", **_emb))
_pyramid = " UNION ALL ".join(f"SELECT {k} AS depth, curve >> {2 * k} AS curve, CAST(sum(n_pts) AS BIGINT) AS n_pts, CAST(sum(load) AS BIGINT) AS load FROM grains GROUP BY ALL" for k in range(4))
add("block_pyramid", lambda s, d: lists.pyramid(emb_work(s, d), 3), sql.with_(_pyramid, **_emb))
add("sum_of_parts", lambda s, d: lists.pyramid_rollup(emb_work(s, d), 3), sql.with_(_pyramid, **_emb))
add(
    "simple_composite",
    lambda s, d: lists.classify(x.hierarchy(s, d, BITS, 3, DEPTH)).select("curve", F.size("levels").alias("n_levels"), "kind"),
    sql.with_("SELECT curve, CAST(count(*) AS INT) AS n_levels, CASE WHEN count(*) = 1 THEN 'simple' ELSE 'composite' END AS kind FROM lev GROUP BY 1", **_emb, lev=(_lev := "SELECT curve, load, n_pts, 0 AS level FROM grains UNION ALL SELECT curve, load, n_pts, 1 FROM grains WHERE load * (SELECT count(*) FROM grains) >= 2 * (SELECT sum(load) FROM grains) UNION ALL SELECT curve, load, n_pts, 2 FROM grains WHERE load * (SELECT count(*) FROM grains) >= 4 * (SELECT sum(load) FROM grains)")),
)


def heavy_cells(s, d, epoch):
    return grids.g_move(s, N).where((F.col("epoch") == epoch) & (F.col("w") > 20)).select("i", "j")


_heavy = "(SELECT i, j FROM cells WHERE epoch = {} AND w > 20)"
_diff = "SELECT coalesce(a.i, b.i) AS i, coalesce(a.j, b.j) AS j, CASE WHEN a.i IS NULL THEN '{new}' WHEN b.i IS NULL THEN '{gone}' ELSE '{same}' END AS {col} FROM " + _heavy.format(0) + " a FULL JOIN " + _heavy.format(3) + " b ON a.i = b.i AND a.j = b.j"
add("list_diff", lambda s, d: lists.diff(heavy_cells(s, d, 0), heavy_cells(s, d, 3), ["i", "j"]), sql.with_(_diff.format(new="new", gone="gone", same="existing", col="status"), **sql.epoch_cells("g_move", N)))
add("regrid", lambda s, d: adapt.regrid(heavy_cells(s, d, 0), heavy_cells(s, d, 3), ["i", "j"]), sql.with_(_diff.format(new="created", gone="deleted", same="kept", col="change"), **sql.epoch_cells("g_move", N)))

# ---------------------------------------------------------------- weights of new levels, loads over levels

_filled = {
    **_emb,
    "lev": _lev,
    "w0": "SELECT curve, level, CAST(n_pts * (4 ** level) AS BIGINT) AS n_pts, load AS w FROM lev WHERE level = 0",
    "w1": "SELECT l.curve, l.level, CAST(l.n_pts * 4 AS BIGINT) AS n_pts, CAST((2 * (l.n_pts * 4) * w0.w + w0.n_pts) // (2 * w0.n_pts) AS BIGINT) AS w FROM lev l JOIN w0 USING (curve) WHERE l.level = 1",
    "w2": "SELECT l.curve, l.level, CAST(l.n_pts * 16 AS BIGINT) AS n_pts, CAST((2 * (l.n_pts * 16) * w1.w + w1.n_pts) // (2 * w1.n_pts) AS BIGINT) AS w FROM lev l JOIN w1 USING (curve) WHERE l.level = 2",
    "filled": "SELECT * FROM w0 UNION ALL SELECT * FROM w1 UNION ALL SELECT * FROM w2",
}
add("interp_grain_mean", lambda s, d: x.hierarchy(s, d, BITS, 3, DEPTH).select("curve", F.inline("levels")), sql.with_("SELECT curve, level, n_pts, w FROM filled", **_filled))
for _factor, _term in (("split", "(1 << level) * n_pts + (w - n_pts)"), ("subcycle", "(1 << level) * w"), ("none", "w")):
    add(
        f"block_load_{_factor}",
        lambda s, d, f=_factor: x.hierarchy(s, d, BITS, 3, DEPTH).select("curve", weights.block_load(f).alias("load")),
        sql.with_(f"SELECT curve, CAST(sum({_term}) AS BIGINT) AS load FROM filled GROUP BY 1", **_filled),
    )
add(
    "hierarchy_cost",
    lambda s, d: x.hierarchy(s, d, BITS, 3, DEPTH).select("curve", weights.uniform_cost().alias("cost")),
    sql.with_("SELECT curve, CAST(sum(n_pts * (1 << level)) AS BIGINT) AS cost FROM filled GROUP BY 1", **_filled),
)
add(
    "space_time_ratio",
    lambda s, d: metrics.space_time_ratio(x.hierarchy(s, d, BITS, 3, DEPTH).select(F.inline("levels"))),
    sql.with_("SELECT CAST(sum(n_pts) AS BIGINT) AS points, CAST(sum(n_pts * (1 << level)) AS BIGINT) AS updates, round(sum(n_pts * (1 << level)) / sum(n_pts), 6) AS ratio FROM filled", **_filled),
)


def fine_points(s, d, n=32):
    """Points of the finer grid over the hot quarter of the coarse one; every third is known already."""
    hot = grids.g_emb(s, d, n).where("w > 1").select("i", "j")
    known = F.when((F.col("i") + 2 * F.col("j")) % 3 == 0, (F.col("i") + F.col("j")).cast("long"))
    return adapt.refine(hot).withColumn("w", known)


_emb32 = sql.cells("g_emb", 32)
_fine = {**_emb32, "fine": "SELECT CAST(c.i * 2 + a AS INT) AS i, CAST(c.j * 2 + b AS INT) AS j, CASE WHEN (c.i * 2 + a + 2 * (c.j * 2 + b)) % 3 = 0 THEN CAST(c.i * 2 + a + c.j * 2 + b AS BIGINT) END AS w FROM cells c, range(2) x(a), range(2) y(b) WHERE c.w > 1"}
add("interp_cell_parent", lambda s, d: weights.interpolate_cells(fine_points(s, d), grids.g_emb(s, d, 32)), sql.with_("SELECT f.i, f.j, coalesce(f.w, c.w) AS w FROM fine f JOIN cells c ON c.i = f.i // 2 AND c.j = f.j // 2", **_fine))
add("interp_reset_to_one", lambda s, d: weights.interpolate_cells(fine_points(s, d), grids.g_emb(s, d, 32), reset=True), sql.with_("SELECT f.i, f.j, coalesce(f.w, 1) AS w FROM fine f", **_fine))
_far = "least(31, greatest(0, f.{c} // 2 + f.{c} % 2 * 2 - 1))"
_quarter = " + ".join(f"{k} * (SELECT c.w FROM cells c WHERE c.i = {a} AND c.j = {b})" for k, a, b in ((9, "f.i // 2", "f.j // 2"), (3, _far.format(c="i"), "f.j // 2"), (3, "f.i // 2", _far.format(c="j")), (1, _far.format(c="i"), _far.format(c="j"))))
add("interp_bilinear", lambda s, d: weights.interpolate_bilinear(fine_points(s, d), grids.g_emb(s, d, 32)), sql.with_(f"SELECT f.i, f.j, CAST(coalesce(f.w, (2 * ({_quarter}) + 16) // 32) AS BIGINT) AS w FROM fine f", **_fine))
add(
    "attach_weights",
    lambda s, d: weights.attach(grids.skeleton(s, 32), grids.embedded(s, d, 32).groupBy("i", "j").agg(F.count("*").alias("w")), ["i", "j"]),
    sql.with_("SELECT g.i, g.j, coalesce(s.s // 100, 1) AS w FROM grid g LEFT JOIN seen s ON g.i = s.i AND g.j = s.j", **_emb32),
)

# ---------------------------------------------------------------- cutting

add("threshold", lambda s, d: balance.threshold(emb_work(s, d), P), sql.with_(f"SELECT sum(load) / {P} AS threshold, CAST(sum(load) AS BIGINT) AS total FROM grains", **_emb))
_prefix = f"SELECT {P} AS P, curve, {sql.middle('load', str(P))} AS owner FROM grains"
for _rule in ("prefix", "lazy"):
    add(f"assign_{_rule}", lambda s, d, r=_rule: balance.assign(emb_work(s, d), [P], r), sql.with_(_prefix, **_emb))
for _rule in ("strict", "half"):
    add(f"assign_{_rule}", lambda s, d, r=_rule: balance.assign(emb_work(s, d), [P], r), sql.with_(f"SELECT {P} AS P, curve, owner FROM walked", **_emb, **sql.walk(_rule, P)))
add("assign_strict_blocks", lambda s, d: balance.assign(emb_work(s, d), [P], "strict", unit="recursive"), sql.with_(f"SELECT {P} AS P, curve, owner FROM walked", **_emb, **sql.walk("strict", P)))
_best = {**sql.grains(sql.cells("g_emb", 32), 5, 2), "listed": "SELECT row_number() OVER (ORDER BY curve) AS pos, sum(load) OVER (ORDER BY curve) AS s FROM grains", "sums": "SELECT CAST(0 AS BIGINT) AS pos, CAST(0 AS BIGINT) AS s UNION ALL SELECT pos, CAST(s AS BIGINT) FROM listed", "b1": "SELECT pos, s AS best FROM sums"}
for _k in range(2, 9):
    _best[f"b{_k}"] = f"SELECT a.pos, min(greatest(p.best, a.s - q.s)) AS best FROM sums a JOIN b{_k - 1} p ON p.pos <= a.pos JOIN sums q ON q.pos = p.pos GROUP BY 1"


def bottleneck(s, d):
    work = lists.work_list(x.keyed_grid(s, d, "g_emb", 5), 2)
    return x.loads_of(work, {"optimal": balance.assign(work, [8], "optimal")}, ["P"]).agg(F.max("load").alias("bottleneck"))


add("assign_optimal", bottleneck, sql.with_("SELECT CAST(best AS BIGINT) AS bottleneck FROM b8 WHERE pos = (SELECT max(pos) FROM sums)", **_best))
def _bottleneck_udaf(s, d):
    """A grouped aggregate: the smallest possible largest load of eight contiguous shares of a list in curve order."""

    def smallest(loads: pd.Series) -> int:
        if len(loads) > balance.MOST_SEQUENTIAL:
            raise ValueError(f"{len(loads)} blocks in one list")
        each = loads.to_numpy()
        return int(np.bincount(balance.walk_optimal(each, 8), each).max()) if len(each) else 0

    smallest.__annotations__ = {"loads": pd.Series, "return": int}
    bottleneck = F.pandas_udf(smallest, "long")
    work = lists.work_list(x.keyed_grid(s, d, "g_emb", 5), 2)
    listed = work.agg(F.transform(F.array_sort(F.collect_list(F.struct("curve", "load"))), lambda g: g["load"]).alias("l")).select(F.explode("l").alias("load"))
    return listed.agg(bottleneck("load").alias("bottleneck"))


add("bottleneck_udaf", _bottleneck_udaf, sql.with_("SELECT CAST(best AS BIGINT) AS bottleneck FROM b8 WHERE pos = (SELECT max(pos) FROM sums)", **_best))
add(
    "share_intervals",
    lambda s, d: balance.intervals(balance.assign(emb_work(s, d), [P])),
    sql.with_("SELECT owner, min(curve) AS curve_lo, max(curve) AS curve_hi, count(*) AS grains FROM owned GROUP BY 1", **_emb, owned=_prefix),
)
add(
    "range_join_owner",
    lambda s, d: balance.own(x.keyed_grid(s, d, "g_emb", BITS), balance.intervals(balance.assign(emb_work(s, d), [P])), 2 * DEPTH).groupBy("owner").agg(F.count("*").alias("points"), F.sum("w").cast("long").alias("load")),
    sql.with_(f"SELECT owner, count(*) AS points, CAST(sum(w) AS BIGINT) AS load FROM keyed k JOIN owned o ON o.curve = k.curve >> {2 * DEPTH} GROUP BY 1", **_emb, owned=_prefix),
)

# ---------------------------------------------------------------- baselines

_uniform = f"SELECT {P} AS P, curve, {sql.middle('n_pts', str(P))} AS owner FROM grains"


def _event_points(s, d):
    """Grains of which every event is a point."""
    seen = lists.keyed(grids.events_seen(s, d, N), BITS)
    return seen.groupBy(F.shiftright("curve", 2 * DEPTH).alias("curve")).agg(F.sum("s").cast("long").alias("n_pts"))


_event_grains = f"SELECT h.d >> {2 * DEPTH} AS curve, CAST(sum(s.s) AS BIGINT) AS n_pts FROM seen s JOIN hc h ON h.k = {BITS} AND h.x = s.i AND h.y = s.j GROUP BY 1"
add("assign_uniform", lambda s, d: baselines.uniform_curve(_event_points(s, d), [P]), sql.with_(_uniform, seen=sql.observed("g_val", N), hc=sql.curve(BITS), grains=_event_grains))
add(
    "assign_geometric",
    lambda s, d: grids.g_emb(s, d, N).withColumn("owner", baselines.geometric(N, P)).groupBy("owner").agg(F.count("*").alias("points"), F.sum("w").cast("long").alias("load")),
    sql.with_(f"SELECT CAST(i * 4 // {N} * 4 + j * 4 // {N} AS INT) AS owner, count(*) AS points, CAST(sum(w) AS BIGINT) AS load FROM cells GROUP BY 1", **sql.cells("g_emb", N)),
)
_keyed = sql.keyed(sql.cells("g_emb", N), BITS)
_turn = f"(row_number() OVER (ORDER BY w DESC, curve) - 1) % {2 * P}"
_snake = f"SELECT curve, i, j, w, CAST(CASE WHEN {_turn} < {P} THEN {_turn} ELSE {2 * P - 1} - {_turn} END AS INT) AS owner FROM keyed"
add("scatter_snake", lambda s, d: baselines.scatter_snake(x.keyed_grid(s, d, "g_emb", BITS), P).select("curve", "i", "j", "w", "owner"), sql.with_(_snake, **_keyed))
add(
    "scatter_hash",
    lambda s, d: x.keyed_grid(s, d, "g_emb", BITS).select("curve", "w", baselines.scatter_hash(P).alias("owner")),
    sql.with_(f"SELECT curve, w, CAST(((curve % 1000003) * 7919 + 104729) % {P} AS INT) AS owner FROM keyed", **_keyed),
)


def _lpt(source: str, p: int) -> dict[str, str]:
    """Heaviest first to the least loaded, one recursion step an item, loads held in a list."""
    least = "list_position(r.held, list_min(r.held))"
    return {
        "items": f"SELECT row_number() OVER (ORDER BY load DESC, curve) AS pos, curve, load FROM {source}",
        "r": f"""SELECT CAST(0 AS BIGINT) AS pos, CAST(-1 AS BIGINT) AS curve, CAST(-1 AS INT) AS owner, list_transform(range({p}), lambda z: CAST(0 AS BIGINT)) AS held UNION ALL
SELECT t.pos, t.curve, CAST({least} - 1 AS INT), list_transform(range({p}), lambda z: CASE WHEN z = {least} - 1 THEN r.held[z + 1] + t.load ELSE r.held[z + 1] END) FROM r JOIN items t ON t.pos = r.pos + 1""",
    }


add("scatter_lpt", lambda s, d: baselines.scatter_lpt(emb_work(s, d), P), sql.with_("SELECT curve, owner FROM r WHERE pos > 0", **_emb, **_lpt("grains", P)))
_chunks = {**_emb, "chunked": f"SELECT curve, load, {sql.middle('n_pts', str(4 * P))} AS chunk FROM grains", "totals": "SELECT CAST(chunk AS BIGINT) AS curve, CAST(sum(load) AS BIGINT) AS load FROM chunked GROUP BY 1"}
add("overdecompose", lambda s, d: baselines.overdecompose(emb_work(s, d), P, 4), sql.with_("SELECT c.curve, c.chunk, r.owner FROM chunked c JOIN r ON r.curve = c.chunk", **_chunks, **_lpt("totals", P)))
add(
    "lockstep_gap",
    lambda s, d: baselines.lockstep_cost(grids.g_emb(s, d, N)),
    sql.with_("SELECT count(*) AS points, max(w) AS hottest, CAST(sum(w) AS BIGINT) AS split, count(*) * max(w) AS lockstep, round(count(*) * max(w) / sum(w), 6) AS ratio FROM cells", **sql.cells("g_emb", N)),
)
for _order in ("hilbert", "morton", "rowmajor"):
    _key = {"hilbert": "h.d", "rowmajor": f"c.i * {N} + c.j", "morton": " + ".join(f"((c.i >> {b}) & 1) * {1 << 2 * b + 1} + ((c.j >> {b}) & 1) * {1 << 2 * b}" for b in range(BITS))}[_order]

    def _ablation(s, d, order=_order):
        cells = lists.keyed(grids.g_emb(s, d, N), BITS, order)
        owners = balance.assign(lists.work_list(cells, DEPTH), [P])
        placed = cells.withColumn("_g", F.shiftright("curve", 2 * DEPTH)).join(owners.withColumnRenamed("curve", "_g"), "_g")
        return metrics.edge_cut(placed)

    _parts = {**sql.cells("g_emb", N), "hc": sql.curve(BITS), "keyed": f"SELECT c.*, CAST({_key} AS BIGINT) AS curve FROM cells c JOIN hc h ON h.k = {BITS} AND h.x = c.i AND h.y = c.j"}
    _parts |= {"grains": f"SELECT curve >> {2 * DEPTH} AS curve, CAST(sum(w) AS BIGINT) AS load FROM keyed GROUP BY 1", "owned": _prefix, "placed": f"SELECT k.i, k.j, o.owner FROM keyed k JOIN owned o ON o.curve = k.curve >> {2 * DEPTH}"}
    _pairs = "SELECT a.owner AS a, b.owner AS b FROM placed a JOIN placed b ON (b.i = a.i + 1 AND b.j = a.j) UNION ALL SELECT a.owner, b.owner FROM placed a JOIN placed b ON (b.i = a.i AND b.j = a.j + 1)"
    _parts["pairs"] = _pairs
    add(f"edge_cut_{_order}", _ablation, sql.with_("SELECT CAST(sum(CASE WHEN a <> b THEN 1 ELSE 0 END) AS BIGINT) AS cut, count(*) AS pairs FROM pairs", **_parts))
    if _order == "hilbert":
        _placed = _parts

# ---------------------------------------------------------------- measures


def emb_loads(s, d):
    work = emb_work(s, d)
    return x.loads_of(work, {"uniform": baselines.uniform_curve(work, [P]), "weighted": balance.assign(work, [P])}, ["P"])


_loads = {
    **_emb,
    "ou": _uniform,
    "ow": _prefix,
    "loads": f"SELECT 'uniform' AS strategy, P, owner, CAST(sum(load) AS BIGINT) AS load FROM ou JOIN grains USING (curve) GROUP BY ALL UNION ALL SELECT 'weighted', P, owner, CAST(sum(load) AS BIGINT) FROM ow JOIN grains USING (curve) GROUP BY ALL",
}
_stats = {**_loads, "stats": sql.summary("loads", "strategy, P")}
add("proc_load", emb_loads, sql.with_("SELECT strategy, P, owner, load FROM loads", **_loads))
add("proc_stats", lambda s, d: metrics.summary(emb_loads(s, d), ["strategy"]).select("strategy", "P", "mu_comp", "sigma_comp", "max_load", "min_load"), sql.with_("SELECT strategy, P, mu_comp, sigma_comp, max_load, min_load FROM stats", **_stats))
add("imbalance", lambda s, d: metrics.summary(emb_loads(s, d), ["strategy"]).select("strategy", "P", "imbalance_pct", "spread"), sql.with_("SELECT strategy, P, imbalance_pct, spread FROM stats", **_stats))
add("sync_time", lambda s, d: metrics.summary(emb_loads(s, d), ["strategy"]).select("strategy", "P", "mu_sync"), sql.with_("SELECT strategy, P, mu_sync FROM stats", **_stats))
add(
    "improvement",
    lambda s, d: x.texec(metrics.summary(emb_loads(s, d), ["strategy"]), ["P"]),
    sql.with_("SELECT P, u.max_load * 200 AS uniform, w.max_load * 200 AS weighted, round(100 * (u.max_load * 200 - w.max_load * 200) / (u.max_load * 200), 6) AS improvement_pct FROM (SELECT * FROM stats WHERE strategy = 'uniform') u JOIN (SELECT * FROM stats WHERE strategy = 'weighted') w USING (P)", **_stats),
)
add("comp_comm_ratio", lambda s, d: metrics.comp_comm_ratio(metrics.summary(emb_loads(s, d), ["strategy"])).select("strategy", "P", "ratio"), sql.with_("SELECT strategy, P, round(mu_comp / nullif(mu_sync, 0), 6) AS ratio FROM stats", **_stats))


def _bottleneck(p: int) -> dict[str, str]:
    """Parts ``b1`` to ``bp``: the smallest possible largest load of the first grains over so many processors."""
    parts = {"ahead": "SELECT row_number() OVER (ORDER BY curve) AS pos, sum(load) OVER (ORDER BY curve) AS s FROM grains"}
    parts["sums"] = "SELECT CAST(0 AS BIGINT) AS pos, CAST(0 AS BIGINT) AS s UNION ALL SELECT pos, CAST(s AS BIGINT) FROM ahead"
    parts["b1"] = "SELECT pos, s AS best FROM sums"
    for k in range(2, p + 1):
        parts[f"b{k}"] = f"SELECT a.pos, CAST(min(greatest(p.best, a.s - q.s)) AS BIGINT) AS best FROM sums a JOIN b{k - 1} p ON p.pos <= a.pos JOIN sums q ON q.pos = p.pos GROUP BY 1"
    return parts | {"optimum": f"SELECT best FROM b{p} WHERE pos = (SELECT max(pos) FROM sums)"}


def _gaps(s, d):
    """Largest load of each parallel or sequential rule over the smallest possible one."""
    work = emb_work(s, d)
    most = x.loads_of(work, {r: balance.assign(work, [P], r) for r in ("prefix", "strict", "half", "optimal")}, ["P"]).groupBy("strategy").agg(F.max("load").alias("max_load"))
    best = most.where("strategy = 'optimal'").select(F.col("max_load").alias("optimum"))
    return most.where("strategy <> 'optimal'").join(F.broadcast(best)).select("strategy", "max_load", "optimum", F.round(100 * (F.col("max_load") / F.col("optimum") - 1), 6).alias("gap_pct"))


_ends = " UNION ALL ".join(f"SELECT '{k}' AS strategy, CAST(max(l) AS BIGINT) AS max_load FROM (SELECT sum(load) l FROM {v} JOIN grains USING (curve) GROUP BY owner)" for k, v in (("prefix", "ow"), ("strict", "walked"), ("half", "half_walked")))
_half = {f"half_{k}": v.replace(" listed", " half_listed").replace("FROM r ", "FROM half_r r ").replace("half_half_", "half_") for k, v in sql.walk("half", P).items()}
add(
    "optimality_gap",
    _gaps,
    sql.with_("SELECT strategy, max_load, best AS optimum, round(100 * (max_load / best - 1), 6) AS gap_pct FROM ends, optimum", **_emb, ow=_prefix, **sql.walk("strict", P), **_half, **_bottleneck(P), ends=_ends),
)
add("weight_skew", lambda s, d: metrics.weight_skew(grids.g_emb(s, d, N)), sql.with_("SELECT count(*) AS points, max(w) AS hottest, round(max(w) / avg(w), 6) AS hot_over_mean, round(stddev_pop(w) / avg(w), 6) AS cv, CAST(quantile_cont(w, 0.5) AS DOUBLE) AS p50, CAST(quantile_cont(w, 0.99) AS DOUBLE) AS p99 FROM cells", **sql.cells("g_emb", N)))
add(
    "lorenz",
    lambda s, d: metrics.lorenz(emb_loads(s, d), ["strategy", "P"]).withColumn("rank", F.col("rank").cast("long")),
    sql.with_("SELECT strategy, P, owner, load, row_number() OVER (PARTITION BY strategy, P ORDER BY load, owner) AS rank, round(sum(load) OVER (PARTITION BY strategy, P ORDER BY load, owner ROWS UNBOUNDED PRECEDING) / sum(load) OVER (PARTITION BY strategy, P), 6) AS share FROM loads", **_loads),
)


def emb_placed(s, d):
    cells = x.keyed_grid(s, d, "g_emb", BITS).withColumn("_g", F.shiftright("curve", 2 * DEPTH))
    return cells.join(balance.assign(emb_work(s, d), [P]).withColumnRenamed("curve", "_g"), "_g")


add("halo_volume", lambda s, d: metrics.halo_volume(emb_placed(s, d)), sql.with_("SELECT owner, count(*) AS halo FROM (SELECT a AS owner FROM pairs WHERE a <> b UNION ALL SELECT b FROM pairs WHERE a <> b) GROUP BY 1", **_placed))
_merge = []
for _k in range(4):
    _blocks = f"(SELECT curve >> {2 * _k} AS c, min(owner) lo, max(owner) hi FROM owned GROUP BY 1)"
    _above = f"(SELECT curve >> {2 * _k + 2} AS c, min(owner) lo, max(owner) hi FROM owned GROUP BY 1)"
    _merge.append(f"SELECT b.lo AS owner FROM {_blocks} b JOIN {_above} u ON u.c = b.c >> 2 WHERE b.lo = b.hi" + (" AND u.lo <> u.hi" if _k < 3 else ""))
add("patches", lambda s, d: metrics.patches(balance.assign(emb_work(s, d), [P]), 3), sql.with_(f"SELECT owner, count(*) AS patches FROM ({' UNION ALL '.join(_merge)}) GROUP BY 1", **_emb, owned=_prefix))

# ---------------------------------------------------------------- epochs, migration

_ebits, _edepth = 5, 1


def _epochs(name: str) -> dict[str, str]:
    work = sql.grains(sql.epoch_cells(name, 1 << _ebits), _ebits, _edepth, by="epoch, ")
    over = "PARTITION BY epoch"
    return {
        **work,
        "ow": f"SELECT epoch, curve, {sql.middle('load', str(P), over)} AS owner FROM grains",
        "ou": f"SELECT epoch, curve, {sql.middle('n_pts', str(P), over)} AS owner FROM grains WHERE epoch > 0",
        "loads": "SELECT 'uniform' AS strategy, epoch, owner, CAST(sum(load) AS BIGINT) AS load FROM ou JOIN grains USING (epoch, curve) GROUP BY ALL UNION ALL "
        "SELECT 'current', epoch, owner, CAST(sum(load) AS BIGINT) FROM ow JOIN grains USING (epoch, curve) WHERE epoch > 0 GROUP BY ALL UNION ALL "
        "SELECT 'lag1', o.epoch + 1, owner, CAST(sum(load) AS BIGINT) FROM ow o JOIN grains g ON g.epoch = o.epoch + 1 AND g.curve = o.curve GROUP BY ALL",
        "stats": f"SELECT *, {P} AS P FROM ({sql.summary('loads', 'strategy, epoch', str(P))})",
        "spans": "SELECT epoch, owner, min(curve) lo, max(curve) hi FROM ow GROUP BY ALL",
        "moves": "SELECT b.epoch, greatest(a.lo, b.lo) AS curve_lo, least(a.hi, b.hi) AS curve_hi, a.owner AS source, b.owner AS target, least(a.hi, b.hi) - greatest(a.lo, b.lo) + 1 AS grains FROM spans a JOIN spans b ON b.epoch = a.epoch + 1 AND a.lo <= b.hi AND b.lo <= a.hi AND a.owner <> b.owner",
    }


for _suffix, _grid in (("events", "g_evt"), ("embed", "g_emb"), ("moving", "g_move")):
    _moved = "g_ship" if _suffix == "moving" else _grid
    add(f"epoch_balance_{_suffix}", lambda s, d, g=_moved: x.by_epoch(s, d, g, _ebits, _edepth, P), sql.with_("SELECT strategy, epoch, P, mu_comp, sigma_comp, max_load, min_load, mu_sync, imbalance_pct, spread FROM stats", **_epochs(_moved)))
    _sum = "(SELECT sum(max_load) * 20 FROM stats WHERE strategy = '{}')"
    _u, _c, _l = (_sum.format(k) for k in ("uniform", "current", "lag1"))
    add(
        f"epoch_texec_{_suffix}",
        lambda s, d, g=_moved: x.epoch_texec(s, d, g, _ebits, _edepth, P),
        sql.with_(f"SELECT {P} AS P, CAST(u AS BIGINT) AS uniform, CAST(c AS BIGINT) AS current, CAST(l AS BIGINT) AS lag1, round(100 * (u - c) / u, 6) AS current_pct, round(100 * (u - l) / u, 6) AS lag1_pct FROM (SELECT {_u} AS u, {_c} AS c, {_l} AS l)", **_epochs(_moved)),
    )
    add(
        f"migration_{_suffix}",
        lambda s, d, g=_grid: x.migration(s, d, g, _ebits, _edepth, P),
        sql.with_(f"SELECT epoch, CAST(sum(grains) * 4 AS BIGINT) AS points, CAST(sum(grains) * 4 * {remap.POINT_BYTES} AS BIGINT) AS bytes, count(DISTINCT source * 1000 + target) AS pairs FROM moves GROUP BY 1", **_epochs(_grid)),
    )


def _move_shares(s, d):
    work = lists.work_list(x.epoch_grid(s, d, "g_move", _ebits), _edepth, ["epoch"])
    return balance.intervals(balance.assign(work, [P], by=["epoch"]), ["epoch"])


add("migration_plan", lambda s, d: remap.plan((m := _move_shares(s, d)).withColumn("epoch", F.col("epoch") + 1), m, ["epoch"]), sql.with_("SELECT epoch, curve_lo, curve_hi, source, target, grains FROM moves", **_epochs("g_move")))
add(
    "stale_weights",
    lambda s, d: metrics.stale_ratio(weights.lagged(w := lists.work_list(x.epoch_grid(s, d, "g_move", _ebits), _edepth, ["epoch"])).where("epoch < 10").select("epoch", "curve", "load"), w.where("epoch > 0").select("epoch", "curve", "load"), ["epoch", "curve"]),
    sql.with_("SELECT CAST(sum(abs(a.load - b.load)) AS BIGINT) AS gap, CAST(sum(b.load) AS BIGINT) AS actual, round(sum(abs(a.load - b.load)) / sum(b.load), 6) AS ratio FROM grains a JOIN grains b ON b.epoch = a.epoch + 1 AND b.curve = a.curve", **_epochs("g_move")),
)
add(
    "smoothed_weights",
    lambda s, d: weights.smoothed(lists.work_list(x.epoch_grid(s, d, "g_move", _ebits), 2, ["epoch"]), 3).select("epoch", "curve", "load"),
    sql.with_("SELECT epoch, curve, CAST(floor(avg(load) OVER (PARTITION BY curve ORDER BY epoch ROWS 2 PRECEDING)) AS BIGINT) AS load FROM grains", **sql.grains(sql.epoch_cells("g_move", 32), 5, 2, by="epoch, ")),
)
add(
    "migrate_layout",
    lambda s, d: remap.migrate(x.keyed_grid(s, d, "g_emb", 5).withColumn("g", F.shiftright("curve", 2)), balance.assign(lists.work_list(x.keyed_grid(s, d, "g_emb", 5), 1), [P]).withColumnRenamed("curve", "g"), P, ["g"])
    .groupBy(F.spark_partition_id().alias("part")).agg(F.min("owner").alias("lo"), F.max("owner").alias("hi"), F.count("*").alias("points"), F.sum("w").cast("long").alias("load")),
    sql.with_("SELECT owner AS part, owner AS lo, owner AS hi, CAST(sum(n_pts) AS BIGINT) AS points, CAST(sum(load) AS BIGINT) AS load FROM owned JOIN grains USING (curve) GROUP BY owner", **sql.grains(sql.cells("g_emb", 32), 5, 1), owned=_prefix),
)

# ---------------------------------------------------------------- workloads


def _sweep(name: str, bits: int, depth: int, ps) -> dict[str, str]:
    work = sql.grains(sql.cells(name, 1 << bits), bits, depth)
    own = "SELECT P, curve, {} AS owner FROM grains, (VALUES " + in_list(ps) + ") v(P)"
    return {
        **work,
        "ou": own.format(sql.middle("n_pts", "P", "PARTITION BY P")),
        "ow": own.format(sql.middle("load", "P", "PARTITION BY P")),
        "loads": "SELECT 'uniform' AS strategy, P, owner, CAST(sum(load) AS BIGINT) AS load FROM ou JOIN grains USING (curve) GROUP BY ALL UNION ALL SELECT 'weighted', P, owner, CAST(sum(load) AS BIGINT) FROM ow JOIN grains USING (curve) GROUP BY ALL",
        "stats": sql.summary("loads", "strategy, P"),
    }


PAPER_SWEEP = [8, 16, 32, 64, 128]
for _size, _bits in ((256, 8), (512, 9)):
    for _grid in ("g_emb", "g_doc", "g_line"):
        add(f"uni{_size}_balance_{_grid[2:]}", lambda s, d, g=_grid, b=_bits: x.balance_table(s, d, g, b, 1, PAPER_SWEEP), sql.with_("SELECT strategy, P, mu_comp, sigma_comp, max_load, min_load, mu_sync, imbalance_pct, spread FROM stats", **_sweep(_grid, _bits, 1, PAPER_SWEEP)))
        add(
            f"uni{_size}_texec_{_grid[2:]}",
            lambda s, d, g=_grid, b=_bits: x.texec(x.balance_table(s, d, g, b, 1, PAPER_SWEEP), ["P"]),
            sql.with_("SELECT P, u.max_load * 200 AS uniform, w.max_load * 200 AS weighted, round(100 * (u.max_load * 200 - w.max_load * 200) / (u.max_load * 200), 6) AS improvement_pct FROM (SELECT * FROM stats WHERE strategy = 'uniform') u JOIN (SELECT * FROM stats WHERE strategy = 'weighted') w USING (P)", **_sweep(_grid, _bits, 1, PAPER_SWEEP)),
        )

_matrix = {
    **sql.grains(sql.cells("g_emb", N), BITS, 1),
    **{f"strict_{k}": v.replace(" listed", " strict_listed").replace("FROM r ", "FROM strict_r r ").replace("listed g", "strict_listed g").replace("strict_strict_", "strict_") for k, v in sql.walk("strict", P).items()},
    **{f"half_{k}": v.replace(" listed", " half_listed").replace("FROM r ", "FROM half_r r ").replace("half_half_", "half_") for k, v in sql.walk("half", P).items()},
    "turned": _snake,
}
_named = {
    "uniform": f"SELECT curve, {sql.middle('n_pts', str(P))} AS owner FROM grains",
    "prefix": f"SELECT curve, {sql.middle('load', str(P))} AS owner FROM grains",
    "lazy": f"SELECT curve, {sql.middle('load', str(P))} AS owner FROM grains",
    "strict": "SELECT curve, owner FROM strict_walked",
    "half": "SELECT curve, owner FROM half_walked",
}
_rows = [f"SELECT '{k}' AS strategy, {P} AS P, owner, CAST(sum(load) AS BIGINT) AS load FROM ({v}) JOIN grains USING (curve) GROUP BY owner" for k, v in _named.items()]
_rows.append(f"SELECT 'geometric', {P}, CAST(i * 4 // {N} * 4 + j * 4 // {N} AS INT), CAST(sum(w) AS BIGINT) FROM cells GROUP BY 3")
_rows.append(f"SELECT 'snake', {P}, owner, CAST(sum(w) AS BIGINT) FROM turned GROUP BY owner")
_rows.append(f"SELECT 'hash', {P}, CAST(((curve % 1000003) * 7919 + 104729) % {P} AS INT), CAST(sum(w) AS BIGINT) FROM keyed GROUP BY 3")
add("strategy_matrix", lambda s, d: x.strategy_matrix(s, d).where("strategy <> 'optimal'"), sql.with_(sql.summary("loads", "strategy, P"), **_matrix, loads=" UNION ALL ".join(_rows)))
_filled_up = {
    **sql.grains(sql.cells("g_emb", N), BITS, 1),
    **_bottleneck(P),
    "listed": "SELECT row_number() OVER (ORDER BY curve) AS pos, curve, CAST(load AS BIGINT) AS w FROM grains",
    "r": "SELECT CAST(0 AS BIGINT) AS pos, CAST(-1 AS BIGINT) AS curve, 0 AS p, CAST(0 AS BIGINT) AS acc, (SELECT best FROM optimum) AS most UNION ALL SELECT g.pos, g.curve, CASE WHEN r.acc = 0 OR r.acc + g.w <= r.most THEN r.p ELSE r.p + 1 END, CASE WHEN r.acc = 0 OR r.acc + g.w <= r.most THEN r.acc + g.w ELSE g.w END, r.most FROM r JOIN listed g ON g.pos = r.pos + 1",
    "loads": f"SELECT 'optimal' AS strategy, {P} AS P, r.p AS owner, CAST(sum(load) AS BIGINT) AS load FROM r JOIN grains USING (curve) WHERE r.pos > 0 GROUP BY r.p",
}
add("strategy_matrix_optimal", lambda s, d: x.strategy_matrix(s, d, rules=("optimal",)).where("strategy = 'optimal'"), sql.with_(sql.summary("loads", "strategy, P"), **_filled_up))

_sizes = [0, 1, 2, 3, 4]
_tree = " UNION ALL ".join(f"SELECT {k} AS depth, curve >> {2 * k} AS curve, count(*) AS n_pts, CAST(sum(w) AS BIGINT) AS load FROM keyed GROUP BY ALL" for k in _sizes)
_own = "SELECT depth, P, curve, {} AS owner FROM tree, (VALUES " + in_list([16, 64]) + ") v(P)"
_gran = {
    **sql.keyed(sql.cells("g_emb", N), BITS),
    "tree": _tree,
    "ou": _own.format(sql.middle("n_pts", "P", "PARTITION BY depth, P")),
    "ow": _own.format(sql.middle("load", "P", "PARTITION BY depth, P")),
    "loads": "SELECT 'uniform' AS strategy, depth, P, owner, CAST(sum(load) AS BIGINT) AS load FROM ou JOIN tree USING (depth, curve) GROUP BY ALL UNION ALL SELECT 'weighted', depth, P, owner, CAST(sum(load) AS BIGINT) FROM ow JOIN tree USING (depth, curve) GROUP BY ALL",
    "stats": sql.summary("loads", "strategy, depth, P"),
}
add(
    "granularity",
    lambda s, d: x.granularity(s, d, "g_emb", BITS, [16, 64], _sizes),
    sql.with_("SELECT strategy, CAST(1 << depth AS INT) AS grain, P, max_load, imbalance_pct, greatest((SELECT max(load) FROM tree t WHERE t.depth = s.depth), CAST(ceil(mu_comp) AS BIGINT)) AS lower_bound FROM stats s", **_gran),
)
_side = "SELECT a.strategy, a.depth, a.P, a.owner AS one, b.owner AS two FROM placed a JOIN placed b ON a.strategy = b.strategy AND a.depth = b.depth AND a.P = b.P AND a.i + {} = b.i AND a.j + {} = b.j WHERE a.owner <> b.owner"
_trade = {
    **{k: v for k, v in _gran.items() if k not in ("loads", "stats")},
    "cuts": "SELECT 'uniform' AS strategy, * FROM ou WHERE depth < 4 UNION ALL SELECT 'weighted', * FROM ow WHERE depth < 4",
    "loaded": "SELECT strategy, depth, P, max(l) AS load, max(n) AS blocks FROM (SELECT strategy, depth, P, owner, CAST(sum(load) AS BIGINT) AS l, count(*) AS n FROM cuts JOIN tree USING (depth, curve) GROUP BY ALL) GROUP BY ALL",
    "placed": "SELECT c.strategy, c.depth, c.P, k.i, k.j, c.owner FROM cuts c JOIN keyed k ON c.curve = k.curve >> (2 * c.depth)",
    "sides": f"{_side.format(1, 0)} UNION ALL {_side.format(0, 1)}",
    "rims": "SELECT strategy, depth, P, max(n) AS halo FROM (SELECT strategy, depth, P, owner, count(*) AS n FROM (SELECT strategy, depth, P, one AS owner FROM sides UNION ALL SELECT strategy, depth, P, two FROM sides) GROUP BY ALL) GROUP BY ALL",
}
add(
    "granularity_tradeoff",
    lambda s, d: x.tradeoff(s, d, "g_emb", BITS, [16, 64], [0, 1, 2, 3]),
    sql.with_("SELECT strategy, CAST(1 << depth AS INT) AS grain, P, load, halo, blocks, CAST(load * {} + halo * {} + blocks * {} AS DOUBLE) AS time FROM loaded JOIN rims USING (strategy, depth, P)".format(*x.CLOCK), **_trade),
)


def _levels_sql(levels: int, factor: str = "(1 << level) * n_pts + (w - n_pts)") -> dict[str, str]:
    own = "SELECT P, curve, {} AS owner FROM work, (VALUES " + in_list(SWEEP) + ") v(P)"
    return {
        **_filled,
        "work": f"SELECT curve, CAST(sum(n_pts * (1 << level)) AS BIGINT) AS n_pts, CAST(sum({factor}) AS BIGINT) AS load FROM filled WHERE level < {levels} GROUP BY 1",
        "ou": own.format(sql.middle("n_pts", "P", "PARTITION BY P")),
        "ow": own.format(sql.middle("load", "P", "PARTITION BY P")),
        "loads": "SELECT 'uniform' AS strategy, P, owner, CAST(sum(load) AS BIGINT) AS load FROM ou JOIN work USING (curve) GROUP BY ALL UNION ALL SELECT 'weighted', P, owner, CAST(sum(load) AS BIGINT) FROM ow JOIN work USING (curve) GROUP BY ALL",
        "stats": sql.summary("loads", "strategy, P"),
    }


for _word, _levels in (("two", 2), ("three", 3)):
    add(f"{_word}_level_balance", lambda s, d, n=_levels: x.levels_table(s, d, BITS, n, DEPTH, SWEEP), sql.with_("SELECT strategy, P, mu_comp, sigma_comp, max_load, min_load, mu_sync, imbalance_pct, spread FROM stats", **_levels_sql(_levels)))
    add(
        f"{_word}_level_texec",
        lambda s, d, n=_levels: x.texec(x.levels_table(s, d, BITS, n, DEPTH, SWEEP), ["P"]),
        sql.with_("SELECT P, u.max_load * 200 AS uniform, w.max_load * 200 AS weighted, round(100 * (u.max_load * 200 - w.max_load * 200) / (u.max_load * 200), 6) AS improvement_pct FROM (SELECT * FROM stats WHERE strategy = 'uniform') u JOIN (SELECT * FROM stats WHERE strategy = 'weighted') w USING (P)", **_levels_sql(_levels)),
    )
_scale = {"hc": sql.curve(7)}
for _n, _b in ((64, 6), (128, 7)):
    for _k, _v in sql.grains(sql.epoch_cells("g_move", _n, 1), _b, 1).items():
        if _k != "hc":
            _scale[f"{_k}_{_n}"] = re.sub(r"\b(grid|cells|keyed)\b", rf"\1_{_n}", _v)
    _scale[f"own_{_n}"] = f"SELECT P, curve, {sql.middle('load', 'P', 'PARTITION BY P')} AS owner FROM grains_{_n}, (VALUES {in_list([8, 16])}) v(P)"
    _scale[f"most_{_n}"] = f"SELECT P, CAST(max(l) AS BIGINT) AS most FROM (SELECT P, owner, sum(load) AS l FROM own_{_n} JOIN grains_{_n} USING (curve) GROUP BY ALL) GROUP BY P"
add(
    "scaling_4x",
    lambda s, d: x.scaling(s, BITS, 1, [8, 16]),
    sql.with_("SELECT P, a.most AS at_n, b.most AS at_2n, round(b.most / a.most, 6) AS ratio, round(log2(b.most / a.most), 6) AS slope FROM most_64 a JOIN most_128 b USING (P)", **_scale),
)

# ---------------------------------------------------------------- finest grid, triggers, reports


def _finest(s, d):
    """Points and point updates of the hierarchy against one grid at its finest resolution."""
    rows = metrics.space_time_ratio(x.hierarchy(s, d, BITS, 3, DEPTH).select(F.inline("levels")))
    finest = N * N * 16
    return rows.select("points", "updates", F.lit(finest).cast("long").alias("finest_points"), F.lit(finest * 4).cast("long").alias("finest_updates"), metrics.improvement(F.lit(finest * 4), F.col("updates")).alias("saved_pct"))


add(
    "finest_vs_adaptive",
    _finest,
    sql.with_(f"SELECT points, updates, CAST({N * N * 16} AS BIGINT) AS finest_points, CAST({N * N * 64} AS BIGINT) AS finest_updates, round(100 * ({N * N * 64} - updates) / {N * N * 64}, 6) AS saved_pct FROM (SELECT CAST(sum(n_pts) AS BIGINT) AS points, CAST(sum(n_pts * (1 << level)) AS BIGINT) AS updates FROM filled)", **_filled),
)
TOLERANCE = 20.0
add(
    "regrid_trigger",
    lambda s, d: x.by_epoch(s, d, "g_move", _ebits, _edepth, P).where("strategy = 'lag1'").select("epoch", "imbalance_pct", (F.col("imbalance_pct") > TOLERANCE).alias("repartition")),
    sql.with_(f"SELECT epoch, imbalance_pct, imbalance_pct > {TOLERANCE} AS repartition FROM stats WHERE strategy = 'lag1'", **_epochs("g_move")),
)
add(
    "weight_histogram",
    lambda s, d: grids.g_emb(s, d, N).groupBy(F.expr("w div 100").alias("bin")).agg(F.count("*").alias("points"), F.sum("w").cast("long").alias("load")),
    sql.with_("SELECT w // 100 AS bin, count(*) AS points, CAST(sum(w) AS BIGINT) AS load FROM cells GROUP BY 1", **sql.cells("g_emb", N)),
)
add("load_cube", lambda s, d: emb_loads(s, d).cube("strategy", "owner").agg(F.sum("load").alias("load"), F.count("*").alias("parts")), sql.with_("SELECT strategy, owner, CAST(sum(load) AS BIGINT) AS load, count(*) AS parts FROM loads GROUP BY CUBE (strategy, owner)", **_loads))
add(
    "owner_load_map",
    lambda s, d: emb_loads(s, d).groupBy("strategy").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("owner", "load")))).alias("m")).select("strategy", F.size("m").alias("owners"), F.array_max(F.map_values("m")).alias("most"), F.size(F.map_filter("m", lambda k, v: v > 500)).alias("heavy")),
    sql.with_("SELECT strategy, CAST(count(*) AS INT) AS owners, max(load) AS most, CAST(count(*) FILTER (load > 500) AS INT) AS heavy FROM loads GROUP BY 1", **_loads),
)

# ---------------------------------------------------------------- SQL functions, data source, neighbourhood balancing, state


def _from_sql(s, d):
    sqlapi.register(s, grids.g_emb(s, d, N), bits=BITS)
    return s.sql("SELECT grain_of(hilbert_key(i, j), 2) AS curve, count(*) AS n_pts, sum(w) AS load FROM grid_w GROUP BY 1")


add("sql_grain_loads", _from_sql, sql.with_("SELECT curve, n_pts, load FROM grains", **_emb))


def _bisected(s, d):
    sqlapi.register(s, bits=BITS)
    return s.sql("SELECT b.curve AS parent, c.curve, c.size FROM (SELECT id AS curve, 8 AS size FROM range(4)) b, LATERAL bisect_block(b.curve, b.size, 4) c")


add("sql_bisect_block", _bisected, "SELECT c AS parent, c * 4 + q AS curve, CAST(4 AS INT) AS size FROM range(4) t(c), range(4) u(q)")


def _spots(s, d):
    s.dataSource.register(hotspot.HotspotSource)
    return s.read.format("hotspot").option("n", N).load()


add("hotspot_source", _spots, sql.with_("SELECT i, j, w FROM cells WHERE epoch = 0", **sql.epoch_cells("g_move", N)))


def _diffused(s, d):
    """Neighbourhood-only balancing from the uniform cut; the walk is over one small list, as the rules ``strict`` and ``half`` are."""
    work = emb_work(s, d)
    return balance.assign_diffusive(work, baselines.uniform_curve(work, [P]), P, 50)


add("assign_diffusive", _diffused)


def _tracked(s, d):
    rows = stream.events(s, d).select(F.lit(0).alias("grid"), (F.col("user_id") % P).cast("int").alias("owner"), F.round(F.col("value") * 100).cast("long").alias("w"))
    return stream.finished(tracker.load_tracker(rows, P, 0.05)).drop("imbalance")


add(
    "stream_load_tracker",
    _tracked,
    f"SELECT CAST(0 AS INT) AS grid, CAST(sum(l) AS BIGINT) AS total, CAST(max(l) AS BIGINT) AS max_load, max(l) * {P} / sum(l) - 1 > 0.05 AS repartition FROM (SELECT user_id % {P} AS o, sum(CAST(round(value * 100) AS BIGINT)) AS l FROM events GROUP BY 1)",
)

# ---------------------------------------------------------------- kernel, relational surround, streams

for _module in (dynamic, workloads, levels, relops, stored, stream):
    for _name, (_query, _oracle) in _module.QUERIES.items():
        add(_name, _query, _oracle)

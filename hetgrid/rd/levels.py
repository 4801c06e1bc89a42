"""Split steps on several levels at once, and the three-phase run that cuts the grid anew.

Diffusion recurs through the levels: a level makes its step, the finer one fills its rim from it and
makes ``FACTOR`` steps of their share, and its means come down again.  The reaction is pointwise and is
called once for all levels.

A block carries an array for each level; a level that a block does not have is a copy of the one below,
which serves the neighbours as a rim and is never restricted.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hetgrid.functions.curve import hilbert
from hetgrid.operators import adapt, balance, baselines, metrics, weights
from hetgrid.plans.shared import written
from hetgrid.rd import kernel

FACTOR = 2
ROWS = "bi int, bj int, level int, finest int, temp array<double>, y array<double>, nsub array<bigint>"


def finer(v: np.ndarray) -> np.ndarray:
    """Each point's value on the points above it."""
    return np.repeat(np.repeat(v, FACTOR, axis=0), FACTOR, axis=1)


def coarser(v: np.ndarray) -> np.ndarray:
    """Means over the points above each point."""
    return v.reshape(v.shape[0] // FACTOR, FACTOR, v.shape[1] // FACTOR, FACTOR).mean(axis=(1, 3))


def diffuse(fields: list[np.ndarray], masks: list[np.ndarray], dt: float, h: float, diffusivity: float, level: int = 0) -> None:
    """One step of ``level`` and all finer ones, in place; ``masks`` mark the points that a level really has."""
    fields[level] = kernel.heun_array(fields[level], dt, h, diffusivity)
    if level + 1 == len(fields):
        return
    for _ in range(FACTOR):
        # beyond the refined region the finer level takes the coarser one's values
        fields[level + 1] = np.where(masks[level + 1], fields[level + 1], finer(fields[level]))
        diffuse(fields, masks, dt / FACTOR, h / FACTOR, diffusivity, level + 1)
    below = masks[level + 1][::FACTOR, ::FACTOR]
    fields[level] = np.where(below, coarser(fields[level + 1]), fields[level])


def split_steps(temp: list[np.ndarray], y: list[np.ndarray], masks: list[np.ndarray], dt: float, steps: int, h: float = 1.0, diffusivity: float = 1.0, method: str = "euler_adaptive") -> list[np.ndarray]:
    """Whole split steps on all levels, in place; the sub-steps that each point of each level took."""
    counts = [np.zeros(t.shape, np.int64) for t in temp]
    for _ in range(steps):
        diffuse(temp, masks, dt / 2, h, diffusivity)
        diffuse(y, masks, dt / 2, h, diffusivity)
        for level in range(len(temp)):
            temp[level], y[level], nsub = kernel.react(temp[level], y[level], dt, method)
            counts[level] += np.where(masks[level], nsub, 0)
        for level in reversed(range(len(temp) - 1)):
            below = masks[level + 1][::FACTOR, ::FACTOR]
            for v in (temp, y):
                v[level] = np.where(below, coarser(v[level + 1]), v[level])
        diffuse(temp, masks, dt / 2, h, diffusivity)
        diffuse(y, masks, dt / 2, h, diffusivity)
    return counts


def start(blocks: DataFrame, finest: DataFrame, levels: int, size: int) -> DataFrame:
    """Blocks of the base level with every level filled; ``finest`` has ``(bi, bj, finest)`` of refined blocks."""

    def fill(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for b in batch.itertuples(index=False):
                t, y = np.reshape(b.temp, (size, size)), np.reshape(b.y, (size, size))
                for level in range(levels):
                    out.append((b.bi, b.bj, level, b.finest, t.ravel(), y.ravel(), np.zeros(t.size, np.int64)))
                    t, y = finer(t), finer(y)
            yield pd.DataFrame(out, columns=[c.split()[0] for c in ROWS.split(", ")])

    joined = blocks.select("bi", "bj", "temp", "y").join(finest, ["bi", "bj"], "left")
    return joined.withColumn("finest", F.coalesce("finest", F.lit(0)).cast("int")).mapInPandas(fill, ROWS)


def advance(blocks: DataFrame, n: int, size: int, levels: int, dt: float, steps: int, method: str = "euler_adaptive") -> DataFrame:
    """Several split steps on all levels with one exchange of rims.

    A step reaches ``4 * levels`` base points far: two for each level's half step, and the finer levels
    see the coarser ones' new values.
    """
    rim = 2 * kernel.RIM * levels * steps
    if size < rim:
        raise ValueError(f"blocks must be at least as wide as the rim of {rim}")
    last = n // size - 1
    schema = "home_i int, home_j int, di int, dj int, level int, finest int, temp array<double>, y array<double>, nsub array<bigint>"

    def send(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for b in batch.itertuples(index=False):
                r, m = FACTOR**b.level, size * FACTOR**b.level
                span = {-1: slice(m - rim * r, m), 0: slice(0, m), 1: slice(0, rim * r)}
                t, y = np.reshape(b.temp, (m, m)), np.reshape(b.y, (m, m))
                for di, dj in ((di, dj) for di in (-1, 0, 1) for dj in (-1, 0, 1)):
                    if 0 <= b.bi - di <= last and 0 <= b.bj - dj <= last:
                        out.append((b.bi - di, b.bj - dj, di, dj, b.level, b.finest, t[span[di], span[dj]].ravel(), y[span[di], span[dj]].ravel(), b.nsub if di == dj == 0 else []))
            yield pd.DataFrame(out, columns=[c.split()[0] for c in schema.split(", ")])

    def step(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
        up, left = (rim if k > 0 else 0 for k in key)
        down, right = (rim if k < last else 0 for k in key)
        temp, y, masks, before, own = [], [], [], [], []
        for level in range(levels):
            r = FACTOR**level
            shape = ((up + size + down) * r, (left + size + right) * r)
            rows = {-1: slice(0, up * r), 0: slice(up * r, (up + size) * r), 1: slice((up + size) * r, None)}
            columns = {-1: slice(0, left * r), 0: slice(left * r, (left + size) * r), 1: slice((left + size) * r, None)}
            t, v, mask = np.zeros(shape), np.zeros(shape), np.zeros(shape, bool)
            for part in group[group["level"] == level].itertuples(index=False):
                at = rows[part.di], columns[part.dj]
                t[at], v[at] = (np.reshape(x, t[at].shape) for x in (part.temp, part.y))
                mask[at] = part.finest >= level
                if part.di == part.dj == 0:
                    before.append(np.asarray(part.nsub, np.int64))
                    finest = part.finest
            temp.append(t)
            y.append(v)
            masks.append(mask)
            own.append((rows[0], columns[0]))
        counts = split_steps(temp, y, masks, dt, steps, method=method)
        made = [(key[0], key[1], k, finest, temp[k][own[k]].ravel(), y[k][own[k]].ravel(), before[k] + counts[k][own[k]].ravel()) for k in range(levels)]
        return pd.DataFrame(made, columns=[c.split()[0] for c in ROWS.split(", ")])

    return blocks.mapInPandas(send, schema).groupBy("home_i", "home_j").applyInPandas(step, ROWS)


def refined(blocks: DataFrame, n: int, size: int, levels: int, tolerance: float) -> DataFrame:
    """``(bi, bj, finest)``: the levels that the base level's error estimate asks of each block."""
    base = blocks.where("level = 0").select("bi", "bj", "temp", "y", "nsub")
    points = kernel.unpack(base, size).select("i", "j", "temp")
    found = adapt.error_levels(points, n, levels, tolerance, size, "temp", "gradient", 0)
    return found.groupBy("bi", "bj").agg(F.max("level").alias("finest"))


def regridded(blocks: DataFrame, finest: DataFrame, levels: int, size: int) -> DataFrame:
    """Blocks under a new hierarchy: a level that a block keeps stays, a new one is filled from the level below."""
    named = finest.withColumnRenamed("finest", "_finest")

    def fill(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values("level")
        had, has = int(group["finest"].iloc[0]), int(group["_finest"].iloc[0])
        out, t, y = [], None, None
        for b in group.itertuples(index=False):
            m = size * FACTOR**b.level
            t, y = (np.reshape(b.temp, (m, m)), np.reshape(b.y, (m, m))) if b.level <= min(had, has) or t is None else (finer(t), finer(y))
            out.append((key[0], key[1], b.level, has, t.ravel(), y.ravel(), b.nsub))
        return pd.DataFrame(out, columns=[c.split()[0] for c in ROWS.split(", ")])

    return blocks.join(named, ["bi", "bj"]).groupBy("bi", "bj").applyInPandas(fill, ROWS)


def run(
    spark: SparkSession, n: int, steps: int, centres: list[tuple[int, int]], processors: int, levels: int = 2, size: int = 16, every: int = 2, tolerance: float = 0.05, dt: float = 0.1, width: float | None = None
) -> tuple[DataFrame, DataFrame]:
    """A run in three phases under both strategies: the last state, and ``(period, strategy, owner, load, moved)``.

    It starts on geometric tiles.  After every ``every`` steps the blocks' hierarchy follows the error, the
    weights seen in the period just ended give the weighted cut, points and their steps the uniform one,
    and the next period is charged to both.  The state does not depend on who computes it, so one
    computation serves both strategies.
    """
    kernel.check_dt(dt, 1.0, 1.0, 1)
    bits = (n // size).bit_length() - 1
    base = written(kernel.pack(kernel.hotspots(spark, n, centres, width or n / 25), size))
    first = written(base.select("bi", "bj", F.lit(0).alias("level"), F.lit(0).alias("finest"), "temp", "y", "nsub"))
    state = written(start(base, refined(first, n, size, levels, tolerance), levels, size))
    owners = {name: base.select("bi", "bj", tiles(n // size, processors)) for name in ("uniform", "weighted")}
    seen, records = None, None
    for period in range(steps // every):
        if period:
            state = written(regridded(state, refined(state, n, size, levels, tolerance), levels, size))
            work = written(_work(state, seen, size).withColumn("curve", hilbert("bi", "bj", bits)))
            fresh = {name: balance.assign(work, [processors], weight=weight).join(work.select("curve", "bi", "bj"), "curve").select("bi", "bj", "owner") for name, weight in (("uniform", "cost"), ("weighted", "load"))}
        else:
            fresh = owners
        after = written(advance(state, n, size, levels, dt, every))
        seen = written(_observed(state, after, size, every))
        loads = seen.groupBy("bi", "bj").agg(F.sum("load").cast("long").alias("load"))
        for name, now in fresh.items():
            was = owners[name].withColumnRenamed("owner", "_was")
            one = loads.join(now, ["bi", "bj"]).join(was, ["bi", "bj"]).groupBy("owner").agg(F.sum("load").cast("long").alias("load"), F.sum((F.col("owner") != F.col("_was")).cast("long")).alias("moved"))
            one = one.select(F.lit(period).alias("period"), F.lit(name).alias("strategy"), "owner", "load", "moved")
            records = one if records is None else records.unionByName(one)
        state, owners = after, {name: written(now) for name, now in fresh.items()}
    return state, records


def tiles(blocks: int, processors: int):
    """Owner of a block on equal tiles."""
    rows, columns = baselines.tiling(processors)
    return F.expr(f"cast((bi * {rows}) div {blocks} * {columns} + (bj * {columns}) div {blocks} as int)").alias("owner")


def _points(size: int):
    """Points of a block at a level."""
    return F.lit(size * size).cast("long") * F.pow(F.lit(FACTOR), 2 * F.col("level")).cast("long")


def _observed(before: DataFrame, after: DataFrame, size: int, steps: int) -> DataFrame:
    """``(bi, bj, level, w, load)`` of a period: the weight of a step, and diffusion and sub-steps of all of them."""

    def total(df: DataFrame, name: str) -> DataFrame:
        kept = df.where("level <= finest")
        return kept.select("bi", "bj", "level", F.aggregate("nsub", F.lit(0).cast("long"), lambda s, x: s + x).alias(name))

    taken = total(after, "_now").join(total(before, "_was"), ["bi", "bj", "level"])
    sub = F.col("_now") - F.col("_was")
    times = F.pow(F.lit(FACTOR), F.col("level")).cast("long")
    return taken.select("bi", "bj", "level", (_points(size) + F.expr(f"(_now - _was) div {steps}")).alias("w"), (times * _points(size) * steps + sub).alias("load"))


def _work(state: DataFrame, seen: DataFrame, size: int) -> DataFrame:
    """``(bi, bj, cost, load)`` of all blocks: levels that stayed keep their weight, new ones take the mean below."""
    rows = state.where("level <= finest").select("bi", "bj", "level", _points(size).alias("n_pts"))
    rows = weights.attach(rows, seen.select("bi", "bj", "level", "w"), ["bi", "bj", "level"], default=None)
    packed = rows.groupBy("bi", "bj").agg(F.array_sort(F.collect_list(F.struct("level", "n_pts", "w"))).alias("levels"))
    return weights.interpolate(packed).select("bi", "bj", weights.uniform_cost().alias("cost"), weights.block_load("split").alias("load"))


def table(records: DataFrame, processors: int) -> DataFrame:
    """``(strategy, period, max_load, mu_comp, imbalance_pct, moved)`` of a run."""
    moved = records.groupBy("strategy", "period").agg(F.sum("moved").alias("moved"))
    return metrics.summary(records, ["strategy", "period"], processors).select("strategy", "period", "max_load", "mu_comp", "imbalance_pct").join(moved, ["strategy", "period"])


def _three_phases(s, d):
    """The kernel on 64 points a side and two levels, cut anew after every step, under both strategies."""
    from hetgrid.rd.workloads import centres

    return table(run(s, 64, 6, centres(s, d, 64), 8, levels=2, size=8, every=1, width=3.0)[1], 8)


#: Queries by name; a kernel run is no SQL, so tests hold it against one array over the whole grid.
QUERIES = {"rd_three_phase": (_three_phases, None)}

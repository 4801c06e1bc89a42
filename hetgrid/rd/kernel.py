"""The reaction-diffusion kernel: split step, two-stage diffusion, pointwise reaction, hot-spot start.

Two forms of the state.  The point form, a row for each point, is plain columns and windows.  The
block form packs square blocks of points into arrays: a half step of diffusion exchanges rims of
width two between neighbouring blocks in one shuffle and then works inside each block, and the
reaction needs no exchange at all.

Reduced kinetics stand in for a full mechanism: a one-step Arrhenius rate consumes the species and
heats the point.  The species beside it only widen the payload.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hetgrid.operators.adapt import neighbour_values
from hetgrid.plans.shared import written
from hetgrid.sources.grids import skeleton

#: Rate constants of the one-step reaction: factor, activation and heat.
ARRHENIUS = {"factor": 4.0e3, "activation": 9.0, "heat": 1.2}
#: Largest part of the fuel that one sub-step may burn.
STEP_SHARE = 0.05
RIM = 2


# ---------------------------------------------------------------- start


def hotspots(spark: SparkSession, n: int, centres: list[tuple[int, int]], width: float, t0: float = 1.0, t1: float = 2.0) -> DataFrame:
    """``(i, j, temp, y)``: a cool grid with Gaussian spots."""
    heat = F.lit(0.0)
    for ci, cj in centres:
        r2 = (F.col("i") - ci) * (F.col("i") - ci) + (F.col("j") - cj) * (F.col("j") - cj)
        heat = heat + F.exp(-r2 / F.lit(2.0 * width * width))
    return skeleton(spark, n).select("i", "j", (F.lit(t0) + (t1 - t0) * F.least(heat, F.lit(1.0))).alias("temp"), F.lit(1.0).alias("y"))


def check_dt(dt: float, h: float, diffusivity: float, levels: int = 1, factor: int = 2) -> None:
    """Explicit two-stage diffusion is stable up to h * h / (4 D) on every level; level l takes dt / factor ** l."""
    for level in range(levels):
        most = (h / factor**level) ** 2 / (4 * diffusivity)
        if dt / factor**level > most * (1 + 1e-12):
            raise ValueError(f"dt {dt} is unstable on level {level}: at most {most * factor**level}")


def subcycle(levels: int, factor: int = 2, level: int = 0) -> list[int]:
    """Order in which levels step: each finer level takes ``factor`` steps within one of the coarser."""
    if level >= levels:
        return []
    return [level] + subcycle(levels, factor, level + 1) * factor


# ---------------------------------------------------------------- point form


def laplacian(u: DataFrame, value: str = "temp", h: float = 1.0, by: list[str] = ()) -> DataFrame:
    """``u`` with ``lap``: second-order central differences, no flux through the rim."""
    near = neighbour_values(u, value, by)
    lap = ((F.col("_w") + F.col("_e")) + (F.col("_s") + F.col("_n")) - 4 * F.col(value)) / (h * h)
    return near.select(*u.columns, lap.alias("lap"))


def heun(u: DataFrame, value: str, dt: float, h: float = 1.0, diffusivity: float = 1.0) -> DataFrame:
    """One two-stage second-order step of diffusion."""
    one = laplacian(u, value, h).withColumn("_k1", diffusivity * F.col("lap")).drop("lap")
    one = one.withColumn("_mid", F.col(value) + dt * F.col("_k1"))
    two = laplacian(one, "_mid", h).withColumn("_k2", diffusivity * F.col("lap"))
    return two.select(*[c if c != value else (F.col(value) + dt / 2 * (F.col("_k1") + F.col("_k2"))).alias(value) for c in u.columns])


def rate(temp: Column) -> Column:
    """Arrhenius rate at a temperature."""
    return F.lit(ARRHENIUS["factor"]) * F.exp(-F.lit(ARRHENIUS["activation"]) / temp)


def rate_bound(temp: Column, dt: float) -> Column:
    """Sub-steps from the rate alone, in closed form: one at least."""
    return F.greatest(F.lit(1), F.ceil(F.lit(dt) * rate(temp) / STEP_SHARE)).cast("long")


def measured(nsub: Column, steps: int = 1) -> Column:
    """Weight of a point: a diffusive 1 for each step and its sub-steps."""
    return F.lit(steps).cast("long") + nsub


# ---------------------------------------------------------------- arrays


def heun_array(v: np.ndarray, dt: float, h: float = 1.0, diffusivity: float = 1.0) -> np.ndarray:
    """The two-stage step on a whole array with no flux through its rim."""

    def lap(x: np.ndarray) -> np.ndarray:
        p = np.pad(x, 1, mode="edge")
        return ((p[:-2, 1:-1] + p[2:, 1:-1]) + (p[1:-1, :-2] + p[1:-1, 2:]) - 4 * x) / (h * h)

    k1 = diffusivity * lap(v)
    return v + dt / 2 * (k1 + diffusivity * lap(v + dt * k1))


def react(temp: np.ndarray, y: np.ndarray, dt: float, method: str = "euler_adaptive") -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Advance every point over ``dt`` with its own sub-steps; also their numbers.

    ``euler_adaptive``: explicit, each sub-step burns at most ``STEP_SHARE`` of the fuel.
    ``bdf3``: third-order implicit multistep with Newton's method on the fuel; heat follows from what
    is burnt.  Only points still on their way are worked on.
    """
    a, e, q = ARRHENIUS["factor"], ARRHENIUS["activation"], ARRHENIUS["heat"]
    temp, y = temp.astype(float).copy(), y.astype(float).copy()
    heat = temp + q * y  # constant: burning y heats by q
    left, nsub = np.full(temp.shape, float(dt)), np.zeros(temp.shape, np.int64)
    if method == "euler_adaptive":
        live = left > 0
        while live.any():
            k = a * np.exp(-e / temp[live])
            step = np.minimum(left[live], STEP_SHARE / np.maximum(k, 1e-300))
            y[live] *= 1 - k * step
            temp[live] = heat[live] - q * y[live]
            left[live] -= step
            nsub[live] += 1
            live = left > 1e-15 * dt
        return temp, y, nsub
    if method != "bdf3":
        raise ValueError(f"no method {method}")
    # the fastest rate that the point can come to sets its equal sub-steps
    peak = a * np.exp(-e / np.maximum(heat, temp))
    nsub = np.maximum(1, np.ceil(dt * peak / (4 * STEP_SHARE))).astype(np.int64)
    step = dt / nsub
    past = [y.copy(), y.copy(), y.copy()]
    for k in range(int(nsub.max(initial=0))):
        live = nsub > k
        s = step[live]
        y0, y1, y2 = (p[live] for p in past)
        if k == 0:
            base, lead = y0, 1.0
        elif k == 1:
            base, lead = (4 * y0 - y1) / 3, 2 / 3
        else:
            base, lead = (18 * y0 - 9 * y1 + 2 * y2) / 11, 6 / 11
        x = y0.copy()
        for _ in range(8):
            t = heat[live] - q * x
            r = a * np.exp(-e / t)
            g = x - base + lead * s * r * x
            slope = 1 + lead * s * r * (1 - x * e * q / (t * t))
            x = x - g / slope
        fresh = past[0].copy()
        fresh[live] = np.clip(x, 0.0, 1.0)
        past = [fresh, past[0], past[1]]
    y = past[0]
    return heat - q * y, y, nsub


# ---------------------------------------------------------------- block form

BLOCKS = "bi int, bj int, temp array<double>, y array<double>, nsub array<bigint>"


def pack(points: DataFrame, size: int) -> DataFrame:
    """Point form to block form: arrays in row order inside each block."""
    spot = [F.expr(f"{c} div {size}").cast("int").alias(f"b{c}") for c in "ij"]
    place = (F.col("i") % size) * size + F.col("j") % size
    rows = points.select(*spot, F.struct(place.alias("at"), "temp", "y").alias("x"))
    packed = rows.groupBy("bi", "bj").agg(F.array_sort(F.collect_list("x")).alias("x"))
    return packed.select("bi", "bj", F.col("x.temp").alias("temp"), F.col("x.y").alias("y"), F.array_repeat(F.lit(0).cast("long"), size * size).alias("nsub"))


def unpack(blocks: DataFrame, size: int) -> DataFrame:
    """Block form to point form."""
    rows = blocks.select("bi", "bj", F.posexplode(F.arrays_zip("temp", "y", "nsub")).alias("at", "x"))
    return rows.select(
        (F.col("bi") * size + F.expr(f"at div {size}")).cast("int").alias("i"), (F.col("bj") * size + F.col("at") % size).cast("int").alias("j"), "x.temp", "x.y", "x.nsub"
    )


def diffuse_blocks(blocks: DataFrame, n: int, size: int, dt: float, h: float = 1.0, diffusivity: float = 1.0) -> DataFrame:
    """A two-stage step on all blocks with one exchange.

    Two stages reach two points far, so each block sends its rim of width two to its eight
    neighbours; only rims travel beside the blocks themselves.
    """
    if size < RIM:
        raise ValueError("blocks must be at least as wide as the rim")
    last = n // size - 1
    kinds = {"home_i": "int", "home_j": "int", "di": "int", "dj": "int", "temp": "array<double>", "y": "array<double>", "nsub": "array<bigint>"}

    def rims(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        span = {-1: slice(size - RIM, size), 0: slice(0, size), 1: slice(0, RIM)}
        for batch in batches:
            out = []
            for b in batch.itertuples(index=False):
                t, y = np.reshape(b.temp, (size, size)), np.reshape(b.y, (size, size))
                for di in (-1, 0, 1):
                    for dj in (-1, 0, 1):
                        hi, hj = b.bi - di, b.bj - dj
                        if 0 <= hi <= last and 0 <= hj <= last:
                            out.append((hi, hj, di, dj, t[span[di], span[dj]].ravel(), y[span[di], span[dj]].ravel(), b.nsub if di == dj == 0 else []))
            yield pd.DataFrame(out, columns=list(kinds))

    def assemble(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
        wide = {c: np.full((size + 2 * RIM, size + 2 * RIM), np.nan) for c in ("temp", "y")}
        span = {-1: (slice(0, RIM), RIM), 0: (slice(RIM, RIM + size), size), 1: (slice(RIM + size, None), RIM)}
        nsub = []
        for r in group.itertuples(index=False):
            (si, ni), (sj, nj) = span[r.di], span[r.dj]
            for c in wide:
                wide[c][si, sj] = np.reshape(getattr(r, c), (ni, nj))
            if r.di == 0 and r.dj == 0:
                nsub = r.nsub
        out = {}
        for c, v in wide.items():
            rows, columns = ~np.isnan(v).all(axis=1), ~np.isnan(v).all(axis=0)
            known = v[rows][:, columns]
            # rows of the domain's rim have no neighbour and heun_array lets no flux through there
            made = heun_array(known, dt, h, diffusivity)
            top, left = (RIM if rows[0] else 0), (RIM if columns[0] else 0)
            out[c] = made[top : top + size, left : left + size].ravel()
        return pd.DataFrame({"bi": [key[0]], "bj": [key[1]], "temp": [out["temp"]], "y": [out["y"]], "nsub": [nsub]})

    sent = blocks.mapInPandas(rims, ", ".join(f"{k} {v}" for k, v in kinds.items()))
    return sent.groupBy("home_i", "home_j").applyInPandas(assemble, BLOCKS)


def react_blocks(blocks: DataFrame, dt: float, method: str = "euler_adaptive") -> DataFrame:
    """The pointwise reaction; ``nsub`` counts each point's sub-steps since the start."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for b in batch.itertuples(index=False):
                temp, y, nsub = react(np.array(b.temp), np.array(b.y), dt, method)
                out.append((b.bi, b.bj, temp, y, np.asarray(b.nsub, np.int64) + nsub))
            yield pd.DataFrame(out, columns=["bi", "bj", "temp", "y", "nsub"])

    return blocks.mapInPandas(run, BLOCKS)


def split_step(blocks: DataFrame, n: int, size: int, dt: float, h: float = 1.0, diffusivity: float = 1.0, method: str = "euler_adaptive") -> DataFrame:
    """Half a step of diffusion, a full step of reaction, half a step of diffusion."""
    half = diffuse_blocks(blocks, n, size, dt / 2, h, diffusivity)
    return diffuse_blocks(react_blocks(half, dt, method), n, size, dt / 2, h, diffusivity)


def advance_blocks(blocks: DataFrame, n: int, size: int, dt: float, steps: int, h: float = 1.0, diffusivity: float = 1.0, method: str = "euler_adaptive") -> DataFrame:
    """Several whole split steps with one exchange.

    A split step reaches four points far, so a rim of ``4 * steps`` points holds all that the block's own
    points will feel.  The rims are computed twice, by their owner and by the neighbour, in exchange
    for one shuffle instead of two a step; ``nsub`` counts the block's own points only.
    """
    rim = 2 * RIM * steps
    if size < rim:
        raise ValueError(f"blocks must be at least as wide as the rim of {rim}")
    last = n // size - 1
    schema = "home_i int, home_j int, di int, dj int, temp array<double>, y array<double>, nsub array<bigint>"

    def send(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        span = {-1: slice(size - rim, size), 0: slice(0, size), 1: slice(0, rim)}
        for batch in batches:
            out = []
            for b in batch.itertuples(index=False):
                t, y = np.reshape(b.temp, (size, size)), np.reshape(b.y, (size, size))
                for di, dj in ((di, dj) for di in (-1, 0, 1) for dj in (-1, 0, 1)):
                    if 0 <= b.bi - di <= last and 0 <= b.bj - dj <= last:
                        out.append((b.bi - di, b.bj - dj, di, dj, t[span[di], span[dj]].ravel(), y[span[di], span[dj]].ravel(), b.nsub if di == dj == 0 else []))
            yield pd.DataFrame(out, columns=["home_i", "home_j", "di", "dj", "temp", "y", "nsub"])

    def advance(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
        # where each part lies in the block with its rims, the parts beyond the domain's rim left out
        up, left = (rim if k > 0 else 0 for k in key)
        down, right = (rim if k < last else 0 for k in key)
        shape = (up + size + down, left + size + right)
        rows = {-1: slice(0, up), 0: slice(up, up + size), 1: slice(up + size, None)}
        columns = {-1: slice(0, left), 0: slice(left, left + size), 1: slice(left + size, None)}
        temp, y, before = np.zeros(shape), np.zeros(shape), np.zeros((size, size), np.int64)
        for r in group.itertuples(index=False):
            at = rows[r.di], columns[r.dj]
            temp[at], y[at] = (np.reshape(v, temp[at].shape) for v in (r.temp, r.y))
            if r.di == r.dj == 0:
                before = np.reshape(np.asarray(r.nsub, np.int64), (size, size))
        own = slice(up, up + size), slice(left, left + size)
        for _ in range(steps):
            temp, y = (heun_array(v, dt / 2, h, diffusivity) for v in (temp, y))
            temp, y, nsub = react(temp, y, dt, method)
            before = before + nsub[own]
            temp, y = (heun_array(v, dt / 2, h, diffusivity) for v in (temp, y))
        return pd.DataFrame({"bi": [key[0]], "bj": [key[1]], "temp": [temp[own].ravel()], "y": [y[own].ravel()], "nsub": [before.ravel()]})

    return blocks.mapInPandas(send, schema).groupBy("home_i", "home_j").applyInPandas(advance, BLOCKS)


def run(spark: SparkSession, n: int, steps: int, centres: list[tuple[int, int]], size: int = 16, dt: float = 0.1, width: float | None = None, method: str = "euler_adaptive", keep=None, cut_every: int = 4) -> DataFrame:
    """A whole run in block form from the hot-spot start.

    ``cut_every`` steps are made with one exchange, and ``keep(blocks, step)`` sees the state after them,
    its lineage cut in the shared folder; that is where weights are taken and the grid is cut anew.
    """
    check_dt(dt, 1.0, 1.0)
    state, step = pack(hotspots(spark, n, centres, width or n / 25), size), 0
    while step < steps:
        many = min(cut_every, steps - step)
        state, step = written(advance_blocks(state, n, size, dt, many, method=method)), step + many
        if keep:
            keep(state, step)
    return state

"""Queries of the reaction-diffusion kernel."""

from __future__ import annotations

from pyspark.sql import functions as F

from hetgrid.operators import adapt, lists, metrics
from hetgrid.plans import experiments, sql
from hetgrid.plans.shared import written
from hetgrid.rd import kernel
from hetgrid.sources import grids

QUERIES: dict = {}
N = 32
DIGITS = 9


def _add(name: str, oracle: str | None = None):
    def keep(f):
        QUERIES[name] = (f, oracle)
        return f

    return keep


def start(s, d):
    """A smooth field whose values are exact in both engines: squared distance falls off from two corners."""
    return grids.skeleton(s, N).select("i", "j", ((F.col("i") * (N - 1 - F.col("i")) + 3 * F.col("j")) / F.lit(64.0)).alias("temp"))


_field = f"SELECT i, j, (i * ({N - 1} - i) + 3 * j) / 64.0::DOUBLE AS v FROM grid"
_near = """SELECT *, coalesce(lag({v}) OVER (PARTITION BY j ORDER BY i), {v}) AS w_, coalesce(lead({v}) OVER (PARTITION BY j ORDER BY i), {v}) AS e_,
coalesce(lag({v}) OVER (PARTITION BY i ORDER BY j), {v}) AS s_, coalesce(lead({v}) OVER (PARTITION BY i ORDER BY j), {v}) AS n_ FROM {f}"""
_lap = {"grid": sql.grid(N), "field": _field, "near": _near.format(v="v", f="field"), "lap": "SELECT i, j, v, (w_ + e_) + (s_ + n_) - 4 * v AS lap FROM near"}


@_add("laplacian", sql.with_(f"SELECT i, j, round(lap, {DIGITS}) AS lap FROM lap", **_lap))
def laplacian(s, d):
    return kernel.laplacian(start(s, d)).select("i", "j", F.round("lap", DIGITS).alias("lap"))


_heun = {
    **_lap,
    "mid": "SELECT i, j, v, lap AS k1, v + 0.125::DOUBLE * lap AS m FROM lap",
    "near2": _near.format(v="m", f="mid"),
    "stepped": "SELECT i, j, v + 0.0625::DOUBLE * (k1 + ((w_ + e_) + (s_ + n_) - 4 * m)) AS v FROM near2",
}


_heun_events = {**sql.cells("g_val", N), **_heun, "field": "SELECT i, j, CAST(w AS DOUBLE) AS v FROM cells"}


@_add("heun_step", sql.with_(f"SELECT i, j, round(v, {DIGITS}) AS temp FROM stepped", **_heun_events))
def heun_step(s, d):
    """One step on the numbers of events over user and value, counted once; all values are exact in both engines."""
    field = written(grids.g_val(s, d, N).select("i", "j", F.col("w").cast("double").alias("temp")))
    return kernel.heun(field, "temp", 0.125).select("i", "j", F.round("temp", DIGITS).alias("temp"))


_rate = f"{kernel.ARRHENIUS['factor']}::DOUBLE * exp(-{kernel.ARRHENIUS['activation']}::DOUBLE / (1 + v / 4))"


@_add("reaction_rate_bound", sql.with_(f"SELECT i, j, CAST(greatest(1, ceil(0.01::DOUBLE * {_rate} / {kernel.STEP_SHARE}::DOUBLE)) AS BIGINT) AS nsub FROM field", grid=sql.grid(N), field=_field))
def reaction_rate_bound(s, d):
    return start(s, d).select("i", "j", kernel.rate_bound(1 + F.col("temp") / 4, 0.01).alias("nsub"))


@_add("rd_weights", sql.with_(f"SELECT CAST(sum(w) AS BIGINT) AS total, CAST(max(w) AS BIGINT) AS hottest, count(*) FILTER (w = 2) AS floor_points FROM (SELECT 1 + CAST(greatest(1, ceil(0.01::DOUBLE * {_rate} / {kernel.STEP_SHARE}::DOUBLE)) AS BIGINT) AS w FROM field)", grid=sql.grid(N), field=_field))
def rd_weights(s, d):
    w = start(s, d).select(kernel.measured(kernel.rate_bound(1 + F.col("temp") / 4, 0.01)).alias("w"))
    return w.agg(F.sum("w").alias("total"), F.max("w").alias("hottest"), F.count(F.when(F.col("w") == 2, 1)).alias("floor_points"))


@_add("prolong", sql.with_("SELECT CAST(i * 2 + a AS INT) AS i, CAST(j * 2 + b AS INT) AS j, v AS temp FROM field, range(2) x(a), range(2) y(b)", grid=sql.grid(N), field=_field))
def prolong(s, d):
    return adapt.prolong(start(s, d), adapt.refine(grids.skeleton(s, N)), "temp")


@_add("restrict", sql.with_(f"SELECT CAST(i // 2 AS INT) AS i, CAST(j // 2 AS INT) AS j, round(avg(v), {DIGITS}) AS temp FROM field GROUP BY 1, 2", grid=sql.grid(N), field=_field))
def restrict(s, d):
    return adapt.restrict(start(s, d), "temp").select("i", "j", F.round("temp", DIGITS).alias("temp"))


_emb = sql.cells("g_emb", N)
_jump = {**_emb, "near": _near.format(v="w", f="cells"), "tags": "SELECT i, j FROM near WHERE greatest(abs(w_ - w), abs(e_ - w), abs(s_ - w), abs(n_ - w)) > 150"}


@_add("tag_blocks", sql.with_("SELECT CAST(i // 4 * 4 AS INT) AS lo_i, CAST(j // 4 * 4 AS INT) AS lo_j, CAST(i // 4 * 4 + 3 AS INT) AS hi_i, CAST(j // 4 * 4 + 3 AS INT) AS hi_j, count(*) AS tags FROM tags GROUP BY ALL", **_jump))
def tag_blocks(s, d):
    return adapt.cluster(adapt.tag(grids.g_emb(s, d, N), 150, "w", "gradient"), 4)


@_add("tag_curvature", sql.with_("SELECT i, j FROM near WHERE abs(w_ + e_ + s_ + n_ - 4 * w) > 300", **_jump))
def tag_curvature(s, d):
    return adapt.tag(grids.g_emb(s, d, N), 300, "w", "curvature")


_at = "coalesce({}(w, 2) OVER (PARTITION BY {} ORDER BY {}), w)"
_wide = " + ".join(_at.format(f, a, b) for f, a, b in (("lag", "j", "i"), ("lead", "j", "i"), ("lag", "i", "j"), ("lead", "i", "j")))


@_add("tag_richardson", sql.with_(f"SELECT i, j FROM (SELECT i, j, abs((w_ + e_ + s_ + n_ - 4 * w) - (wide - 4 * w) / 4) / 15 AS err FROM (SELECT *, {_wide} AS wide FROM near)) WHERE err > 20", **{k: v for k, v in _jump.items() if k != "tags"}))
def tag_richardson(s, d):
    return adapt.tag(grids.g_emb(s, d, N), 20, "w", "richardson")


@_add("cluster_signature")
def cluster_signature(s, d):
    return adapt.cluster_signature(adapt.tag(grids.g_emb(s, d, N), 150, "w", "gradient"), 16)


@_add(
    "nested_blocks",
    sql.with_("SELECT DISTINCT CAST(i // 4 + a AS INT) AS bi, CAST(j // 4 + b AS INT) AS bj FROM tags, (VALUES (-1), (0), (1)) x(a), (VALUES (-1), (0), (1)) y(b) WHERE i // 4 + a BETWEEN 0 AND 7 AND j // 4 + b BETWEEN 0 AND 7 AND (i // 4 + a, j // 4 + b) IN (SELECT (i // 4, j // 4) FROM cells WHERE w > 1)", **_jump),
)
def nested_blocks(s, d):
    cells = grids.g_emb(s, d, N)
    place = [F.expr(f"{c} div 4").cast("int").alias(f"b{c}") for c in "ij"]
    blocks = adapt.tag(cells, 150, "w", "gradient").select(*place).distinct()
    return adapt.nest(blocks, cells.where("w > 1").select(*place), 1, N // 4)


def centres(s, d, n: int) -> list[tuple[int, int]]:
    """The three heaviest cells of the embedding grid, scaled to the run's grid: a top-k report of three rows."""
    rows = grids.g_emb(s, d, 16).orderBy(F.desc("w"), "i", "j").limit(3).collect()
    return [(r["i"] * n // 16, r["j"] * n // 16) for r in rows]


#: Published settings of the kernel: points a side of the weight map, steps to the snapshot; steps an exchange.
MAP, STEPS, EXCHANGE = 128, 100, 8


def state(s, d, n: int = MAP, steps: int = STEPS, method: str = "euler_adaptive"):
    """The state in 16 blocks."""
    return kernel.run(s, n, steps, centres(s, d, n), size=n // 4, method=method, cut_every=EXCHANGE)


@_add("split_step_1")
def split_step_1(s, d):
    """One split step from the start: half diffusion, reaction, half diffusion."""
    made = kernel.split_step(kernel.pack(kernel.hotspots(s, N, centres(s, d, N), 2.5), 8), N, 8, 0.1)
    return kernel.unpack(made, 8).select("i", "j", F.round("temp", 6).alias("temp"), F.round("y", 6).alias("y"), "nsub")


@_add("rd_snapshot")
def rd_snapshot(s, d):
    return kernel.unpack(state(s, d), MAP // 4).select("i", "j", F.round("temp", 6).alias("temp"), F.round("y", 6).alias("y"))


@_add("rd_bdf3")
def rd_bdf3(s, d):
    return kernel.unpack(state(s, d, steps=EXCHANGE, method="bdf3"), MAP // 4).select("i", "j", F.round("temp", 6).alias("temp"), "nsub")


def weights_at(s, d, n: int):
    """Weights that the kernel observed on ``n`` points a side: its own workload for the cuts."""
    return kernel.unpack(state(s, d, n), n // 4).select("i", "j", kernel.measured(F.col("nsub"), STEPS).alias("w"))


@_add("weight_map")
def weight_map(s, d):
    return weights_at(s, d, MAP)


def rd_cuts(s, d, bits: int, depth: int, processors: list[int]):
    work = written(lists.work_list(lists.keyed(weights_at(s, d, 1 << bits), bits), depth))
    return metrics.summary(experiments.side_by_side(work, processors), ["strategy"])


@_add("rd_balance")
def rd_balance(s, d):
    """The kernel's own sub-step counts charged to the uniform and the weighted cut."""
    return rd_cuts(s, d, 7, 2, [8, 16])


@_add("uni256_texec_rd")
def uni256_texec_rd(s, d):
    """Run times of the kernel's own weights on 256 points a side."""
    return experiments.texec(rd_cuts(s, d, 8, 2, [8, 16, 32, 64, 128]), ["P"])


PI = 3.141592653589793
_decay = {}
for _n in (16, 32):
    _dt, _h2 = 0.125 / (_n * _n), 1.0 / (_n * _n)
    _mode = f"sum({{}} * cos({PI}::DOUBLE * (j + 0.5::DOUBLE) / {_n}))"
    _after = f"(v + {_dt / 2}::DOUBLE * (k1 + ((w_ + e_) + (s_ + n_) - 4 * m) / {_h2}::DOUBLE))"
    _decay |= {
        f"grid{_n}": sql.grid(_n),
        f"seen{_n}": sql.observed("g_val", _n),
        f"field{_n}": f"SELECT g.i, g.j, coalesce(s.s, 0) * {_n * _n}::DOUBLE / (SELECT sum(s) FROM seen{_n}) AS v FROM grid{_n} g LEFT JOIN seen{_n} s ON g.i = s.i AND g.j = s.j",
        f"near{_n}": _near.format(v="v", f=f"field{_n}"),
        f"mid{_n}": f"SELECT i, j, v, ((w_ + e_) + (s_ + n_) - 4 * v) / {_h2}::DOUBLE AS k1 FROM near{_n}",
        f"more{_n}": f"SELECT i, j, v, k1, v + {_dt}::DOUBLE * k1 AS m FROM mid{_n}",
        f"next{_n}": _near.format(v="m", f=f"more{_n}"),
        f"gap{_n}": f"SELECT {_n} AS n, abs({_mode.format(_after)} - exp(-{PI**2}::DOUBLE * {_dt}::DOUBLE) * {_mode.format('v')}) * {2 / (_n * _n)}::DOUBLE / {_dt}::DOUBLE AS error FROM next{_n}",
    }


@_add("cosine_decay", sql.with_("SELECT CAST(n AS INT) AS n, round(error, 6) AS error FROM gap16 UNION ALL SELECT CAST(n AS INT), round(error, 6) FROM gap32", **_decay))
def cosine_decay(s, d):
    """Error of one diffusion step on the first cosine mode of a field at two resolutions: four times smaller on the finer grid.

    The field is the density of events over user and value, with a mean of 1; its mode runs along the value.
    """
    out = None
    for n in (16, 32):
        h = 1.0 / n
        # counted once: a step looks at every point's neighbours and would read the events again for each
        counts = written(grids.events_seen(s, d, n))
        total = counts.agg(F.sum("s").cast("double").alias("total"))
        cells = grids.skeleton(s, n).join(counts, ["i", "j"], "left").join(F.broadcast(total))
        before = (F.coalesce("s", F.lit(0)) * F.lit(float(n * n)) / F.col("total")).alias("temp")
        u = cells.select("i", "j", before, before.alias("before"))
        dt = 0.125 * h * h
        mode = F.cos(F.lit(PI) * (F.col("j") + 0.5) / n)
        stepped = kernel.heun(u, "temp", dt, h)
        gap = F.abs(F.sum(F.col("temp") * mode) - F.exp(F.lit(-(PI**2) * dt)) * F.sum(F.col("before") * mode)) * (2 / (n * n))
        one = stepped.agg(gap.alias("error")).select(F.lit(n).alias("n"), F.round(F.col("error") / dt, 6).alias("error"))
        out = one if out is None else out.unionByName(one)
    return out


def _sub(k: int, source: str) -> dict[str, str]:
    """Parts of one fine diffusion step of 0.03 at half the spacing; the last is ``fine<k>``."""
    return {
        f"fnear{k}": _near.format(v="v", f=source),
        f"fmid{k}": f"SELECT i, j, v, ((w_ + e_) + (s_ + n_) - 4 * v) / 0.25::DOUBLE AS k1 FROM fnear{k}",
        f"fmore{k}": f"SELECT i, j, v, k1, v + 0.03::DOUBLE * k1 AS m FROM fmid{k}",
        f"fnext{k}": _near.format(v="m", f=f"fmore{k}"),
        f"fine{k}": f"SELECT i, j, v + 0.015::DOUBLE * (k1 + ((w_ + e_) + (s_ + n_) - 4 * m) / 0.25::DOUBLE) AS v FROM fnext{k}",
    }


_error = {
    **_heun,
    "fine0": "SELECT CAST(i * 2 + a AS INT) AS i, CAST(j * 2 + b AS INT) AS j, v FROM field, range(2) x(a), range(2) y(b)",
    **_sub(1, "fine0"),
    **_sub(2, "fine1"),
    "down": "SELECT i // 2 AS i, j // 2 AS j, avg(v) AS r FROM fine2 GROUP BY 1, 2",
}


@_add("solution_error", sql.with_(f"SELECT round(avg(abs(v - r)), {DIGITS}) AS l1, round(sqrt(avg((v - r) * (v - r))), {DIGITS}) AS l2, round(max(abs(v - r)), {DIGITS}) AS linf FROM stepped JOIN down USING (i, j)", **_error))
def solution_error(s, d):
    """The coarse solution against the finer one brought down to its points."""
    coarse = kernel.heun(start(s, d), "temp", 0.125)
    fine = adapt.prolong(start(s, d), adapt.refine(grids.skeleton(s, N)), "temp")
    fine = kernel.heun(kernel.heun(fine, "temp", 0.03, 0.5), "temp", 0.03, 0.5)
    norms = metrics.error_norms(coarse, adapt.restrict(fine, "temp"), ["i", "j"], "temp")
    return norms.select(*[F.round(c, DIGITS).alias(c) for c in ("l1", "l2", "linf")])

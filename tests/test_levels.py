"""Several levels in one step, regrids, and the three-phase run, against one array over the whole grid."""

import numpy as np

from hetgrid.rd import kernel, levels


def whole(blocks, level, n, size, column):
    m = size * 2**level
    out = np.zeros((n * 2**level, n * 2**level))
    for r in blocks:
        if r["level"] == level:
            out[r["bi"] * m : (r["bi"] + 1) * m, r["bj"] * m : (r["bj"] + 1) * m] = np.reshape(r[column], (m, m))
    return out


def test_blocks_with_levels_equal_the_whole_grid(spark):
    n, size, deep = 64, 16, 2
    base = kernel.pack(kernel.hotspots(spark, n, [(20, 20)], 3.0), size)
    finest = spark.createDataFrame([(1, 1, 1), (0, 1, 1), (1, 2, 1)], "bi int, bj int, finest int")
    begun = levels.start(base, finest, deep, size)
    rows = begun.collect()
    got = levels.advance(begun, n, size, deep, 0.1, 2).collect()
    temp, y = ([whole(rows, k, n, size, c) for k in range(deep)] for c in ("temp", "y"))
    mask = np.zeros((2 * n, 2 * n), bool)
    for bi, bj in ((1, 1), (0, 1), (1, 2)):
        mask[bi * 32 : bi * 32 + 32, bj * 32 : bj * 32 + 32] = True
    counts = levels.split_steps(temp, y, [np.ones((n, n), bool), mask], 0.1, 2)
    for k in range(deep):
        assert np.array_equal(whole(got, k, n, size, "temp"), temp[k])
        assert np.array_equal(whole(got, k, n, size, "y"), y[k])
        assert np.array_equal(whole(got, k, n, size, "nsub"), counts[k])


def test_without_refinement_levels_change_nothing():
    rng = np.random.default_rng(4)
    temp, y = 1 + rng.random((16, 16)), np.ones((16, 16))
    none = [np.ones((16, 16), bool), np.zeros((32, 32), bool)]
    many = [temp.copy(), levels.finer(temp)], [y.copy(), levels.finer(y)]
    levels.split_steps(*many, none, 0.1, 3)
    levels.split_steps(one := [temp.copy()], two := [y.copy()], none[:1], 0.1, 3)
    assert np.array_equal(many[0][0], one[0]) and np.array_equal(many[1][0], two[0])


def test_a_finer_level_comes_closer_to_the_finest_solution():
    n = 32
    mode = np.cos(np.pi * (np.arange(n) + 0.5) / n)[:, None] * np.ones(n)[None, :]
    fine = np.cos(np.pi * (np.arange(2 * n) + 0.5) / (2 * n))[:, None] * np.ones(2 * n)[None, :]
    exact = np.exp(-((np.pi / n) ** 2) * 1.6) * fine
    gaps = []
    for masks in ([np.ones((n, n), bool)], [np.ones((n, n), bool), np.ones((2 * n, 2 * n), bool)]):
        fields = [mode.copy(), fine.copy()][: len(masks)]
        for _ in range(8):
            levels.diffuse(fields, masks, 0.2, 1.0, 1.0)
        top = fields[-1] if len(fields) == 2 else levels.finer(fields[0])
        gaps.append(np.abs(top - exact).max())
    assert gaps[1] < gaps[0] / 3


def test_three_phase_run_starts_alike_and_weighs_better_before_the_ignition(spark):
    state, records = levels.run(spark, 64, 3, [(16, 16), (45, 36)], 8, size=8, every=1, width=3.0)
    got = levels.table(records, 8).toPandas().pivot(index="period", columns="strategy", values="max_load")
    assert got.loc[0].nunique() == 1  # geometric tiles for both
    assert (got["weighted"][1:] < got["uniform"][1:]).all()
    rows = state.where("level = 0").collect()
    assert len(rows) == 64 and all(np.isfinite(r["temp"]).all() for r in rows)
    assert state.where("level = 1 and finest >= 1").count() > 0

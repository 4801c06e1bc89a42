"""Runs that regrid, the hierarchy by error, the exchange of several steps, and roll-ups, against SQL and brute force."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from hetgrid.operators import adapt, balance, lists, metrics
from hetgrid.plans import dynamic, experiments, sql
from hetgrid.rd import kernel
from hetgrid.sources import grids

DIR = "/root/testdata/sf0.001"


def rows_of(table, names):
    return sorted(tuple(round(float(v), 6) if not isinstance(v, str) else v for v in r) for r in table[names].itertuples(index=False))


@pytest.mark.parametrize("levels,never_again", [(1, True), (2, False), (3, True)])
def test_run_matches_its_sql(spark, levels, never_again):
    setting = (6, levels, [4, 16], [4, 8, 16])
    got = dynamic.run(spark, *setting, never_again=never_again, regrids=3).toPandas()
    want = duckdb.sql(sql.with_(f"SELECT {dynamic.COLUMNS} FROM totals", **dynamic.run_sql(*setting, never_again=never_again, regrids=3))).df()
    names = dynamic.COLUMNS.split(", ")
    assert len(got) == (3 if never_again else 2) * 2 * 3
    assert rows_of(got, names) == rows_of(want, names)


def test_weighted_cut_balances_load_and_the_start_is_the_same_for_both(spark):
    cells = lists.keyed(grids.g_move(spark, 64, 4), 6)
    owned = dynamic.periods(cells, 6, 2, [16], [2], never_again=True)
    costs = dynamic.costs(owned).groupBy("strategy", "epoch").agg(F.max("load").alias("most"), F.sum("load").alias("total")).toPandas()
    most = costs.pivot(index="epoch", columns="strategy", values="most")
    assert most.loc[0].nunique() == 1  # nothing has been observed yet
    assert (most["weighted"][1:] < most["uniform"][1:]).all()
    assert costs.groupby("epoch")["total"].nunique().eq(1).all()  # the work does not depend on who does it


def test_error_levels_nest_and_take_whole_blocks(spark):
    cells = grids.g_move(spark, 32, 2)
    got = adapt.error_levels(cells, 32, 3, 5, 4, by=["epoch"]).toPandas()
    field = {(r["epoch"], r["i"], r["j"]): r["w"] for r in cells.collect()}
    for epoch in range(2):
        worst = np.zeros((8, 8))
        for i in range(32):
            for j in range(32):
                here = field[epoch, i, j]
                jumps = [abs(field.get((epoch, i + a, j + b), here) - here) for a, b in ((0, 1), (0, -1), (1, 0), (-1, 0))]
                worst[i // 4, j // 4] = max(worst[i // 4, j // 4], *jumps)
        below = np.ones((8, 8), bool)
        for level in (1, 2):
            tagged = worst > 5 * 2 ** (level - 1)
            grown = np.zeros((8, 8), bool)
            for i, j in np.argwhere(tagged):
                grown[max(0, i - 1) : i + 2, max(0, j - 1) : j + 2] = True
            below = grown & below
            found = got[(got["epoch"] == epoch) & (got["level"] == level)]
            assert set(zip(found["bi"], found["bj"], strict=True)) == set(map(tuple, np.argwhere(below)))
    assert (got["level"] == 0).sum() == 2 * 64


def test_several_steps_with_one_exchange_equal_single_steps(spark):
    start = kernel.pack(kernel.hotspots(spark, 32, [(9, 9), (20, 25)], 2.5), 16)
    once = kernel.unpack(kernel.advance_blocks(start, 32, 16, 0.1, 3), 16).toPandas().sort_values(["i", "j"])
    state = start
    for _ in range(3):
        state = kernel.split_step(state, 32, 16, 0.1)
    single = kernel.unpack(state, 16).toPandas().sort_values(["i", "j"])
    for c in ("temp", "y"):
        assert np.array_equal(once[c].to_numpy(), single[c].to_numpy())
    assert np.array_equal(once["nsub"].to_numpy(), single["nsub"].to_numpy())
    with pytest.raises(ValueError):
        kernel.advance_blocks(start, 32, 16, 0.1, 5)


def test_run_equals_the_whole_grid_as_one_array(spark):
    n, steps = 32, 6
    got = kernel.unpack(kernel.run(spark, n, steps, [(9, 9)], size=16, cut_every=4, width=2.5), 16).toPandas().sort_values(["i", "j"])
    first = kernel.hotspots(spark, n, [(9, 9)], 2.5).toPandas().sort_values(["i", "j"])
    temp, y, total = first["temp"].to_numpy().reshape(n, n), first["y"].to_numpy().reshape(n, n), 0
    for _ in range(steps):
        temp, y = (kernel.heun_array(v, 0.05) for v in (temp, y))
        temp, y, nsub = kernel.react(temp, y, 0.1)
        temp, y = (kernel.heun_array(v, 0.05) for v in (temp, y))
        total = total + nsub
    assert np.allclose(got["temp"].to_numpy().reshape(n, n), temp, rtol=0, atol=1e-12)
    assert np.array_equal(got["nsub"].to_numpy().reshape(n, n), total)


def test_patches_and_rolled_up_lists(spark):
    cells = lists.keyed(grids.g_move(spark, 32, 1), 5)
    tree = lists.rolled_up(cells, [0, 1, 2, 3]).toPandas()
    for depth in (0, 1, 2, 3):
        want = lists.work_list(cells, depth).toPandas().sort_values("curve")
        got = tree[tree["depth"] == depth].sort_values("curve")
        assert got[["curve", "n_pts", "load"]].to_numpy().tolist() == want[["curve", "n_pts", "load"]].to_numpy().tolist()
    owners = balance.assign(lists.work_list(cells, 0), [7])
    owner = {r["curve"]: r["owner"] for r in owners.collect()}
    counted = {}
    whole = {0: owner}
    for depth in range(1, 4):
        below = whole[depth - 1]
        whole[depth] = {c: below[4 * c] for c in range(1024 >> 2 * depth) if all(below.get(4 * c + q) == below.get(4 * c) is not None for q in range(4))}
    for depth in range(4):
        for c, o in whole[depth].items():
            if depth == 3 or (c >> 2) not in whole[depth + 1]:
                counted[o] = counted.get(o, 0) + 1
    got = {r["owner"]: r["patches"] for r in metrics.patches(owners.drop("P"), 3).collect()}
    assert got == counted


def test_points_meet_their_owner_by_interval(spark):
    cells = lists.keyed(grids.g_move(spark, 32, 1), 5)
    owners = balance.assign(lists.work_list(cells, 1), [9]).drop("P")
    got = balance.own(cells, balance.intervals(owners), 2)
    want = cells.withColumn("g", F.shiftright("curve", 2)).join(owners.withColumnRenamed("curve", "g"), "g").select(*cells.columns, "owner")
    assert got.select(*cells.columns, "owner").exceptAll(want).count() == 0 and got.count() == 1024


def test_side_by_side_equals_the_cuts_apart(spark):
    work = lists.work_list(experiments.keyed_grid(spark, DIR, "g_emb", 5), 1)
    got = {(r["strategy"], r["P"], r["owner"]): r["load"] for r in experiments.side_by_side(work, [4, 8]).collect()}
    for name, weight in (("uniform", "n_pts"), ("weighted", "load")):
        apart = balance.assign(work, [4, 8], weight=weight).join(work, "curve").groupBy("P", "owner").agg(F.sum("load").alias("load"))
        assert {(name, r["P"], r["owner"]): r["load"] for r in apart.collect()} == {k: v for k, v in got.items() if k[0] == name}

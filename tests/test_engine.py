"""Engine on Spark: curve, lists, physical plans, conservation, behaviour of the experiments, oracles."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from hetgrid.functions import curve
from hetgrid.operators import adapt, balance, baselines, lists, metrics, remap
from hetgrid.plans import experiments
from hetgrid.rd import kernel
from hetgrid.sources import grids, sinks

DIR = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
GOLDEN = [(0, 0), (1, 0), (1, 1), (0, 1), (0, 2), (0, 3), (1, 3), (1, 2), (2, 2), (2, 3), (3, 3), (3, 2), (3, 1), (2, 1), (2, 0), (3, 0)]


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("bits", [1, 2, 3, 5, 7, 9])
def test_hilbert_is_a_curve(spark, bits):
    n = 1 << bits
    cells = grids.skeleton(spark, n).withColumn("curve", curve.hilbert("i", "j", bits))
    back = cells.select("i", "j", "curve", *[c.alias(x) for c, x in zip(curve.unhilbert("curve", bits), "xy", strict=True)]).orderBy("curve").toPandas()
    assert (back["i"] == back["x"]).all() and (back["j"] == back["y"]).all() and list(back["curve"]) == list(range(n * n))
    assert (back["i"].diff().abs()[1:] + back["j"].diff().abs()[1:] == 1).all()
    quads = back.assign(parent=back["curve"] // 4).groupby("parent").agg(a=("i", "min"), b=("i", "max"), c=("j", "min"), d=("j", "max"))
    assert (quads["b"] - quads["a"] == 1).all() and (quads["d"] - quads["c"] == 1).all() and (quads["a"] % 2 == 0).all()
    if bits == 2:
        assert list(zip(back["i"], back["j"], strict=True)) == GOLDEN


def test_key_of_twenty_bits(spark):
    rng = np.random.default_rng(0)
    cells = [(int(a), int(b)) for a, b in rng.integers(0, 1 << 20, (500, 2))]
    keyed = spark.createDataFrame(cells, "i int, j int").withColumn("curve", curve.hilbert("i", "j", 20))
    i, j = curve.unhilbert("curve", 20)
    assert keyed.where((i != F.col("i")) | (j != F.col("j"))).count() == 0


def test_lazy_equals_prefix_and_results_do_not_depend_on_partitions(spark):
    work = lists.work_list(experiments.keyed_grid(spark, DIR, "g_emb", 6), 1)
    got = [{(r["curve"], r["owner"]) for r in balance.assign(w, [13], rule).select("curve", "owner").collect()} for w, rule in ((work, "prefix"), (work, "lazy"), (work.repartition(17), "prefix"), (work.coalesce(1), "prefix"))]
    assert all(g == got[0] for g in got)


def test_no_grain_list_goes_through_one_task(spark):
    work = lists.work_list(experiments.keyed_grid(spark, DIR, "g_emb", 6), 0)
    plan = plan_of(balance.assign(work, [16]))
    windows = [line for line in plan.splitlines() if "Window [" in line]
    assert windows
    for line in windows:
        # only the few bucket totals are scanned without a partition
        assert "_sum#" in line or "_bucket#" in line.split("$())) AS ")[-1], line


def test_scan_is_pruned_and_filtered(spark):
    from hetgrid.sources.tables import table

    plan = plan_of(table(spark, DIR, "lineitem", ["l_partkey", "l_quantity"]).where("l_quantity > 40"))
    assert "ReadSchema: struct<l_partkey:bigint,l_quantity:double>" in plan and "GreaterThan(l_quantity,40.0)" in plan


def test_migration_puts_owners_in_their_partitions_and_keeps_every_row(spark):
    cells = experiments.keyed_grid(spark, DIR, "g_emb", 5)
    work = lists.work_list(cells, 1)
    owners = balance.assign(work, [8]).withColumnRenamed("curve", "g")
    moved = remap.migrate(cells.withColumn("g", F.shiftright("curve", 2)), owners, 8, ["g"])
    assert moved.where(F.spark_partition_id() != F.col("owner")).count() == 0
    assert moved.agg(F.sum("w"), F.count("*")).first() == cells.agg(F.sum("w"), F.count("*")).first()


def test_intervals_own_their_points(spark):
    cells = experiments.keyed_grid(spark, DIR, "g_doc", 5)
    work = lists.work_list(cells, 1)
    owners = balance.assign(work, [8])
    shares = balance.intervals(owners)
    owned = balance.own(cells, shares, 2).groupBy("owner").agg(F.sum("w").alias("load"))
    direct = owners.join(work, "curve").groupBy("owner").agg(F.sum("load").alias("load"))
    assert {tuple(r) for r in owned.collect()} == {tuple(r) for r in direct.collect()}
    assert lists.local_list(lists.global_list(work, 4), shares, 3).agg(F.sum("load")).first()[0] == direct.where("owner = 3").first()["load"]


def test_empty_processors_count_in_measures(spark):
    loads = spark.createDataFrame([("x", 0, 10), ("x", 1, 30)], "strategy string, owner int, load long")
    row = metrics.summary(loads, ["strategy"], 4).first()
    assert (row["mu_comp"], row["max_load"], row["min_load"], row["mu_sync"], row["imbalance_pct"]) == (10.0, 30, 0, 20.0, 200.0)
    assert abs(row["sigma_comp"] - np.std([10, 30, 0, 0])) < 1e-3


def test_blocks_match_the_point_form(spark):
    start = kernel.hotspots(spark, 16, [(4, 5), (12, 9)], 2.0)
    packed = kernel.pack(start, 4)
    assert kernel.unpack(packed, 4).select("i", "j", "temp", "y").exceptAll(start).count() == 0
    by_blocks = kernel.unpack(kernel.diffuse_blocks(packed, 16, 4, 0.1), 4).toPandas().sort_values(["i", "j"])
    by_points = kernel.heun(start, "temp", 0.1).toPandas().sort_values(["i", "j"])
    assert np.allclose(by_blocks["temp"], by_points["temp"], rtol=0, atol=1e-12)


def test_restrict_undoes_prolong(spark):
    u = grids.skeleton(spark, 8).withColumn("temp", F.col("i") * 1.5 + F.col("j"))
    fine = adapt.prolong(u, adapt.refine(grids.skeleton(spark, 8)), "temp")
    assert fine.count() == 256 and adapt.restrict(fine, "temp").exceptAll(u).count() == 0


def test_hot_spots_make_the_weighted_cut_win_and_a_flat_grid_does_not(spark):
    hot = {(r["strategy"], r["P"]): r for r in experiments.balance_table(spark, DIR, "g_emb", 6, 1, [8, 16, 32]).collect()}
    for p in (8, 16, 32):
        u, w = hot["uniform", p], hot["weighted", p]
        assert w["max_load"] < u["max_load"] and w["sigma_comp"] < u["sigma_comp"] and w["mu_sync"] < u["mu_sync"] and w["mu_comp"] == u["mu_comp"]
    flat = lists.work_list(grids.skeleton(spark, 16).withColumn("w", F.lit(1).cast("long")).withColumn("curve", curve.hilbert("i", "j", 4)), 1)
    assert {tuple(r) for r in baselines.uniform_curve(flat, [8]).collect()} == {tuple(r) for r in balance.assign(flat, [8]).collect()}


def test_persistent_spots_pay_and_independent_epochs_do_not(spark):
    moving = experiments.epoch_texec(spark, DIR, "g_move", 5, 1, 16).first()
    assert moving["current"] < moving["lag1"] < moving["uniform"]


def test_finer_grains_balance_but_cost_blocks(spark):
    rows = {(r["strategy"], r["grain"]): r for r in experiments.tradeoff(spark, DIR, "g_emb", 5, [16], [0, 1, 2, 3]).collect()}
    loads = [rows["weighted", g]["load"] for g in (1, 2, 4, 8)]
    assert loads == sorted(loads)
    blocks = [rows["weighted", g]["blocks"] for g in (1, 2, 4, 8)]
    assert blocks == sorted(blocks, reverse=True)
    assert min(rows["weighted", g]["time"] for g in (2, 4, 8)) < rows["weighted", 1]["time"]  # the finest grain is not the fastest
    # where every grain is a block to manage, the weighted cut can lose what it wins in balance
    assert rows["weighted", 1]["blocks"] > rows["uniform", 1]["blocks"]


def test_four_times_the_points_take_four_times_the_time(spark):
    for r in experiments.scaling(spark, 6, 1, [4, 8]).collect():
        assert r["ratio"] == round(r["at_2n"] / r["at_n"], 6)
        assert 1.8 < r["slope"] < 2.2

def test_sinks_write_what_they_are_given(spark, tmp_path):
    cells = experiments.epoch_grid(spark, DIR, "g_move", 4)
    sinks.grid(cells, str(tmp_path / "w"))
    back = spark.read.parquet(str(tmp_path / "w"))
    assert back.select("epoch", "i", "j", "curve", "w").exceptAll(cells.select("epoch", "i", "j", "curve", "w")).count() == 0
    for fmt in ("csv", "json", "orc"):
        sinks.runs(spark.createDataFrame([("r", 1)], "run_id string, P int"), str(tmp_path / fmt), fmt)
        assert spark.read.option("header", True).format(fmt).load(str(tmp_path / fmt)).count() == 1


def test_entry_and_names(spark):
    assert entry.entry(spark).count() == 8
    assert set(entry.oracle_sql()) <= set(entry.queries())


CHECKED = [
    "raster_line", "raster_orders", "raster_events_epoch", "moving_spots", "hilbert_cells", "block_pyramid", "sum_of_parts", "list_diff", "interp_grain_mean",
    "block_load_split", "assign_prefix", "assign_lazy", "assign_strict", "assign_half", "assign_optimal", "scatter_snake", "overdecompose", "edge_cut_hilbert", "patches",
    "strategy_matrix", "granularity", "three_level_balance", "migration_plan", "heun_step", "cube_costs", "stream_session", "stream_load_tracker",
]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for name in TABLES:
        con.execute(f"create view {name} as select * from '{DIR}/{name}.parquet'")
    return con


def plain(v):
    return float(v) if isinstance(v, (int, float)) and not isinstance(v, bool) else v if v is None or isinstance(v, (bool, str)) else str(v)


@pytest.mark.parametrize("name", CHECKED)
def test_oracle(spark, duck, name):
    df = entry.queries()[name](spark, DIR)
    columns = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=str)
    found = duck.execute(entry.oracle_sql()[name])
    names = [d[0] for d in found.description]
    assert sorted(names) == columns
    want = sorted((tuple(plain(r[names.index(c)]) for c in columns) for r in found.fetchall()), key=str)
    assert got == want

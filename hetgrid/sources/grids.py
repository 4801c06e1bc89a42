"""Grids with uneven point costs, made from the given tables.

A grid is ``(i, j, w)`` with one row for each of n * n cells, and ``epoch`` where it has time.
``w`` is 1, the share that every point costs, plus what was observed in the cell.  Rows come down
to cells before anything is joined, so a hot cell costs one row downstream.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hetgrid.sources.tables import table

EPOCH_DAYS, EPOCHS = 3, 10


def skeleton(spark: SparkSession, n: int) -> DataFrame:
    """All cells of an n x n grid."""
    cell = F.col("id").cast("int")
    return spark.range(n * n).select(F.floor(cell / n).cast("int").alias("i"), (cell % n).alias("j"))


def raster(df: DataFrame, x: Column, y: Column, n: int, weight: Column, extra: list[str] = ()) -> DataFrame:
    """Two key columns binned between 0 and their largest values; ``(*extra, i, j, s)``.

    The largest values are one row, which is broadcast to the rows that it bins.
    """
    rows = df.select(x.cast("long").alias("_x"), y.cast("long").alias("_y"), weight.cast("long").alias("_s"), *extra)
    most = rows.agg(F.max("_x").alias("_mx"), F.max("_y").alias("_my"))
    met = rows.join(F.broadcast(most))
    i, j = (F.expr(f"cast(({c} * {n}) div ({m} + 1) as int)") for c, m in (("_x", "_mx"), ("_y", "_my")))
    return met.select(*extra, i.alias("i"), j.alias("j"), "_s").groupBy(*extra, "i", "j").agg(F.sum("_s").alias("s"))


def with_skeleton(spark: SparkSession, cells: DataFrame, n: int, epochs: int = 0) -> DataFrame:
    """Every cell, with weight 1 plus what was observed; with ``epochs`` for each epoch."""
    every, keys = skeleton(spark, n), ["i", "j"]
    if epochs:
        every, keys = spark.range(epochs).select(F.col("id").cast("int").alias("epoch")).join(F.broadcast(every)), ["epoch", "i", "j"]
    return every.join(cells, keys, "left").select(*keys, (F.lit(1).cast("long") + F.coalesce("s", F.lit(0).cast("long"))).alias("w"))


def layout(df: DataFrame, key: str, n: int, weight: Column) -> DataFrame:
    """One-dimensional items laid out row by row on n x n cells; ids beyond wrap around."""
    cell = F.pmod(F.col(key), F.lit(n * n))
    return df.select(F.expr(f"cast(pmod({key}, {n * n}) div {n} as int)").alias("i"), (cell % n).cast("int").alias("j"), weight.cast("long").alias("_s")).groupBy("i", "j").agg(F.sum("_s").alias("s"))


def g_line(spark: SparkSession, d: str, n: int) -> DataFrame:
    rows = table(spark, d, "lineitem", ["l_partkey", "l_suppkey"])
    return with_skeleton(spark, raster(rows, F.col("l_partkey"), F.col("l_suppkey"), n, F.lit(1)), n)


def g_qty(spark: SparkSession, d: str, n: int) -> DataFrame:
    rows = table(spark, d, "lineitem", ["l_quantity", "l_extendedprice"])
    cents = F.round(F.col("l_extendedprice") * 100).cast("long")
    return with_skeleton(spark, raster(rows, F.col("l_quantity"), cents, n, F.lit(1)), n)


def g_ord(spark: SparkSession, d: str, n: int) -> DataFrame:
    orders = table(spark, d, "orders", ["o_orderkey", "o_custkey", "o_orderdate"])
    lines = table(spark, d, "lineitem", ["l_orderkey"]).groupBy("l_orderkey").agg(F.count("*").alias("lines"))
    rows = orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    day = F.datediff(F.to_date("o_orderdate"), F.lit("1990-01-01").cast("date"))
    return with_skeleton(spark, raster(rows, F.col("o_custkey"), day, n, F.coalesce("lines", F.lit(0))), n)


def events_at(spark: SparkSession, d: str) -> DataFrame:
    """Events with microseconds since the first day, their epoch and value in cents."""
    rows = table(spark, d, "events", ["user_id", "ts", "value"])
    micros = F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lit("2024-01-01 00:00:00").cast("timestamp"))
    return rows.select("user_id", micros.alias("us"), F.round(F.col("value") * 100).cast("long").alias("cents"))


def g_evt(spark: SparkSession, d: str, n: int) -> DataFrame:
    """Users against time within epochs of three days."""
    length = EPOCH_DAYS * 86_400_000_000
    rows = events_at(spark, d).select("user_id", F.expr(f"cast(us div {length} as int)").alias("epoch"), F.expr(f"us % {length}").alias("at"), "cents")
    rows = rows.where(F.col("epoch").between(0, EPOCHS - 1))
    most = rows.agg(F.max("user_id").alias("_m"))
    cells = rows.join(F.broadcast(most)).select(
        "epoch", F.expr(f"cast((user_id * {n}) div (_m + 1) as int)").alias("i"), F.expr(f"cast((at * {n}) div {length} as int)").alias("j"), "cents"
    )
    return with_skeleton(spark, cells.groupBy("epoch", "i", "j").agg(F.sum("cents").alias("s")), n, EPOCHS)


def events_seen(spark: SparkSession, d: str, n: int) -> DataFrame:
    """``(i, j, s)``: the cells of user and value that hold events, and how many; small values crowd, large ones are few."""
    rows = table(spark, d, "events", ["user_id", "value"])
    return raster(rows, F.col("user_id"), F.round(F.col("value") * 100), n, F.lit(1))


def g_val(spark: SparkSession, d: str, n: int) -> DataFrame:
    return with_skeleton(spark, events_seen(spark, d, n), n)


def _axis(c: int, n: int) -> Column:
    """Bin of one vector component between the smallest and the largest; the largest falls in the last bin."""
    return F.least(F.lit(n - 1), F.floor((F.col(f"e{c}") - F.col(f"lo{c}")) / (F.col(f"hi{c}") - F.col(f"lo{c}")) * n).cast("int"))


def embedded(spark: SparkSession, d: str, n: int) -> DataFrame:
    rows = table(spark, d, "embeddings", ["embedding", "label"])
    rows = rows.select("label", *[F.get("embedding", F.lit(c)).cast("double").alias(f"e{c}") for c in (1, 2)])
    ends = rows.agg(*[f(f"e{c}").alias(f"{k}{c}") for c in (1, 2) for k, f in (("lo", F.min), ("hi", F.max))])
    return rows.join(F.broadcast(ends)).select("label", _axis(1, n).alias("i"), _axis(2, n).alias("j"))


def g_emb(spark: SparkSession, d: str, n: int) -> DataFrame:
    """Two vector components; 100 for each vector: one strong hot spot."""
    cells = embedded(spark, d, n).groupBy("i", "j").agg((F.count("*") * 100).alias("s"))
    return with_skeleton(spark, cells, n)


def g_emb_epochs(spark: SparkSession, d: str, n: int) -> DataFrame:
    """The same by label, as ten pseudo-epochs."""
    cells = embedded(spark, d, n).where(F.col("label").between(0, EPOCHS - 1))
    cells = cells.groupBy(F.col("label").alias("epoch"), "i", "j").agg((F.count("*") * 100).alias("s"))
    return with_skeleton(spark, cells, n, EPOCHS)


def g_doc(spark: SparkSession, d: str, n: int) -> DataFrame:
    rows = table(spark, d, "documents", ["doc_id", "n_chars"])
    return with_skeleton(spark, layout(rows, "doc_id", n, F.col("n_chars")), n)


def g_page(spark: SparkSession, d: str, n: int) -> DataFrame:
    return with_skeleton(spark, layout(table(spark, d, "pages", ["page_id", "html"]), "page_id", n, F.length("html")), n)


def g_conv(spark: SparkSession, d: str, n: int) -> DataFrame:
    rows = table(spark, d, "conversations", ["conv_id", "turn", "text"])
    return with_skeleton(spark, raster(rows, F.col("conv_id"), F.col("turn"), n, F.length("text")), n)


def g_part(spark: SparkSession, d: str, n: int) -> DataFrame:
    rows = table(spark, d, "part", ["p_size", "p_retailprice"])
    return with_skeleton(spark, raster(rows, F.col("p_size"), F.round(F.col("p_retailprice") * 100), n, F.lit(1)), n)


def g_cust(spark: SparkSession, d: str, n: int) -> DataFrame:
    """Nations against balances; the orders of the customers are the cost."""
    counts = table(spark, d, "orders", ["o_custkey"]).groupBy("o_custkey").agg(F.count("*").alias("orders"))
    rows = table(spark, d, "customer", ["c_custkey", "c_nationkey", "c_acctbal"]).join(counts, F.col("c_custkey") == F.col("o_custkey"), "left")
    cents = F.round(F.col("c_acctbal") * 100).cast("long") + 1_000_000
    return with_skeleton(spark, raster(rows, F.col("c_nationkey"), cents, n, F.coalesce("orders", F.lit(0))), n)


def g_bench(spark: SparkSession, d: str, n: int) -> DataFrame:
    return with_skeleton(spark, layout(table(spark, d, "benchmark"), "item_id", n, F.length("text")), n)


def g_lab(spark: SparkSession, d: str, n: int) -> DataFrame:
    return with_skeleton(spark, layout(table(spark, d, "labels"), "doc_id", n, F.col("toxic") * 50 + F.col("quality")), n)


def g_ship(spark: SparkSession, d: str, n: int, epochs: int = EPOCHS) -> DataFrame:
    """Parts against ship days: a front that moves along the days, with ten epochs from the first day to the last.

    A line weighs 8 in the epoch of its ship day and one less for each twentieth of the days between.
    """
    days = F.datediff(F.to_date("l_shipdate"), F.lit("1990-01-01").cast("date")).cast("long")
    rows = table(spark, d, "lineitem", ["l_partkey", "l_shipdate"]).select("l_partkey", days.alias("_day"))
    ends = rows.agg(F.max("l_partkey").alias("_m"), F.min("_day").alias("_lo"), F.max("_day").alias("_hi"))
    i, j = F.expr(f"cast((l_partkey * {n}) div (_m + 1) as int)"), F.expr(f"cast(((_day - _lo) * {n}) div (_hi - _lo + 1) as int)")
    cells = rows.join(F.broadcast(ends)).groupBy(i.alias("i"), j.alias("j")).agg(F.count("*").alias("s"))
    every = with_skeleton(spark, cells, n).join(F.broadcast(spark.range(epochs).select(F.col("id").cast("int").alias("epoch"))))
    near = F.expr(f"greatest(0, 8 - abs((20 * j) div {n} - 2 * epoch))")
    return every.select("epoch", "i", "j", (F.lit(1) + (F.col("w") - 1) * near).cast("long").alias("w"))


#: Centres of three moving spots, in eighths of the grid, and their drift in fortieths of it an epoch.
SPOTS = ((2, 2, 1, 0), (5, 3, 0, 1), (3, 6, -1, 0))


def g_move(spark: SparkSession, n: int, epochs: int = EPOCHS) -> DataFrame:
    """Three drifting spots with integer bumps: strong and persistent."""
    every = spark.range(epochs).select(F.col("id").cast("int").alias("epoch")).join(F.broadcast(skeleton(spark, n)))
    w = F.lit(1).cast("long")
    for ci, cj, di, dj in SPOTS:
        a = f"(i - ({ci * n // 8} + {di} * ((epoch * {n}) div 40)))"
        b = f"(j - ({cj * n // 8} + {dj} * ((epoch * {n}) div 40)))"
        w = w + F.expr(f"cast(greatest(0, 200 - (125000 * ({a} * {a} + {b} * {b})) div {9 * n * n}) as bigint)")
    return every.select("epoch", "i", "j", w.alias("w"))


GRIDS = {
    "g_line": g_line, "g_qty": g_qty, "g_ord": g_ord, "g_emb": g_emb, "g_doc": g_doc, "g_page": g_page, "g_conv": g_conv,
    "g_part": g_part, "g_cust": g_cust, "g_bench": g_bench, "g_lab": g_lab, "g_val": g_val,
}
EPOCH_GRIDS = {"g_evt": g_evt, "g_emb": g_emb_epochs, "g_ship": g_ship}

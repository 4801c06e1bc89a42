"""The relational surround of the grids: joins, set operations, reports and windows, each a small function and a query."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hetgrid.plans import sql
from hetgrid.sources import grids
from hetgrid.sources.tables import table

QUERIES: dict = {}


def _add(name: str, oracle: str | None = None):
    def keep(f):
        QUERIES[name] = (f, oracle)
        return f

    return keep


@_add("semi_refined_documents", "SELECT doc_id, n_chars FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)")
def semi_refined(s, d):
    tagged = table(s, d, "labels", ["doc_id", "toxic"]).where("toxic = 1")
    return table(s, d, "documents", ["doc_id", "n_chars"]).join(tagged, "doc_id", "left_semi")


@_add("anti_orders_without_lines", "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def anti_orders(s, d):
    return table(s, d, "orders", ["o_orderkey", "o_custkey"]).join(table(s, d, "lineitem", ["l_orderkey"]), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti")


@_add("outer_lines_per_order", "SELECT o_orderkey, count(l_orderkey) AS lines FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def outer_lines(s, d):
    lines = table(s, d, "lineitem", ["l_orderkey"]).groupBy("l_orderkey").agg(F.count("*").alias("_n"))
    orders = table(s, d, "orders", ["o_orderkey"])
    return orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_orderkey", F.coalesce("_n", F.lit(0).cast("long")).alias("lines"))


@_add("join_grids", sql.with_("SELECT a.i, a.j, a.w AS w_line, b.w AS w_ord FROM cells a JOIN (SELECT g.i, g.j, CAST(1 + coalesce(s.s, 0) AS BIGINT) AS w FROM grid g LEFT JOIN seen2 s ON g.i = s.i AND g.j = s.j) b ON a.i = b.i AND a.j = b.j", **sql.cells("g_line", 32), seen2=sql.observed("g_ord", 32)))
def join_grids(s, d):
    a = grids.g_line(s, d, 32).withColumnRenamed("w", "w_line")
    return a.join(grids.g_ord(s, d, 32).withColumnRenamed("w", "w_ord"), ["i", "j"])


@_add(
    "full_outer_epochs",
    sql.with_("SELECT coalesce(a.i, b.i) AS i, coalesce(a.j, b.j) AS j, a.s AS s0, b.s AS s1 FROM (SELECT * FROM seen WHERE epoch = 0) a FULL JOIN (SELECT * FROM seen WHERE epoch = 1) b ON a.i = b.i AND a.j = b.j", seen=sql.events(32)),
)
def full_outer_epochs(s, d):
    seen = grids.g_evt(s, d, 32).where("w > 1").withColumn("s", F.col("w") - 1)
    a, b = (seen.where(F.col("epoch") == e).select("i", "j", F.col("s").alias(f"s{e}")) for e in (0, 1))
    return a.join(b, ["i", "j"], "full_outer")


@_add(
    "asof_last_value",
    "SELECT user_id, CAST(e AS INT) AS epoch, last_us FROM (SELECT u.user_id, e, max(CASE WHEN us < (e + 1) * 259200000000 THEN us END) AS last_us FROM (SELECT DISTINCT user_id FROM events) u, range(10) t(e), "
    "(SELECT user_id AS v, epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01') AS us FROM events) x WHERE v = u.user_id GROUP BY 1, 2) WHERE last_us IS NOT NULL",
)
def asof_last(s, d):
    """The last event of each user at the end of each epoch, carried forward where an epoch has none."""
    rows = grids.events_at(s, d).select("user_id", "us", F.expr("cast(us div 259200000000 as int)").alias("epoch"))
    latest = rows.groupBy("user_id", "epoch").agg(F.max("us").alias("_us"))
    every = latest.select("user_id").distinct().join(F.broadcast(s.range(10).select(F.col("id").cast("int").alias("epoch"))))
    along = Window.partitionBy("user_id").orderBy("epoch").rowsBetween(Window.unboundedPreceding, 0)
    carried = every.join(latest, ["user_id", "epoch"], "left").withColumn("last_us", F.last("_us", ignorenulls=True).over(along))
    return carried.where("last_us is not null").select("user_id", "epoch", "last_us")


@_add("created_cells", sql.with_("SELECT i, j FROM cells WHERE epoch = 5 AND w > 20 EXCEPT SELECT i, j FROM cells WHERE epoch = 0 AND w > 20", **sql.epoch_cells("g_ship", 64)))
def created(s, d):
    """Cells that the front of shipped lines has reached between two epochs."""
    cells = grids.g_ship(s, d, 64).where("w > 20")
    return cells.where("epoch = 5").select("i", "j").subtract(cells.where("epoch = 0").select("i", "j"))


@_add("kept_cells", sql.with_("SELECT i, j FROM cells WHERE epoch = 5 AND w > 20 INTERSECT SELECT i, j FROM cells WHERE epoch = 0 AND w > 20", **sql.epoch_cells("g_move", 64)))
def kept(s, d):
    cells = grids.g_move(s, 64).where("w > 20")
    return cells.where("epoch = 5").select("i", "j").intersect(cells.where("epoch = 0").select("i", "j"))


@_add("except_all_flags", "SELECT l_returnflag AS flag FROM lineitem WHERE l_linenumber = 1 EXCEPT ALL SELECT l_returnflag FROM lineitem WHERE l_linenumber = 2")
def except_all(s, d):
    rows = table(s, d, "lineitem", ["l_returnflag", "l_linenumber"])
    one, two = (rows.where(F.col("l_linenumber") == k).select(F.col("l_returnflag").alias("flag")) for k in (1, 2))
    return one.exceptAll(two)


@_add("cube_costs", "SELECT lang, source, CAST(sum(n_chars) AS BIGINT) AS cost, count(*) AS items FROM documents GROUP BY CUBE (lang, source)")
def cube_costs(s, d):
    return table(s, d, "documents", ["lang", "source", "n_chars"]).cube("lang", "source").agg(F.sum("n_chars").cast("long").alias("cost"), F.count("*").alias("items"))


@_add("rollup_regions", "SELECT r_name, n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def rollup_regions(s, d):
    rows = table(s, d, "customer", ["c_nationkey"]).groupBy("c_nationkey").agg(F.count("*").alias("_n"))
    nations = rows.join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return nations.rollup("r_name", "n_name").agg(F.sum("_n").alias("customers"))


@_add("pivot_flags", "SELECT l_linestatus, count(*) FILTER (l_returnflag = 'A') AS A, count(*) FILTER (l_returnflag = 'N') AS N, count(*) FILTER (l_returnflag = 'R') AS R FROM lineitem GROUP BY 1")
def pivot_flags(s, d):
    rows = table(s, d, "lineitem", ["l_linestatus", "l_returnflag"]).groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).count()
    return rows.na.fill(0, ["A", "N", "R"])


@_add("heaviest_cells", sql.with_("SELECT i, j, w FROM cells ORDER BY w DESC, i, j LIMIT 20", **sql.cells("g_emb", 64)))
def heaviest(s, d):
    """A top-k report."""
    return grids.g_emb(s, d, 64).orderBy(F.desc("w"), "i", "j").limit(20)


@_add("heaviest_per_nation", "SELECT c_nationkey, c_custkey, CAST(r AS INT) AS rank FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 3")
def heaviest_per_nation(s, d):
    order = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    rows = table(s, d, "customer", ["c_nationkey", "c_custkey", "c_acctbal"]).withColumn("rank", F.row_number().over(order))
    return rows.where("rank <= 3").select("c_nationkey", "c_custkey", "rank")


@_add("json_weights", "SELECT event_type, count(*) AS n, CAST(sum(CAST(json_extract(props, '$.k') AS BIGINT)) AS BIGINT) AS k FROM events GROUP BY 1")
def json_weights(s, d):
    rows = table(s, d, "events", ["event_type", "props"]).withColumn("k", F.from_json("props", "k bigint")["k"])
    return rows.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("k").alias("k"))


@_add("touched_users", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def touched_users(s, d):
    return table(s, d, "events", ["event_type", "user_id"]).groupBy("event_type").agg(F.count_distinct("user_id").alias("users"))


@_add("touched_users_sketch")
def touched_sketch(s, d):
    rows = table(s, d, "events", ["event_type", "user_id"]).groupBy("event_type").agg(F.hll_sketch_agg("user_id").alias("_s"))
    return rows.select("event_type", F.hll_sketch_estimate("_s").alias("users"))


@_add(
    "owner_islands",
    sql.with_("SELECT owner, min(curve) AS curve_lo, max(curve) AS curve_hi FROM (SELECT curve, owner, curve - row_number() OVER (PARTITION BY owner ORDER BY curve) AS run FROM owned) GROUP BY owner, run",
              **sql.keyed(sql.cells("g_emb", 32), 5), owned="SELECT curve, CAST(i * 4 // 32 * 4 + j * 4 // 32 AS INT) AS owner FROM keyed"),
)
def islands(s, d):
    """Runs of equal owners along the curve, here of the geometric tiles."""
    from hetgrid.operators import baselines, lists

    owned = lists.keyed(grids.g_emb(s, d, 32), 5).withColumn("owner", baselines.geometric(32, 16))
    return runs(owned)


def runs(owned: DataFrame) -> DataFrame:
    """A run's indices minus their ranks within the owner are all the same."""
    order = Window.partitionBy("owner").orderBy("curve")
    numbered = owned.withColumn("_run", F.col("curve") - F.row_number().over(order))
    return numbered.groupBy("owner", "_run").agg(F.min("curve").alias("curve_lo"), F.max("curve").alias("curve_hi")).drop("_run")


@_add("sampled_load", sql.with_("SELECT CAST(8 * sum(w) AS BIGINT) AS estimate FROM cells WHERE (i * 31 + j * 17) % 8 = 3", **sql.cells("g_line", 64)))
def sampled_load(s, d):
    """A cheap estimate of the total from a fixed eighth of the points; sampling is the feature here."""
    return grids.g_line(s, d, 64).where((F.col("i") * 31 + F.col("j") * 17) % 8 == 3).agg((8 * F.sum("w")).cast("long").alias("estimate"))


@_add("processor_nodes", "SELECT n_regionkey AS node, n_nationkey AS p, CAST(count(s_suppkey) AS BIGINT) AS capacity FROM nation LEFT JOIN supplier ON s_nationkey = n_nationkey GROUP BY 1, 2")
def processor_nodes(s, d):
    """25 processors in 5 nodes; suppliers stand for capacity."""
    counts = table(s, d, "supplier", ["s_nationkey"]).groupBy("s_nationkey").agg(F.count("*").alias("_n"))
    rows = table(s, d, "nation").join(counts, F.col("n_nationkey") == F.col("s_nationkey"), "left")
    return rows.select(F.col("n_regionkey").alias("node"), F.col("n_nationkey").alias("p"), F.coalesce("_n", F.lit(0).cast("long")).alias("capacity"))

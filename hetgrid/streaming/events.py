"""Streams of observed costs over ``events``.

The table's times have no zone, which watermarks refuse, so they are read in the session's zone.
Queries run to the end of the given input with ``availableNow`` and write to a table; on a cluster
the sink and the checkpoint lie in the shared folder.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hetgrid.operators import balance
from hetgrid.plans import sql
from hetgrid.plans.shared import shared_dir
from hetgrid.schema import SOURCES

QUERIES: dict = {}


def shared(spark: SparkSession) -> str:
    """A fresh folder below the shared one."""
    return f"{shared_dir(spark)}/hetgrid-stream-{uuid.uuid4().hex}"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The table as a stream, a file a batch."""
    rows = spark.readStream.schema(SOURCES["events"]).option("maxFilesPerTrigger", 1).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def finished(stream: DataFrame, mode: str = "append", sink=None) -> DataFrame:
    """Run a stream over all that is there and read back what it wrote.

    Files are written per batch by ``foreachBatch``: a batch's folder carries its number, so a batch
    that is run again overwrites itself.
    """
    spark, path = stream.sparkSession, shared(stream.sparkSession)

    def keep(batch: DataFrame, number: int) -> None:
        (sink(batch) if sink else batch).write.mode("overwrite").parquet(f"{path}/out/batch={number}")

    query = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    schema = stream.schema if sink is None else sink(spark.createDataFrame([], stream.schema)).schema
    written = spark.read.schema(schema).option("basePath", f"{path}/out").parquet(f"{path}/out/batch=*")
    if mode == "complete":
        last = spark.read.parquet(f"{path}/out").agg(F.max("batch")).first()[0]
        written = spark.read.schema(schema).parquet(f"{path}/out/batch={last}")
    return written.select(*schema.names)


def _cents() -> F:
    return F.sum(F.round(F.col("value") * 100).cast("long")).alias("w")


def tumbling(rows: DataFrame, length: str = "3 days") -> DataFrame:
    """Weights by user and window, late rows beyond a day dropped."""
    return rows.withWatermark("ts", "1 day").groupBy(F.window("ts", length), "user_id").agg(_cents()).select(F.unix_micros("window.start").alias("start_us"), "user_id", "w")


def sliding(rows: DataFrame, length: str = "6 days", slide: str = "3 days") -> DataFrame:
    return rows.withWatermark("ts", "1 day").groupBy(F.window("ts", length, slide), "user_id").agg(_cents()).select(F.unix_micros("window.start").alias("start_us"), "user_id", "w")


def sessions(rows: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Bursts of a user's activity."""
    grouped = rows.withWatermark("ts", "1 day").groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count("*").alias("n"))
    return grouped.select("user_id", F.unix_micros("s.start").alias("start_us"), "n")


def dedup(rows: DataFrame) -> DataFrame:
    """Each event once within the watermark."""
    return rows.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id")


def view_to_purchase(rows: DataFrame, within: str = "1 hour") -> DataFrame:
    """Views followed by a purchase of the same user within an hour: an interval join of two streams."""
    marked = rows.withWatermark("ts", "1 day")
    view = marked.where("event_type = 'view'").select(F.col("user_id").alias("u1"), F.col("ts").alias("t1"), F.col("event_id").alias("view_id"))
    bought = marked.where("event_type = 'purchase'").select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("event_id").alias("purchase_id"))
    joined = view.join(bought, F.expr(f"u1 = u2 and t2 >= t1 and t2 <= t1 + interval {within}"))
    return joined.select("view_id", "purchase_id", F.col("u1").alias("user_id"))


def with_owner(rows: DataFrame, users: DataFrame) -> DataFrame:
    """Stream-static join: the processor that owns each event's user."""
    return rows.join(users, "user_id").select("event_id", "user_id", "owner")


def newest_first(spark: SparkSession, sf_dir: str, days: tuple[int, int] = (22, 15)) -> DataFrame:
    """The table as a stream of three batches: what came after the first day named, after the second, and all before.

    Spark drops late rows by the watermark of the batch before, so the third batch is the first to lose any.
    """
    path, rows = f"{shared(spark)}/parts", spark.read.schema(SOURCES["events"]).parquet(f"{sf_dir}/events.parquet")
    new, old = (F.col("ts") >= F.lit("2024-01-01").cast("timestamp_ntz") + F.expr(f"interval {n} days") for n in days)
    for number, part in enumerate((rows.where(new), rows.where(old & ~new), rows.where(~old))):
        part.coalesce(1).write.mode("append").parquet(f"{path}/part{number}")
    stream = spark.readStream.schema(SOURCES["events"]).option("maxFilesPerTrigger", 1).parquet(f"{path}/part*")
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def late_rows(rows: DataFrame) -> DataFrame:
    """``(batches_with_late, dropped, kept)``: rows that came behind the watermark and were dropped, by Spark's own count."""
    spark, path = rows.sparkSession, shared(rows.sparkSession)
    stream = dedup(rows)
    query = stream.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    late = [sum(o.numRowsDroppedByWatermark for o in p.stateOperators) for p in query.recentProgress]
    kept = spark.read.schema(stream.schema).parquet(f"{path}/out").count()
    return spark.createDataFrame([(sum(n > 0 for n in late), sum(late), kept)], "batches_with_late long, dropped long, kept long")


def regridded(rows: DataFrame, processors: int) -> DataFrame:
    """After every batch the users' curve is cut anew by the loads so far; the last cut comes back."""
    loads = rows.groupBy(F.col("user_id").alias("curve")).agg(F.sum(F.round(F.col("value") * 100).cast("long")).alias("load"))
    return finished(loads, "complete", lambda batch: balance.assign(batch, [processors]))


def latest(rows: DataFrame) -> DataFrame:
    """Loads by user in update mode: a batch holds the users that it changed, and the last word on each counts."""
    spark, path = rows.sparkSession, shared(rows.sparkSession)
    loads = rows.groupBy("user_id").agg(_cents())

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/out/batch={number}")

    loads.writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{path}/out").groupBy("user_id").agg(F.max_by("w", "batch").alias("w"))


_win = "SELECT {s} AS start_us, user_id, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS w FROM events{x} GROUP BY 1, 2"
_three = 259_200_000_000
#: Windows that the watermark has closed when the input ends: the largest time less a day.
_closed = "(SELECT max(epoch_us(ts)) - 86400000000 FROM events)"
QUERIES["stream_tumbling"] = (
    lambda s, d: finished(tumbling(events(s, d))),
    f"SELECT * FROM ({_win.format(s=f'epoch_us(ts) // {_three} * {_three}', x='')}) WHERE start_us + {_three} <= {_closed}",
)
QUERIES["stream_tumbling_complete"] = (lambda s, d: finished(tumbling(events(s, d)), "complete"), _win.format(s=f"epoch_us(ts) // {_three} * {_three}", x=""))
QUERIES["stream_sliding"] = (
    lambda s, d: finished(sliding(events(s, d)), "complete"),
    _win.format(s=f"(epoch_us(ts) // {_three} - k) * {_three}", x=", (VALUES (0), (1)) v(k)"),
)
QUERIES["stream_session"] = (
    lambda s, d: finished(sessions(events(s, d)), "complete"),
    """SELECT user_id, min(us) AS start_us, count(*) AS n FROM (SELECT *, sum(CASE WHEN us - before < 1800000000 THEN 0 ELSE 1 END) OVER (PARTITION BY user_id ORDER BY us, event_id) AS run
FROM (SELECT user_id, event_id, epoch_us(ts) AS us, lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY epoch_us(ts), event_id) AS before FROM events)) GROUP BY user_id, run""",
)
QUERIES["stream_dedup"] = (lambda s, d: finished(dedup(events(s, d).union(events(s, d)))), "SELECT DISTINCT event_id, user_id FROM events")
QUERIES["stream_view_to_purchase"] = (
    lambda s, d: finished(view_to_purchase(events(s, d))),
    "SELECT a.event_id AS view_id, b.event_id AS purchase_id, a.user_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view' AND b.event_type = 'purchase'",
)
QUERIES["stream_with_owner"] = (
    lambda s, d: finished(with_owner(events(s, d), s.read.schema(SOURCES["events"]).parquet(f"{d}/events.parquet").select("user_id").distinct().withColumn("owner", (F.col("user_id") % 16).cast("int")))),
    "SELECT event_id, user_id, CAST(user_id % 16 AS INT) AS owner FROM events",
)
_late = "epoch_us(ts) < epoch_us(TIMESTAMP '2024-01-16')"
QUERIES["stream_late_rows"] = (
    lambda s, d: late_rows(newest_first(s, d)),
    f"SELECT CAST(1 AS BIGINT) AS batches_with_late, count(*) FILTER (late) AS dropped, count(*) FILTER (NOT late) AS kept FROM (SELECT {_late} AND epoch_us(ts) <= (SELECT max(epoch_us(ts)) FROM events) - 86400000000 AS late FROM events)",
)
QUERIES["stream_regrid"] = (
    lambda s, d: regridded(newest_first(s, d), 16),
    sql.with_(f"SELECT CAST(16 AS INT) AS P, curve, {sql.middle('load', '16')} AS owner FROM loads", loads="SELECT user_id AS curve, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS load FROM events GROUP BY 1"),
)
QUERIES["stream_update"] = (lambda s, d: latest(newest_first(s, d)), "SELECT user_id, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS w FROM events GROUP BY 1")

"""What the corpus operators share: inputs, written intermediate tables, connected components."""

from __future__ import annotations

import threading
import uuid
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Used only where the session names no shared folder and all runs on one machine, as in local tests.
LOCAL_SHARED = "/tmp/checkpoints"
#: Public Spark setting: an execution's shuffle files go as soon as it has ended.
SHUFFLE_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One input table; only Spark opens the path."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and every executor see."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named is None:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        named = held.get() if held.isDefined() else None
    if named is None:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and every executor see")
        named = LOCAL_SHARED
    return named.rstrip("/")


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once into the shared folder and read it back.

    It cuts the lineage, so a lost executor costs one read and not a recomputation, and nothing
    below is computed twice.  The shuffle files behind the table go once it is written.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/hetgrid-{uuid.uuid4().hex}/{name}"
    with setting(spark, SHUFFLE_CLEANUP, "true"):
        df.write.parquet(path)
    _tables().append(path)
    return spark.read.schema(df.schema).parquet(path)


#: Intermediate tables that each thread wrote and has not deleted; queries in other threads never see them.
_own = threading.local()


def _tables() -> list[str]:
    if not hasattr(_own, "written"):
        _own.written = []
    return _own.written


def release(spark: SparkSession, since: int = 0, keep: tuple[str, ...] = ()) -> None:
    """Delete this thread's intermediate tables written since a point, but for some; nothing may read them any more."""
    for path in [p for p in _tables()[since:] if p not in keep]:
        folder = spark._jvm.org.apache.hadoop.fs.Path(path).getParent()
        folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)
        _tables().remove(path)


def written() -> list[str]:
    """Paths of this thread's intermediate tables, oldest first."""
    return list(_tables())


@contextmanager
def setting(spark: SparkSession, name: str, value: str):
    """A session setting for the jobs run inside."""
    before = spark.conf.get(name, None)
    spark.conf.set(name, value)
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(name)
        else:
            spark.conf.set(name, before)


def batches_of(spark: SparkSession, rows: int):
    """Rows in an Arrow batch for the jobs run inside, so that wide rows stay within memory."""
    return setting(spark, "spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


def components(links: DataFrame) -> DataFrame:
    """Connected components of undirected links ``(a, b)`` of longs, as ``(v, p)``.

    ``p`` is the smallest vertex of the component; a vertex that is its own smallest has no row.
    Every round hooks each vertex to its smallest neighbour, shortens the paths to their roots
    and contracts the graph to the roots, which at least halves the vertices that still have a
    link.  All steps are joins and partial aggregates, whose rows never exceed the links; nothing
    but an emptiness test reaches the driver.
    """
    ordered = links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    edges = cut(ordered.where("a < b").distinct(), "links")
    labels = None
    while not edges.isEmpty():
        parent = cut(edges.groupBy(F.col("b").alias("v")).agg(F.min("a").alias("p")), "parents")
        parent = _roots(parent)
        labels = parent if labels is None else cut(_follow(labels, "p", parent).unionByName(parent), "labels")
        moved = _follow(_follow(edges, "a", parent), "b", parent)
        ordered = moved.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
        edges = cut(ordered.where("a < b").distinct(), "links")
    return edges.select(F.col("a").alias("v"), F.col("b").alias("p")) if labels is None else labels


def joined(labels: DataFrame, links: DataFrame) -> DataFrame:
    """``labels`` after more links ``(a, b)`` have joined some of their components.

    Only roots that the new links touch are worked on.
    """
    if links.isEmpty():
        return labels
    up = cut(labels, "labels")
    among = components(_follow(_follow(links, "a", up), "b", up))
    return cut(_follow(up, "p", among).unionByName(among), "labels")


def _follow(df: DataFrame, column: str, parent: DataFrame) -> DataFrame:
    """Replace ``column`` by its parent where it has one."""
    up = parent.select(F.col("v").alias(column), F.col("p").alias("_up"))
    out = df.join(up, column, "left")
    return out.select(*[F.coalesce("_up", column).alias(c) if c == column else F.col(c) for c in df.columns])


def _roots(parent: DataFrame) -> DataFrame:
    """Double the pointers until each leads to a root."""
    while True:
        up = parent.select(F.col("v").alias("p"), F.col("p").alias("_up"))
        hop = cut(
            parent.join(up, "p", "left").select(
                "v", F.coalesce("_up", "p").alias("p"), F.col("_up").isNotNull().alias("moved")
            ),
            "hops",
        )
        parent = hop.select("v", "p")
        if hop.where("moved").isEmpty():
            return parent


def whole(text: Column | str) -> Column:
    """A text, empty where it is null."""
    return F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit(""))

"""Wall-clock split of the partitioning overhead: weights, interpolation, local loads, total, cutting, moving."""

from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hetgrid.operators import balance, lists, remap, weights
from hetgrid.plans import experiments


@contextmanager
def timed(into: dict[str, float], part: str):
    began = time.monotonic()
    yield
    into[part] = round(time.monotonic() - began, 3)


def _done(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def breakdown(spark: SparkSession, sf_dir: str, bits: int = 8, depth: int = 2, processors: int = 64) -> dict[str, float]:
    """Seconds of each part of one repartitioning of the embedding grid, 256 points a side."""
    out: dict[str, float] = {}
    cells = experiments.keyed_grid(spark, sf_dir, "g_emb", bits).persist()
    with timed(out, "fetch_weights"):
        _done(cells)
    with timed(out, "interpolate"):
        _done(experiments.hierarchy(spark, sf_dir, bits, 3, depth).select("curve", weights.block_load().alias("load")))
    with timed(out, "local_loads"):
        work = lists.work_list(cells, depth).persist()
        _done(work)
    with timed(out, "global_work"):
        balance.threshold(work, processors).collect()
    with timed(out, "decompose"):
        owners = balance.assign(work, [processors]).persist()
        _done(owners)
    with timed(out, "redistribute"):
        named = cells.withColumn("g", F.shiftright("curve", 2 * depth))
        _done(remap.migrate(named, owners.withColumnRenamed("curve", "g"), processors, ["g"]))
    for df in (cells, work, owners):
        df.unpersist()
    return out

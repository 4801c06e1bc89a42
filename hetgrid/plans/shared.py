"""Cutting the lineage in the folder that the driver and every executor see."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: Used only where the session names no folder and all runs on one machine, as in local tests.
LOCAL_SHARED = "/tmp/checkpoints"


def shared_dir(spark: SparkSession) -> str:
    """The checkpoint folder of the session; an error on a cluster that names none."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named is None:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        named = held.get() if held.isDefined() else None
    if named is None:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and every executor see")
        named = LOCAL_SHARED
    return named.rstrip("/")


def written(df: DataFrame) -> DataFrame:
    """``df`` computed once and written into the checkpoint folder, so that many plans read it and none repeats it."""
    context = df.sparkSession.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        context.setCheckpointDir(shared_dir(df.sparkSession))
    return df.checkpoint()

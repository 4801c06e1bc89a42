"""Headline queries at ``BENCH_SF_DIR`` on ``local[BENCH_CPUS]``; prints one line of JSON."""

from __future__ import annotations

import json
import os
import re
import time

from pyspark.sql import SparkSession

#: Cuts and workloads of the grid engine; partitioning time stands beside them as ``overhead_*``.
HEADLINE = [
    "raster_line", "raster_embed", "hilbert_cells", "grain_loads", "block_pyramid", "assign_uniform", "assign_prefix", "assign_lazy", "assign_strict", "scatter_snake",
    "edge_cut_hilbert", "patches", "strategy_matrix", "granularity", "uni256_balance_emb", "uni512_balance_emb", "two_level_balance", "three_level_balance",
    "epoch_balance_moving", "migration_moving", "heun_step", "rd_snapshot", "stream_tumbling", "run_one_level", "run_two_levels", "run_three_levels",
]


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", str(os.cpu_count() or 8))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .appName("hetgrid-bench")
        .config("spark.driver.memory", "8g")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from hetgrid.registry import QUERIES

    QUERIES["grain_count"](spark, sf_dir).collect()  # warm-up
    taken = {}
    for name in HEADLINE:
        began = time.monotonic()
        QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        taken[name] = round(time.monotonic() - began, 3)
    from hetgrid.plans.overhead import breakdown

    parts = breakdown(spark, sf_dir)
    sf = re.search(r"sf([0-9.]+)", sf_dir)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(taken.values()), 3), "unit": "sec", "queries": taken, "overhead": parts, "sf": float(sf[1]) if sf else None}))
    spark.stop()


if __name__ == "__main__":
    main()

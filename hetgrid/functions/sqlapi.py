"""The engine from SQL text: functions, table functions and views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from hetgrid.functions.curve import forward_table

BITS = 20


def hilbert_sql(bits: int = BITS) -> str:
    """SQL of the Hilbert index of (i, j): five nested lookups in one literal table for 20 bits an axis."""
    groups = -(-bits // 4)
    table = f"array({','.join(map(str, forward_table()))})"
    key, at = "0L", str(256 * ((4 * groups - bits) % 2))
    for g in reversed(range(groups)):
        packed = f"{table}[{at} + (shiftright(i, {4 * g}) & 15) * 16 + (shiftright(j, {4 * g}) & 15)]"
        key, at = f"{key} + shiftleft(cast({packed} & 255 as bigint), {8 * g})", f"shiftright({packed}, 8) * 256"
    return key


@udtf(returnType="curve: bigint, size: int")
class BisectBlock:
    """The four children of a block, or the block itself at the least size."""

    def eval(self, curve: int, size: int, least: int):
        if size >= 2 * least:
            for q in range(4):
                yield 4 * curve + q, size // 2
        else:
            yield curve, size


@udtf(returnType="i: int, j: int")
class Neighbours:
    """The points that share a side with (i, j) on an n x n grid."""

    def eval(self, i: int, j: int, n: int):
        for a, b in ((i - 1, j), (i + 1, j), (i, j - 1), (i, j + 1)):
            if 0 <= a < n and 0 <= b < n:
                yield a, b


def register(spark: SparkSession, weights: DataFrame | None = None, assign: DataFrame | None = None, bits: int = 8) -> None:
    """``hilbert_key``, ``grain_of``, ``ancestor``, ``bisect_block``, ``neighbours`` and, if given, the views ``grid_w`` and ``grid_assign``."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION hilbert_key(i INT, j INT) RETURNS BIGINT RETURN {hilbert_sql(bits)}")
    for name in ("grain_of", "ancestor"):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(key BIGINT, k INT) RETURNS BIGINT RETURN shiftright(key, 2 * k)")
    spark.udtf.register("bisect_block", BisectBlock)
    spark.udtf.register("neighbours", Neighbours)
    if weights is not None:
        weights.createOrReplaceTempView("grid_w")
    if assign is not None:
        assign.createOrReplaceTempView("grid_assign")

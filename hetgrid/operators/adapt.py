"""The adaptive hierarchy: tag, cluster, nest, refine, transfer between levels, compare at regrids."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def neighbour_values(u: DataFrame, value: str, by: list[str] = ()) -> DataFrame:
    """Values at the four neighbours; beyond the rim the point's own (no flux)."""
    row, column = Window.partitionBy(*by, "j").orderBy("i"), Window.partitionBy(*by, "i").orderBy("j")
    v = F.col(value)
    return u.select(
        *u.columns,
        *[F.coalesce(f(v).over(w), v).alias(n) for n, f, w in (("_w", F.lag, row), ("_e", F.lead, row), ("_s", F.lag, column), ("_n", F.lead, column))],
    )


def indicator(u: DataFrame, value: str = "temp", estimator: str = "richardson", by: list[str] = ()) -> DataFrame:
    """Truncation-error estimate ``err`` of each point.

    ``gradient``: largest jump to a neighbour; ``curvature``: size of the second difference;
    ``richardson``: the second difference at spacing h against the one at 2h, over 15.
    """
    near = neighbour_values(u, value, by)
    second = F.abs(F.col("_w") + F.col("_e") + F.col("_s") + F.col("_n") - 4 * F.col(value))
    if estimator == "gradient":
        err = F.greatest(*[F.abs(F.col(c) - F.col(value)) for c in ("_w", "_e", "_s", "_n")])
    elif estimator == "curvature":
        err = second
    elif estimator == "richardson":
        row, column = Window.partitionBy(*by, "j").orderBy("i"), Window.partitionBy(*by, "i").orderBy("j")
        v = F.col(value)
        wide = [F.coalesce(f(v, 2).over(w), v) for f, w in ((F.lag, row), (F.lead, row), (F.lag, column), (F.lead, column))]
        coarse = (wide[0] + wide[1] + wide[2] + wide[3] - 4 * v) / 4
        fine = F.col("_w") + F.col("_e") + F.col("_s") + F.col("_n") - 4 * v
        near = near.withColumn("_err", F.abs(fine - coarse) / 15)
        return near.select(*u.columns, F.col("_err").alias("err"))
    else:
        raise ValueError(f"no estimator {estimator}")
    return near.select(*u.columns, err.alias("err"))


def tag(u: DataFrame, tolerance: float, value: str = "temp", estimator: str = "richardson") -> DataFrame:
    """Points whose error estimate passes the tolerance."""
    return indicator(u, value, estimator).where(F.col("err") > tolerance).select("i", "j")


def cluster(tags: DataFrame, block: int) -> DataFrame:
    """Block-aligned regions: any tagged point refines its whole block."""
    lo = {c: F.expr(f"{c} div {block} * {block}").cast("int") for c in "ij"}
    boxes = tags.groupBy(lo["i"].alias("lo_i"), lo["j"].alias("lo_j")).agg(F.count("*").alias("tags"))
    return boxes.select("lo_i", "lo_j", (F.col("lo_i") + block - 1).alias("hi_i"), (F.col("lo_j") + block - 1).alias("hi_j"), "tags")


def split_boxes(points: list[tuple[int, int]], efficiency: float = 0.7, least: int = 2) -> list[tuple[int, int, int, int]]:
    """Boxes around tags by their row and column counts.

    A box that is too empty is cut at an empty row or column, else where the counts' second difference
    changes sign most strongly, else in the middle of its longer side.
    """
    if not points:
        return []
    i0, i1 = min(p[0] for p in points), max(p[0] for p in points)
    j0, j1 = min(p[1] for p in points), max(p[1] for p in points)
    area = (i1 - i0 + 1) * (j1 - j0 + 1)
    if len(points) >= efficiency * area or max(i1 - i0, j1 - j0) + 1 <= least:
        return [(i0, j0, i1, j1)]
    best = None
    for axis, low, high in ((0, i0, i1), (1, j0, j1)):
        if high - low + 1 < 2:
            continue
        counts = [0] * (high - low + 1)
        for p in points:
            counts[p[axis] - low] += 1
        middle = (high - low) / 2
        for k in range(1, len(counts)):
            if counts[k - 1] == 0 or counts[k] == 0:
                score = (2, -abs(k - middle))
            else:
                bend = [counts[m - 1] - 2 * counts[m] + counts[m + 1] if 0 < m < len(counts) - 1 else 0 for m in (k - 1, k)]
                score = (1, abs(bend[1] - bend[0])) if bend[0] * bend[1] < 0 else (0, (high - low + 1) - abs(k - middle))
            if best is None or score > best[0]:
                best = (score, axis, low + k)
    _, axis, at = best
    halves = [p for p in points if p[axis] < at], [p for p in points if p[axis] >= at]
    return [box for half in halves for box in split_boxes(half, efficiency, least)]


def cluster_signature(tags: DataFrame, tile: int, efficiency: float = 0.7) -> DataFrame:
    """Boxes by signatures within tiles of ``tile`` points a side; a tile's tags go to one task."""

    def boxes(group: pd.DataFrame) -> pd.DataFrame:
        found = split_boxes(sorted(set(zip(group["i"], group["j"], strict=True))), efficiency)
        return pd.DataFrame(found, columns=["lo_i", "lo_j", "hi_i", "hi_j"])

    spots = [F.expr(f"{c} div {tile}").alias(f"_t{c}") for c in "ij"]
    return tags.select("i", "j", *spots).groupBy("_ti", "_tj").applyInPandas(boxes, "lo_i int, lo_j int, hi_i int, hi_j int")


def nest(blocks: DataFrame, parents: DataFrame, buffer: int, n: int, by: list[str] = ()) -> DataFrame:
    """Blocks grown by ``buffer`` blocks to each side, within the grid and within the next coarser level.

    ``blocks`` and ``parents`` are ``(by, bi, bj)`` block places of one size; ``n`` is blocks a side.
    """
    reach = F.sequence(F.lit(-buffer), F.lit(buffer))
    grown = blocks.select(*by, "bi", "bj", F.explode(reach).alias("_di")).select(*by, "bi", "bj", "_di", F.explode(reach).alias("_dj"))
    grown = grown.select(*by, (F.col("bi") + F.col("_di")).alias("bi"), (F.col("bj") + F.col("_dj")).alias("bj")).distinct()
    inside = grown.where(F.col("bi").between(0, n - 1) & F.col("bj").between(0, n - 1))
    return inside.join(parents.select(*by, "bi", "bj").distinct(), [*by, "bi", "bj"], "left_semi")


def error_levels(u: DataFrame, n: int, levels: int, tolerance: float, block: int, value: str = "w", estimator: str = "gradient", buffer: int = 1, by: list[str] = ()) -> DataFrame:
    """The hierarchy that the error estimate asks for: ``(by, bi, bj, level)`` of blocks of ``block`` points a side.

    Points are tagged, any tagged point takes its whole block, blocks grow by ``buffer`` and stay within
    the next coarser level.  The tolerance doubles with each level; the base level has all blocks.
    """
    place = [F.expr(f"{c} div {block}").cast("int").alias(f"b{c}") for c in "ij"]
    worst = indicator(u, value, estimator, by).groupBy(*by, *place).agg(F.max("err").alias("err"))
    parents = worst.select(*by, "bi", "bj")
    out = parents.withColumn("level", F.lit(0))
    for level in range(1, levels):
        parents = nest(worst.where(F.col("err") > tolerance * 2 ** (level - 1)), parents, buffer, n // block, by)
        out = out.unionByName(parents.withColumn("level", F.lit(level)))
    return out


def refine(points: DataFrame, factor: int = 2) -> DataFrame:
    """The ``factor ** 2`` children of each point."""
    step = F.sequence(F.lit(0), F.lit(factor - 1))
    rest = [c for c in points.columns if c not in ("i", "j")]
    down = points.select(*rest, "i", "j", F.explode(step).alias("_di")).select(*rest, "i", "j", "_di", F.explode(step).alias("_dj"))
    return down.select(*rest, (F.col("i") * factor + F.col("_di")).alias("i"), (F.col("j") * factor + F.col("_dj")).alias("j"))


def prolong(coarse: DataFrame, fine: DataFrame, value: str, factor: int = 2) -> DataFrame:
    """Coarse values put on the fine points above them."""
    parent = coarse.select(F.col("i").alias("_pi"), F.col("j").alias("_pj"), value)
    keyed = fine.select("i", "j", *[F.expr(f"{c} div {factor}").cast("int").alias(f"_p{c}") for c in "ij"])
    return keyed.join(parent, ["_pi", "_pj"]).select("i", "j", value)


def restrict(fine: DataFrame, value: str, factor: int = 2) -> DataFrame:
    """Means of the fine points over each coarse point."""
    return fine.groupBy(*[F.expr(f"{c} div {factor}").cast("int").alias(c) for c in "ij"]).agg(F.avg(value).alias(value))


def regrid(old: DataFrame, new: DataFrame, keys: list[str]) -> DataFrame:
    """Regions created, kept and deleted between two hierarchies."""
    a = old.select(*keys, F.lit(True).alias("_a")).distinct()
    b = new.select(*keys, F.lit(True).alias("_b")).distinct()
    change = F.when(F.col("_a") & F.col("_b"), "kept").when(F.col("_b"), "created").otherwise("deleted")
    return a.join(b, keys, "full_outer").select(*keys, change.alias("change"))


def build(work: DataFrame, levels: int, share: int = 2) -> DataFrame:
    """``work`` with ``level``, a row for each level that a grain carries: heavier grains carry more.

    Level l stands on the grains of ``share * 2 ** (l - 1)`` times the mean load or more, so finer levels
    lie within coarser ones.
    """
    total = work.agg(F.sum("load").alias("_t"), F.count("*").alias("_g"))
    bars = F.array(*[F.lit(share * 2 ** (level - 1)).cast("long") for level in range(1, levels)]) if levels > 1 else F.array().cast("array<bigint>")
    carried = F.size(F.filter(bars, lambda bar: F.col("load") * F.col("_g") >= bar * F.col("_t")))
    return work.join(F.broadcast(total)).select(*work.columns, F.explode(F.sequence(F.lit(0), carried)).alias("level"))

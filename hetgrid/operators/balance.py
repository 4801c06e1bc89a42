"""Cutting the curve into balanced contiguous shares.

Rules: ``prefix`` (parallel: the middle of a grain's load decides), ``lazy`` (the same result from
few blocks: only blocks that a cut goes through are bisected), ``strict`` and ``half`` (the
sequential walk with a shrinking remainder), ``optimal`` (the smallest possible largest load).

The parallel rules never put all grains in one task: grains are summed by bucket of the curve, the
few bucket totals are scanned, and each bucket scans its own grains.  The sequential rules walk one
list per group in one task and are meant for lists of up to ``MOST_SEQUENTIAL`` blocks.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

MOST_SEQUENTIAL = 1_000_000
MOST_TOP = 100_000
#: Bits of the curve index that one bucket spans.
BUCKET_BITS = 8
SEQUENTIAL = ("strict", "half", "optimal")


def prefix_sums(work: DataFrame, by: list[str] = (), bucket_bits: int = BUCKET_BITS, weight: str = "load") -> DataFrame:
    """``work`` with ``before``, the load ahead on the curve, and ``total``."""
    bucket = F.shiftright("curve", bucket_bits).alias("_bucket")
    rows = work.withColumn("_bucket", bucket)
    totals = rows.groupBy(*by, "_bucket").agg(F.sum(weight).cast("long").alias("_sum"))
    along = Window.partitionBy(*by).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    # one row for each bucket: at most 4 ** (bits of the grid) >> bucket_bits of them
    totals = totals.select(
        *by,
        "_bucket",
        F.coalesce(F.sum("_sum").over(along), F.lit(0).cast("long")).alias("_ahead"),
        F.sum("_sum").over(Window.partitionBy(*by)).alias("total"),
    )
    inside = Window.partitionBy(*by, "_bucket").orderBy("curve").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("_within", F.coalesce(F.sum(weight).over(inside), F.lit(0).cast("long")))
    rows = rows.join(totals, [*by, "_bucket"])
    return rows.withColumn("before", F.col("_ahead") + F.col("_within")).drop("_bucket", "_ahead", "_within")


def threshold(work: DataFrame, processors: int, by: list[str] = ()) -> DataFrame:
    """The load that every processor would have under perfect balance."""
    return work.groupBy(*by).agg((F.sum("load") / processors).alias("threshold"), F.sum("load").cast("long").alias("total"))


def middle_owner(before: str, weight: str, total: str, processors: str) -> str:
    """SQL of the owner of a grain: the share in which the middle of its load lies; exact in 38 digits."""
    doubled = f"cast(2 * cast({before} as decimal(38,0)) + {weight} as decimal(38,0))"
    return f"cast(least({processors} - 1, ({doubled} * {processors}) div (2 * cast({total} as decimal(38,0)))) as int)"


def assign_prefix(work: DataFrame, processors: list[int], by: list[str] = (), weight: str = "load", keep: list[str] = ()) -> DataFrame:
    """``(by, P, curve, owner, keep)`` for each number of processors; the sums are made once for all of them.

    Columns named in ``keep`` come along, so that nothing has to be joined back.
    """
    summed = prefix_sums(work, by, weight=weight).withColumnRenamed(weight, "_w")
    spread = summed.withColumn("P", F.explode(F.array(*map(F.lit, processors))))
    return spread.select(*by, "P", "curve", F.expr(middle_owner("before", "_w", "total", "P")).alias("owner"), *keep)


def walk(loads: np.ndarray, processors: int, rule: str) -> np.ndarray:
    """Owners of grains in curve order.

    A grain joins processor p while the load stays within the remainder's fair share (``strict``) or
    its middle does (``half``); an empty processor takes any grain.  The remainder shrinks by what a
    processor holds when the next one opens.
    """
    if rule == "optimal":
        return walk_optimal(loads, processors)
    owners = np.empty(len(loads), np.int64)
    p, held, left = 0, 0, int(loads.sum())
    for k, w in enumerate(loads.tolist()):
        reach = 2 * held + w if rule == "half" else held + w
        room = 2 * left if rule == "half" else left
        if held and reach * (processors - p) > room:
            p, left, held = p + 1, left - held, 0
        held += w
        owners[k] = p
    return owners


def _fill(loads: list[int], most: int, processors: int) -> list[int] | None:
    owners, p, held = [], 0, 0
    for w in loads:
        if held and held + w > most:
            p, held = p + 1, 0
        held += w
        owners.append(p)
    return owners if p < processors and max(loads, default=0) <= most else None


def walk_optimal(loads: np.ndarray, processors: int) -> np.ndarray:
    """Bisection on the bottleneck; each guess is filled greedily."""
    each = loads.tolist()
    low, high = max(max(each, default=0), -(-sum(each) // processors)), sum(each)
    while low < high:
        middle = (low + high) // 2
        if _fill(each, middle, processors) is None:
            low = middle + 1
        else:
            high = middle
    return np.array(_fill(each, low, processors), np.int64)


def walk_blocks(loads: np.ndarray, processors: int, rule: str) -> tuple[np.ndarray, int]:
    """The walk over whole blocks that are bisected on demand, and the number of blocks visited.

    ``loads`` has a power of four grains in curve order; block sums come from one running sum, so
    taking a block apart never sums again.
    """
    ahead = np.concatenate([[0], np.cumsum(loads)])
    owners = np.empty(len(loads), np.int64)
    p, held, left, visits = 0, 0, int(ahead[-1]), 0
    stack = [(0, len(loads))]
    while stack:
        low, size = stack.pop()
        w, visits = int(ahead[low + size] - ahead[low]), visits + 1
        reach = 2 * held + w if rule == "half" else held + w
        room = 2 * left if rule == "half" else left
        fits = reach * (processors - p) <= room
        if size > 1 and not fits:
            quarter = size // 4
            stack += [(low + q * quarter, quarter) for q in (3, 2, 1, 0)]
            continue
        if not fits and held:
            p, left, held = p + 1, left - held, 0
        held += w
        owners[low : low + size] = p
    return owners, visits


def assign_sequential(work: DataFrame, processors: list[int], rule: str, by: list[str] = (), weight: str = "load", unit: str = "grains") -> DataFrame:
    """``(by, P, curve, owner)`` by a sequential rule; one task walks one list for one number of processors."""
    rows = work.select(*by, "curve", F.col(weight).alias("_w")).withColumn("P", F.explode(F.array(*map(F.lit, processors))))

    def cut(group: pd.DataFrame) -> pd.DataFrame:
        if len(group) > MOST_SEQUENTIAL:
            raise ValueError(f"{len(group)} blocks in one list; use the rule prefix or lazy")
        group = group.sort_values("curve")
        loads, count = group["_w"].to_numpy(np.int64), int(group["P"].iloc[0])
        owners = walk_blocks(loads, count, rule)[0] if unit == "recursive" else walk(loads, count, rule)
        return group.assign(owner=owners.astype(np.int32))[[*by, "P", "curve", "owner"]]

    kinds = dict(work.dtypes)
    schema = ", ".join([*(f"{c} {kinds[c]}" for c in by), "P int", "curve long", "owner int"])
    return rows.groupBy(*by, "P").applyInPandas(cut, schema)


def top_of(work: DataFrame, least: int = 4) -> int:
    """Bisections from the grains up to blocks of which there are no more than ``MOST_TOP``."""
    last, top = work.agg(F.max("curve")).first()[0] or 0, least
    while last >> 2 * top >= MOST_TOP:
        top += 1
    return top


def assign_lazy(work: DataFrame, processors: list[int], top: int | None = None) -> DataFrame:
    """``(P, curve, depth, owner)`` of settled blocks; equals ``prefix`` on their grains.

    Starts at the blocks ``top`` bisections above the grains, by default as many as ``MOST_TOP`` asks for.  A
    block is settled when the middles of all its grains must fall in one share; only blocks that a cut
    goes through are taken apart, at most one for each cut and level, so the driver sees about
    ``4 * processors`` rows a level however long the list is.  Sums are summed once, for all levels.
    """
    from hetgrid.operators.lists import pyramid

    top = top_of(work) if top is None else top
    tree = pyramid(work, top).persist()
    try:
        first = tree.where(F.col("depth") == top).orderBy("curve").limit(MOST_TOP + 1).collect()
        if len(first) > MOST_TOP:
            raise ValueError(f"more than {MOST_TOP} blocks at the top; start higher")
        total, fronts, settled = sum(r["load"] for r in first), {}, []
        for p in processors:
            before, fronts[p] = 0, []
            for r in first:
                fronts[p].append((r["curve"], r["load"], before))
                before += r["load"]
        for depth in range(top, -1, -1):
            torn: dict[int, dict[int, int]] = {}
            for p, front in fronts.items():
                torn[p] = {}
                for block, load, before in front:
                    # middles lie strictly inside a block
                    low, high = (min(p - 1, at * p // (2 * total)) for at in (2 * before, 2 * (before + load) - 1))
                    if depth == 0:
                        settled.append((p, block, 0, min(p - 1, (2 * before + load) * p // (2 * total))))
                    elif low == high:
                        settled.append((p, block, depth, low))
                    else:
                        torn[p][block] = before
            parents = sorted({block for t in torn.values() for block in t})
            if not parents:
                break
            up = F.shiftright("curve", 2)
            children = tree.where((F.col("depth") == depth - 1) & up.isin(parents)).orderBy("curve").collect()
            fronts = {}
            for p, t in torn.items():
                fronts[p] = []
                for r in children:
                    if (parent := r["curve"] >> 2) in t:
                        fronts[p].append((r["curve"], r["load"], t[parent]))
                        t[parent] += r["load"]
    finally:
        tree.unpersist()
    return work.sparkSession.createDataFrame(settled, "P int, curve long, depth int, owner int")


def assign(work: DataFrame, processors: list[int], rule: str = "prefix", by: list[str] = (), weight: str = "load", unit: str = "grains") -> DataFrame:
    """Owners of all grains under a rule, for each number of processors."""
    if rule == "prefix":
        return assign_prefix(work, processors, by, weight)
    if rule == "lazy":
        return spread_lazy(work, processors)
    if rule not in SEQUENTIAL:
        raise ValueError(f"no rule {rule}")
    return assign_sequential(work, processors, rule, by, weight, unit)


def spread_lazy(work: DataFrame, processors: list[int], top: int | None = None) -> DataFrame:
    """The lazy rule's blocks taken down to grains."""
    size = F.expr("shiftleft(1L, 2 * depth)")
    low = F.col("curve") * size
    return assign_lazy(work, processors, top).select("P", F.explode(F.sequence(low, low + size - 1)).alias("curve"), "owner")


def intervals(owners: DataFrame, by: list[str] = ()) -> DataFrame:
    """Contiguous shares ``(by, curve_lo, curve_hi, owner, grains)``.

    Owners never fall along the curve, so each has one interval.
    """
    return owners.groupBy(*by, "owner").agg(F.min("curve").alias("curve_lo"), F.max("curve").alias("curve_hi"), F.count("*").alias("grains"))


def own(points: DataFrame, shares: DataFrame, shift: int = 0) -> DataFrame:
    """Points with the owner of the interval that holds them.

    The shares are one row a processor.  Each is cut into the buckets of the curve that it reaches,
    which are few more than processors and buckets; a point meets the shares of its own bucket only.
    """
    bucket = F.shiftright("curve", shift + BUCKET_BITS)
    reach = F.explode(F.sequence(F.shiftright("curve_lo", BUCKET_BITS), F.shiftright("curve_hi", BUCKET_BITS)))
    spread = shares.select("curve_lo", "curve_hi", "owner").select(reach.alias("_bucket"), "curve_lo", "curve_hi", "owner")
    met = points.withColumn("_bucket", bucket).join(spread, "_bucket")
    return met.where(F.shiftright("curve", shift).between(F.col("curve_lo"), F.col("curve_hi"))).drop("_bucket", "curve_lo", "curve_hi")


def diffusive(loads: dict[int, int], grains_of: list[tuple[int, int]], rounds: int) -> list[int]:
    """Neighbourhood-only balancing of one list: in each round adjacent owners shift their boundary.

    ``grains_of`` has (owner, load) along the curve.  A boundary grain moves to the lighter side if
    that lowers the larger of the two loads.
    """
    owners, weights = [o for o, _ in grains_of], [w for _, w in grains_of]
    held = dict(loads)
    for _ in range(rounds):
        moved = False
        for k in range(1, len(owners)):
            a, b = owners[k - 1], owners[k]
            if a == b:
                continue
            for at, source, target in ((k - 1, a, b), (k, b, a)):
                w = weights[at]
                if held[source] > w and max(held[source] - w, held[target] + w) < max(held[source], held[target]):
                    owners[at] = target
                    held[source] -= w
                    held[target] += w
                    moved = True
                    break
        if not moved:
            break
    return owners


def assign_diffusive(work: DataFrame, start: DataFrame, processors: int, rounds: int) -> DataFrame:
    """``(P, curve, owner)`` after neighbourhood rounds from the assignment ``start``; one task walks one list."""

    def shift(group: pd.DataFrame) -> pd.DataFrame:
        if len(group) > MOST_SEQUENTIAL:
            raise ValueError(f"{len(group)} blocks in one list; use the rule prefix or lazy")
        group = group.sort_values("curve")
        loads = dict.fromkeys(range(processors), 0) | group.groupby("owner")["load"].sum().to_dict()
        owners = diffusive(loads, list(zip(group["owner"], group["load"], strict=True)), rounds)
        return group.assign(owner=owners)[["P", "curve", "owner"]].astype({"owner": "int32"})

    rows = start.join(work.select("curve", "load"), "curve").select("P", "curve", "owner", "load")
    return rows.groupBy("P").applyInPandas(shift, "P int, curve long, owner int")

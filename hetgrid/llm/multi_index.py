"""Inverted multi-index for nearest neighbours by largest inner product.

Both halves of a vector are quantised apart, with about ``1.2 * sqrt(n)`` centroids each for n vectors,
fitted on a bounded hash-ordered sample of ``FIT_ROWS`` vectors; every vector is indexed under its pair
of centroids.  A query takes centroid pairs from a heap, best sum of the two halves' inner products
first, until the pairs hold a share of all vectors (and more than it returns).  All vectors of these
pairs are scored exactly in double precision and the best ``K`` stay, ties to the smaller id.

The share is the least that finds ``RECALL`` of the true neighbours of ``TRIAL_ROWS`` sampled vectors
within the sample, so it follows the data: vectors without clusters need much of the table.  Pairs of
centroids are laid out in lanes of neighbouring first centroids, and lanes in blocks, so one product of
two matrices scores many pairs and a hot centroid is spread over blocks.

Cases: vectors that are null, zero, hold null or non-finite components, have a null id or a length
other than the commonest take no part; fewer vectors than ``K`` give all of them; repeated ids are
separate vectors, but never a query's own row; an empty table gives no rows; other columns are not
read.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hetgrid.llm.common import batches_of, cut

K = 20
ROUNDS, FIT_ROWS, SEED = 10, 8192, 7
LEAST_CENTROIDS, MOST_CENTROIDS = 16, 1024
RECALL, TRIAL_ROWS = 0.94, 128
#: Vectors and queries in a block, and pairs of blocks in an Arrow batch.
VECTORS, QUERIES, BATCH = 4096, 512, 4


def usable(table: DataFrame, vector: str = "embedding") -> DataFrame:
    """``(vec_id, vec)`` of the vectors that take part."""
    v = F.col(vector)
    good = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    rows = table.where(v.isNotNull() & F.col("vec_id").isNotNull()).where(good).select("vec_id", v.cast("array<double>").alias("vec"))
    sizes = rows.groupBy(F.size("vec").alias("n")).count().orderBy(F.desc("count"), "n").first()
    return rows.where(F.size("vec") == (sizes["n"] if sizes else 0))


def kmeans(rows: np.ndarray, centroids: int, rounds: int = ROUNDS, seed: int = SEED) -> np.ndarray:
    """Lloyd's rounds from a seeded choice of rows; an empty centroid keeps its place."""
    rng = np.random.default_rng(seed)
    at = rows[rng.choice(len(rows), min(centroids, len(rows)), replace=False)].copy()
    for _ in range(rounds):
        near = nearest(rows, at)
        for c in range(len(at)):
            if (near == c).any():
                at[c] = rows[near == c].mean(axis=0)
    return at


def nearest(rows: np.ndarray, at: np.ndarray) -> np.ndarray:
    return ((at**2).sum(axis=1) - 2 * rows @ at.T).argmin(axis=1)


def centroids_for(n: int) -> int:
    """The power of two next to ``1.2 * sqrt(n)``, within bounds."""
    wanted = 2 ** round(np.log2(max(1.2 * np.sqrt(n), 1)))
    return int(min(max(wanted, LEAST_CENTROIDS), MOST_CENTROIDS))


def traverse(first: np.ndarray, second: np.ndarray, counts: np.ndarray, wanted: float) -> list[tuple[int, int]]:
    """Centroid pairs by falling sum of ``first[i] + second[j]`` until they hold ``wanted`` vectors.

    A heap holds one pair for each first centroid that has been reached: the best that has not left.
    """
    rank1, rank2 = np.argsort(-first, kind="stable"), np.argsort(-second, kind="stable")
    ups, acrosses = first[rank1].tolist(), second[rank2].tolist()
    held_by = counts[np.ix_(rank1, rank2)].tolist()
    names1, names2 = rank1.tolist(), rank2.tolist()
    out, held = [], 0
    heap = [(-(ups[0] + acrosses[0]), 0, 0)]
    while heap and held < wanted:
        _, i, j = heap[0]
        if many := held_by[i][j]:
            out.append((names1[i], names2[j]))
            held += many
        if j + 1 < len(acrosses):
            heapq.heapreplace(heap, (-(ups[i] + acrosses[j + 1]), i, j + 1))
        else:
            heapq.heappop(heap)
        if j == 0 and i + 1 < len(ups):
            heapq.heappush(heap, (-(ups[i + 1] + acrosses[0]), i + 1, 0))
    return out


def share_for(rows: np.ndarray, book1: np.ndarray, book2: np.ndarray, k: int, recall: float = RECALL) -> float:
    """The least share of the vectors, in hundredths, whose scores find ``recall`` of the nearest in a sample."""
    half, asked = book1.shape[1], min(TRIAL_ROWS, len(rows))
    cells = nearest(rows[:, :half], book1) * len(book2) + nearest(rows[:, half:], book2)
    counts = np.bincount(cells, minlength=len(book1) * len(book2))
    needed = []
    for q in range(asked):
        close = rows @ rows[q]
        close[q] = -np.inf
        sums = ((book1 @ rows[q, :half])[:, None] + (book2 @ rows[q, half:])[None, :]).ravel()
        order = np.argsort(-sums, kind="stable")
        before = np.empty(len(order), np.int64)
        before[order] = np.cumsum(counts[order]) - counts[order]
        needed.append(before[cells[np.argsort(-close, kind="stable")[: min(k, len(rows) - 1)]]])
    found = np.sort(np.concatenate(needed)) if needed else np.empty(0)
    if not len(found):
        return 1.0
    return min(1.0, (np.floor(100 * found[min(len(found) - 1, int(recall * len(found)))] / len(rows)) + 1) / 100)


def best(scores: np.ndarray, rows: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Places of the ``k`` largest scores of each row, ties to the smaller id."""
    order = np.lexsort((ids, -scores, rows))
    rank = np.arange(len(order)) - np.searchsorted(rows[order], rows[order])
    return order[rank < k]


def lanes_of(sizes: np.ndarray) -> np.ndarray:
    """First centroids taken together, in order, until they hold a block of vectors; the lane of each."""
    lane, held, out = 0, 0, []
    for n in sizes:
        if held and held + n > VECTORS:
            lane, held = lane + 1, 0
        out.append(lane)
        held += n
    return np.array(out)


def search(table: DataFrame, is_query: Column, vector: str = "embedding", k: int = K, share: float | None = None, centroids: int | None = None) -> DataFrame:
    """``(query_id, rank, vec_id, score)``: the ``k`` nearest other rows found for each query row.

    ``share`` and ``centroids`` are chosen from the sample and the number of vectors if not given.
    """
    spark = table.sparkSession
    base = cut(usable(table, vector), "vectors")
    sample = base.orderBy(F.xxhash64("vec_id"), "vec_id").limit(FIT_ROWS).toPandas()
    if not len(sample):
        return base.select(F.col("vec_id").alias("query_id"), F.lit(0).alias("rank"), "vec_id", F.lit(0.0).alias("score"))
    rows = np.stack(sample["vec"].to_numpy())
    half = rows.shape[1] // 2
    centroids = min(len(rows), centroids or centroids_for(base.count()))
    book1, book2 = kmeans(rows[:, :half], centroids), kmeans(rows[:, half:], centroids)
    share = share_for(rows, book1, book2, k) if share is None else share

    def index(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            if len(batch):
                x = np.stack(batch["vec"].to_numpy())
                yield pd.DataFrame({"vec_id": batch["vec_id"], "c1": nearest(x[:, :half], book1), "c2": nearest(x[:, half:], book2), "raw": [r.tobytes() for r in x]})

    indexed = cut(base.mapInPandas(index, "vec_id long, c1 int, c2 int, raw binary"), "index")
    # at most centroids * centroids rows
    counts = np.zeros((centroids, centroids), np.int64)
    for row in indexed.groupBy("c1", "c2").count().collect():
        counts[row["c1"], row["c2"]] = row["count"]
    wanted = max(share * counts.sum(), k + 1)
    sizes = counts.sum(axis=1)
    lane = lanes_of(sizes)
    lows = np.searchsorted(lane, np.arange(lane[-1] + 2))
    blocks = np.maximum(1, -(-np.bincount(lane, sizes).astype(int) // VECTORS))

    def routes(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for query, raw in zip(batch["vec_id"], batch["raw"], strict=True):
                q = np.frombuffer(raw)
                open_ = np.zeros((centroids, centroids), bool)
                pairs = np.array(traverse(book1 @ q[:half], book2 @ q[half:], counts, wanted))
                open_[pairs[:, 0], pairs[:, 1]] = True
                for at in np.unique(lane[pairs[:, 0]]).tolist():
                    out.append((query, at, np.packbits(open_[lows[at] : lows[at + 1]]).tobytes(), raw))
            yield pd.DataFrame(out, columns=["query_id", "lane", "mask", "raw"])

    asked = cut(indexed.where(is_query).mapInPandas(routes, "query_id long, lane int, mask binary, raw binary"), "routes")

    def at(values: np.ndarray, index: Column) -> Column:
        return F.get(F.array(*[F.lit(int(v)) for v in values]), index)

    spot = F.pmod(F.xxhash64("vec_id"), at(blocks, F.col("lane"))).cast("int").alias("part")
    cell = (F.col("c1") - at(lows[:-1], F.col("lane"))) * centroids + F.col("c2")
    laid = indexed.withColumn("lane", at(lane, F.col("c1"))).select("lane", spot, F.struct("vec_id", cell.alias("cell"), "raw").alias("v"))
    laid = laid.groupBy("lane", "part").agg(F.collect_list("v").alias("v"))
    laid = laid.select("lane", "part", F.col("v.vec_id").alias("ids"), F.col("v.cell").alias("cells"), F.col("v.raw").alias("raws"))
    # one row a lane, of which there are no more than centroids
    many = {r["lane"]: r["count"] for r in asked.groupBy("lane").count().collect()}
    query_parts = np.array([-(-many.get(c, 0) // QUERIES) or 1 for c in range(len(blocks))])
    spot = F.pmod(F.xxhash64("query_id"), at(query_parts, F.col("lane"))).cast("int").alias("query_part")
    queries = asked.select("lane", spot, F.struct("query_id", "mask", "raw").alias("q")).groupBy("lane", "query_part").agg(F.collect_list("q").alias("q"))
    every_part = F.explode(F.sequence(F.lit(0), at(blocks, F.col("lane")) - 1)).alias("part")
    queries = queries.select("lane", every_part, F.col("q.query_id").alias("queries"), F.col("q.mask").alias("masks"), F.col("q.raw").alias("query_raws"))

    def score(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for row in batch.itertuples(index=False):
                ids, names = np.asarray(row.ids, np.int64), np.asarray(row.queries, np.int64)
                x = np.frombuffer(b"".join(row.raws)).reshape(len(ids), -1)
                q = np.frombuffer(b"".join(row.query_raws)).reshape(len(names), -1)
                masks = np.unpackbits(np.frombuffer(b"".join(row.masks), np.uint8).reshape(len(names), -1), axis=1)
                close = np.where((masks[:, np.asarray(row.cells)] == 1) & (names[:, None] != ids[None, :]), q @ x.T, -np.inf)
                if len(ids) > k:
                    kth = np.partition(close, len(ids) - k, axis=1)[:, len(ids) - k, None]
                    # a block product may differ in the last bits, so near ties stay for the exact scores
                    kth = np.where(np.isfinite(kth), kth - 1e-9 * np.maximum(1.0, np.abs(kth)), kth)
                    close = np.where(close >= kth, close, -np.inf)
                at_query, at_id = np.nonzero(close > -np.inf)
                exact = (x[at_id] * q[at_query]).sum(axis=1)
                keep = best(exact, at_query, ids[at_id], k)
                yield pd.DataFrame({"query_id": names[at_query[keep]], "vec_id": ids[at_id[keep]], "score": exact[keep]})

    met = queries.hint("merge").join(laid.hint("merge"), ["lane", "part"])
    with batches_of(spark, BATCH):
        found = cut(met.mapInPandas(score, "query_id long, vec_id long, score double"), "found")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    ranked = found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return ranked.select("query_id", "rank", "vec_id", "score")

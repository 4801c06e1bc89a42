"""Candidate pairs from signature bands, and the components of the links that an exact check confirms.

Vertices are longs.  ``members`` has ``(key, v, head)``: a vertex for each band that it shares with
another, and the band's smallest vertex.  ``signs`` has ``(v, size, sig)``: the size of its set and its
minima, ``width`` bytes each.  A pair's minima are compared batch by batch, and the pair goes as soon as
the posterior probability of reaching the threshold falls under the chosen miss probability.

Candidates are drawn in two rounds.  First every member of a band meets the band's smallest member only,
so a group of n near copies gives n - 1 pairs.  After those links are joined into components, members
outside the largest component of their band are laid against the band's members in blocks of bounded
size, signatures only.  Of this only the vertices come out that have a plausible partner in another
component, at most one row for each member and block; they meet in blocks once more, with their texts
or sets, and each block confirms as many pairs as it takes to join its components.  So neither a pair
inside a component nor a list of all pairs of a group is ever made.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import lru_cache, reduce
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hetgrid.llm.common import batches_of, components, cut, joined

#: The chance of losing a pair at the threshold that each look may take.
MISS = 1e-6
#: Vertices in a block of signatures, pairs of blocks in an Arrow batch, and pairs compared at a time.
BLOCK, BLOCK_ROWS, PAIRS = 256, 128, 1 << 18
#: Pairs of blocks with contents in an Arrow batch, columns in a slice of an incidence matrix, and pairs a set from
#: which a product of such matrices is cheaper than one pair after the other.
CONTENT_ROWS, SLICE, DENSE = 8, 4096, 4
#: Vertices in a block where pairs are rows of a join.
ROW_BLOCK = 2048
#: Members of torn bands from which one more part is worth its shuffles: each leaves the driver a thread for a minute.
PART_ROWS = 50_000


@lru_cache(maxsize=8)
def least_matches(n: int, batch: int, percent: int, miss: float) -> tuple[tuple[int, int], ...]:
    """For each look after k hashes, the fewest matches that keep a pair.

    With a uniform prior the similarity after m matches of k is Beta(m + 1, k - m + 1), so it
    reaches t with the probability that a Binomial(k + 1, t) is at most m.
    """
    t, looks = percent / 100, []
    for k in range(batch, n + 1, batch):
        tail, m = 0.0, -1
        while tail < miss and m < k:
            m += 1
            tail += comb(k + 1, m) * t**m * (1 - t) ** (k + 1 - m)
        looks.append((k, m))
    return tuple(looks)


def heads_of(spread: DataFrame) -> DataFrame:
    """``(key, head)`` of the bands of ``spread``, rows ``(v, key)``, that two vertices or more share."""
    return ends_of(spread).select("key", "head")


def ends_of(spread: DataFrame) -> DataFrame:
    """``(key, head, tail, many)`` of those bands: their smallest and largest vertex and their vertices."""
    ends = spread.groupBy("key").agg(F.min("v").alias("head"), F.max("v").alias("tail"), F.count("*").alias("many"))
    return ends.where("head <> tail")


def _matrix(signatures: pa.Array, width: int) -> np.ndarray:
    """Signatures of one length as a matrix with a row for each."""
    at = np.frombuffer(signatures.buffers()[1], np.int32)[signatures.offset : signatures.offset + len(signatures) + 1]
    return np.frombuffer(signatures.buffers()[2], f"<u{width}", offset=int(at[0]), count=int(at[-1] - at[0]) // width).reshape(len(signatures), -1)


def _agreeing(one: np.ndarray, two: np.ndarray, i: np.ndarray, j: np.ndarray, looks: tuple) -> tuple[np.ndarray, np.ndarray]:
    """Places among the pairs ``(i, j)`` of rows that pass all looks, and their matches."""
    live, matches, seen = np.arange(len(i)), np.zeros(len(i), np.int64), 0
    for k, least in looks:
        matches = matches + (one[i[live], seen:k] == two[j[live], seen:k]).sum(axis=1)
        left = matches >= least
        live, matches, seen = live[left], matches[left], k
    return live, matches


def plausible(pairs: DataFrame, signs: DataFrame, percent: int, looks: tuple, width: int) -> DataFrame:
    """Candidate pairs ``(a, b)`` that the signatures and the sets' sizes do not rule out."""

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                one, two = (_matrix(batch.column(c), width) for c in ("sig_a", "sig_b"))
                rows = np.arange(batch.num_rows)
                live, _ = _agreeing(one, two, rows, rows, looks)
                yield batch.select(["a", "b"]).take(pa.array(live))

    one = signs.select(F.col("v").alias("a"), F.col("sig").alias("sig_a"), F.col("size").alias("n_a"))
    two = signs.select(F.col("v").alias("b"), F.col("sig").alias("sig_b"), F.col("size").alias("n_b"))
    near = 100 * F.least("n_a", "n_b") >= percent * F.greatest("n_a", "n_b")
    both = pairs.hint("merge").join(one, "a").hint("merge").join(two, "b").where(near)
    return both.select("a", "b", "sig_a", "sig_b").mapInArrow(look, "a long, b long")


def _blocks(df: DataFrame, weight: str, most: int, fields: list[str]) -> DataFrame:
    """Pairs of blocks of each band: ``(key, l_*, r_*)``.

    The left side has the rows marked ``outer``, the right side all.  A block weighs about ``most``, and
    every pair of blocks has its own place in the shuffle, so neither grows with the band.
    """
    total, outer = F.sum(weight), F.sum(F.when(F.col("outer"), F.col(weight)))
    sizes = df.groupBy("key").agg(F.ceil(total / most).cast("int").alias("cols"), F.ceil(outer / most).cast("int").alias("rows")).where("rows > 0")
    dealt = df.hint("merge").join(sizes.hint("merge"), "key")

    def packed(rows: DataFrame, name: str, mine: str, other: str) -> DataFrame:
        spot = F.pmod(F.xxhash64("v"), F.col(mine)).cast("int").alias(f"_{mine}")
        rows = rows.select("key", spot, F.col(other).alias("_other"), F.struct(*fields).alias("x"))
        lists = rows.groupBy("key", f"_{mine}").agg(F.collect_list("x").alias("x"), F.first("_other").alias("_other"))
        parts = [F.col("x").getField(c).alias(f"{name}_{c}") for c in fields]
        return lists.select("key", f"_{mine}", F.explode(F.sequence(F.lit(0), F.col("_other") - 1)).alias(f"_{other}"), *parts)

    left, right = packed(dealt.where("outer"), "l", "rows", "cols"), packed(dealt, "r", "cols", "rows")
    return left.hint("merge").join(right.hint("merge"), ["key", "_rows", "_cols"]).drop("_rows", "_cols")


def _plausible_in(batch: pa.RecordBatch, percent: int, looks: tuple, width: int) -> Iterator[tuple[np.ndarray, ...]]:
    """For runs of rows of a batch of pairs of blocks: rows, places on both sides among all of the batch, matches."""
    many = [batch.column(f"{side}_v").value_lengths().to_numpy() for side in "lr"]
    starts = [np.cumsum(n) - n for n in many]
    comps, sizes = ([batch.column(f"{side}_{c}").flatten().to_numpy() for side in "lr"] for c in ("comp", "size"))
    sigs = [_matrix(batch.column(f"{side}_sig").flatten(), width) for side in "lr"]
    pairs = many[0].astype(np.int64) * many[1]
    ahead = np.cumsum(pairs) - pairs
    for row in np.split(np.arange(len(pairs)), np.flatnonzero(np.diff(ahead // PAIRS)) + 1):
        of = np.repeat(row, pairs[row])
        at = np.arange(len(of)) - np.repeat(ahead[row] - ahead[row[0]], pairs[row])
        i, j = starts[0][of] + at // many[1][of], starts[1][of] + at % many[1][of]
        a, b = sizes[0][i], sizes[1][j]
        real = (comps[0][i] != comps[1][j]) & (100 * np.minimum(a, b) >= percent * np.maximum(a, b))
        of, i, j = of[real], i[real], j[real]
        live, matches = _agreeing(*sigs, i, j, looks)
        yield of[live], i[live], j[live], matches


def shared_counts(one: list[np.ndarray], two: list[np.ndarray]) -> np.ndarray:
    """Sizes of all intersections of two lists of sorted sets, by products of slices of incidence matrices."""
    out = np.zeros((len(one), len(two)), np.float32)
    left, right = np.concatenate(one), np.concatenate(two)
    common = np.intersect1d(left, right)
    if not len(common):
        return out.astype(np.int64)

    def placed(sets, flat):
        row = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
        spot = np.minimum(np.searchsorted(common, flat), len(common) - 1)
        real = common[spot] == flat
        order = np.argsort(spot[real], kind="stable")
        return row[real][order], spot[real][order]

    (r1, c1), (r2, c2) = placed(one, left), placed(two, right)
    for low in range(0, len(common), SLICE):
        high = min(low + SLICE, len(common))
        dense = []
        for n, r, c in ((len(one), r1, c1), (len(two), r2, c2)):
            i, j = np.searchsorted(c, (low, high))
            m = np.zeros((n, high - low), np.float32)
            m[r[i:j], c[i:j] - low] = 1
            dense.append(m)
        out += dense[0] @ dense[1].T
    return out.round().astype(np.int64)


def across(
    members: DataFrame, labels: DataFrame, signs: DataFrame, contents: Callable[[DataFrame], DataFrame], sets_of: Callable[[pa.Array], list[np.ndarray]], percent: int, looks: tuple, width: int, most: int, parts: int = 1
) -> DataFrame:
    """True links ``(a, b)`` between members of one band that lie in different components, enough to join these.

    ``contents`` gives ``(v, weight, content)`` for a table of vertices, ``sets_of`` the sorted sets of an
    array of contents; ``most`` is the weight of a block of them.  Blocks never reach over two bands, so
    the bands are worked on in up to ``parts`` parts, one after the other, and in fewer if they are few.
    """
    labelled = members.hint("merge").join(labels.select("v", "p").hint("merge"), "v", "left")
    labelled = labelled.select("key", "v", F.coalesce("p", "v").alias("comp"))
    shares = labelled.groupBy("key", "comp").agg(F.count("*").alias("many"))
    ruling = shares.groupBy("key").agg(F.max_by("comp", F.struct("many", "comp")).alias("main"), F.count("*").alias("comps")).where("comps > 1")
    torn = labelled.hint("merge").join(ruling.select("key", "main").hint("merge"), "key").withColumn("outer", F.col("comp") != F.col("main"))
    wide = torn.drop("main").hint("merge").join(signs.select("v", "size", "sig").hint("merge"), "v")
    wide = cut(wide.withColumn("one", F.lit(1)), "torn")
    parts = max(1, min(parts, -(-wide.count() // PART_ROWS))) if parts > 1 else 1
    fields = ["v", "comp", "size", "sig"]

    def flag(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                ids = [batch.column(f"{side}_v").flatten().to_numpy() for side in "lr"]
                key = batch.column("key").to_numpy()
                for of, i, j, _ in _plausible_in(batch, percent, looks, width):
                    # a vertex stands in one row of a side, so its place names it and its band
                    found = [np.unique(x, return_index=True) for x in (i, j)]
                    keys = np.concatenate([key[of[first]] for _, first in found])
                    yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(np.concatenate([x[at] for x, (at, _) in zip(ids, found, strict=True)]))], ["key", "v"])

    def confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            ids, comps, texts = ([batch.column(f"{side}_{c}").flatten() for side in "lr"] for c in ("v", "comp", "content"))
            ids, comps = [x.to_numpy() for x in ids], [x.to_numpy() for x in comps]
            for of, i, j, matches in _plausible_in(batch, percent, looks, width):
                needed = [np.unique(x) for x in (i, j)]
                sets = [dict(zip(n.tolist(), sets_of(t.take(pa.array(n))), strict=True)) for n, t in zip(needed, texts, strict=True)]
                parent: dict[tuple[int, int], tuple[int, int]] = {}
                links = []

                def find(x: tuple[int, int], parent: dict = parent) -> tuple[int, int]:
                    while (up := parent.get(x, x)) != x:
                        parent[x] = parent.get(up, up)
                        x = up
                    return x

                for row in np.unique(of):
                    here = np.flatnonzero(of == row)
                    ones, twos = np.unique(i[here]), np.unique(j[here])
                    known = None
                    if len(here) > DENSE * (len(ones) + len(twos)):
                        shared = shared_counts([sets[0][x] for x in ones.tolist()], [sets[1][x] for x in twos.tolist()])
                        known = shared[np.searchsorted(ones, i[here]), np.searchsorted(twos, j[here])]
                        many = [np.array([len(sets[side][x]) for x in places.tolist()]) for side, places in ((0, i[here]), (1, j[here]))]
                        true = 100 * known >= percent * (many[0] + many[1] - known)
                        here, known = here[true], known[true]
                    # the most alike first
                    for n in here[np.argsort(-matches[here], kind="stable")].tolist():
                        one, two = int(i[n]), int(j[n])
                        a, b = find((int(row), int(comps[0][one]))), find((int(row), int(comps[1][two])))
                        if a == b:
                            continue
                        if known is None:
                            x, y = sets[0][one], sets[1][two]
                            if 100 * min(len(x), len(y)) < percent * max(len(x), len(y)):
                                continue
                            both = len(np.intersect1d(x, y, assume_unique=True))
                            if 100 * both < percent * (len(x) + len(y) - both):
                                continue
                        parent[a] = b
                        links.append((int(ids[0][one]), int(ids[1][two])))
                yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in links], pa.int64()) for k in (0, 1)], ["a", "b"])

    def of_part(df: DataFrame, k: int) -> DataFrame:
        return df if parts == 1 else df.where(F.pmod("key", F.lit(parts)) == k)

    spark = members.sparkSession
    with batches_of(spark, BLOCK_ROWS):
        each = [cut(_blocks(of_part(wide, k), "one", BLOCK, fields).mapInArrow(flag, "key long, v long").distinct(), "flagged") for k in range(parts)]
        flagged = reduce(DataFrame.unionByName, each)
        if flagged.isEmpty():
            return labels.select(F.col("v").alias("a"), F.col("p").alias("b")).limit(0)
        held = cut(contents(flagged.select("v").distinct()), "contents")
    links = []
    for k in range(parts):
        again = of_part(wide, k).drop("one").hint("merge").join(each[k].hint("merge"), ["key", "v"]).hint("merge").join(held.hint("merge"), "v")
        pairs = _blocks(again, "weight", most, [*fields, "content"])
        with batches_of(spark, CONTENT_ROWS):
            links.append(cut(pairs.drop("key").mapInArrow(confirm, "a long, b long").distinct(), "links"))
    return reduce(DataFrame.unionByName, links)


def settle(
    members: DataFrame,
    signs: DataFrame,
    confirmed: Callable[[DataFrame], DataFrame],
    contents: Callable[[DataFrame], DataFrame],
    sets_of: Callable[[pa.Array], list[np.ndarray]],
    percent: int,
    looks: tuple,
    width: int,
    most: int,
    given: DataFrame | None = None,
    parts: int = 1,
) -> DataFrame:
    """``(v, p)``: the components of all true links among the candidates, and of those ``given``.

    ``confirmed`` keeps the true ones of a table of pairs; the other parameters are those of ``across``.
    """
    star = members.where("v <> head").select(F.col("v").alias("a"), F.col("head").alias("b")).distinct()
    linked = confirmed(cut(plausible(star, signs, percent, looks, width), "plausible"))
    labels = components(linked if given is None else linked.unionByName(given))
    # the first round has compared a band's head with all its members
    return joined(labels, across(members.where("v <> head").select("key", "v"), labels, signs, contents, sets_of, percent, looks, width, most, parts))


def _matching(left: str, right: str, signs: list[str], many: int) -> Column:
    """How many of ``many`` minima, four bits of each in the columns ``signs``, agree on both sides."""
    out = F.lit(many)
    for c in signs:
        x = F.col(f"{left}{c}").bitwiseXOR(F.col(f"{right}{c}"))
        for turn in (2, 1):
            x = x.bitwiseOR(F.shiftrightunsigned(x, turn))
        out = out - F.bit_count(x.bitwiseAND(F.lit(0x1111111111111111)))
    return out


def plausible_pairs(pairs: DataFrame, signed: DataFrame, signs: list[str], many: int, least: int) -> DataFrame:
    """The pairs ``(a, b)`` of which ``least`` minima or more agree; ``signed`` has ``v`` and ``signs``."""
    one = signed.select(F.col("v").alias("a"), *[F.col(c).alias(f"l_{c}") for c in signs])
    two = signed.select(F.col("v").alias("b"), *[F.col(c).alias(f"r_{c}") for c in signs])
    both = pairs.hint("merge").join(one.hint("merge"), "a").hint("merge").join(two.hint("merge"), "b")
    return both.where(_matching("l_", "r_", signs, many) >= least).select("a", "b")


def _torn(members: DataFrame, labels: DataFrame, signs: list[str]) -> DataFrame:
    """Members of the bands that several components share: ``(key, v, comp, outer)`` and ``signs``; ``outer`` are those outside the largest."""
    labelled = members.hint("merge").join(labels.select("v", "p").hint("merge"), "v", "left")
    labelled = labelled.select("key", "v", F.coalesce("p", "v").alias("comp"), *signs)
    shares = labelled.groupBy("key", "comp").agg(F.count("*").alias("many"))
    ruling = shares.groupBy("key").agg(F.max_by("comp", F.struct("many", "comp")).alias("main"), F.count("*").alias("comps")).where("comps > 1")
    return labelled.hint("merge").join(ruling.select("key", "main").hint("merge"), "key").withColumn("outer", F.col("comp") != F.col("main")).drop("main")


def _met(torn: DataFrame, signs: list[str], many: int, least: int) -> DataFrame:
    """``(a, b, other, matches)``: plausible pairs of members of one band and two components, ``other`` that of ``b``.

    One of the two is outside the largest component.  Blocks of both sides bound what meets in one task.
    """
    count = F.ceil(F.count("*") / ROW_BLOCK).cast("int"), F.ceil(F.count_if("outer") / ROW_BLOCK).cast("int")
    sizes = torn.groupBy("key").agg(count[0].alias("cols"), count[1].alias("rows"))
    dealt = torn.hint("merge").join(sizes.hint("merge"), "key")

    def side(rows: DataFrame, name: str, mine: str, other: str) -> DataFrame:
        spot = F.pmod(F.xxhash64("v"), F.col(mine)).cast("int").alias(f"_{mine}")
        fields = [F.col(c).alias(f"{name}_{c}") for c in ("v", "comp", "outer", *signs)]
        return rows.select("key", spot, F.explode(F.sequence(F.lit(0), F.col(other) - 1)).alias(f"_{other}"), *fields)

    left, right = side(dealt.where("outer"), "l", "rows", "cols"), side(dealt, "r", "cols", "rows")
    both = left.hint("merge").join(right.hint("merge"), ["key", "_rows", "_cols"])
    matches = _matching("l_", "r_", signs, many)
    both = both.where((F.col("l_comp") != F.col("r_comp")) & (~F.col("r_outer") | (F.col("l_v") < F.col("r_v"))) & (matches >= least))
    return both.select(F.col("l_v").alias("a"), F.col("r_v").alias("b"), F.col("r_comp").alias("other"), matches.alias("matches"))


def settle_rows(
    pairs: DataFrame, members: DataFrame, confirmed: Callable[[DataFrame], DataFrame], signs: list[str], many: int, least: int, parts: int = 1
) -> DataFrame:
    """``(v, p)``: the components of all true links among the candidates, by DataFrame functions only.

    ``pairs`` are the plausible ones of the star, ``members`` has ``(key, v)`` and ``signs`` of the bands of three
    vertices or more, ``confirmed`` keeps the true ones of a table of pairs.  Of the plausible pairs of a vertex and
    another component the likeliest is tried first; the pairs left between components after that are tried all.
    """
    labels = components(confirmed(pairs))
    torn = cut(_torn(members, labels, signs), "torn")
    found = torn.count()
    if not found:
        return labels
    parts = max(1, min(parts, -(-found // PART_ROWS)))

    def of_part(df: DataFrame, k: int) -> DataFrame:
        return df if parts == 1 else df.where(F.pmod("key", F.lit(parts)) == k)

    met = [_met(of_part(torn, k), signs, many, least) for k in range(parts)]
    best = [m.groupBy("a", "other").agg(F.max_by("b", "matches").alias("b")).select("a", "b").distinct() for m in met]
    flagged = reduce(DataFrame.unionByName, [cut(b, "flagged") for b in best])
    if flagged.isEmpty():
        return labels
    labels = cut(joined(labels, confirmed(flagged.distinct())), "labels")
    torn = cut(_torn(torn.select("key", "v", *signs), labels, signs), "torn")
    left = [cut(_met(of_part(torn, k), signs, many, least).select("a", "b").distinct(), "left") for k in range(parts)]
    left = reduce(DataFrame.unionByName, left).distinct()
    left = left.hint("merge").join(flagged.distinct().hint("merge"), ["a", "b"], "left_anti")
    return joined(labels, confirmed(left))

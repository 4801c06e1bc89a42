"""MinHash near-duplicate documents with sequential Bayesian verification.

A document's set holds its distinct word shingles.  Equal sets are folded first, so copies cost
one row each and no pair.  Signatures of the distinct sets are cut into bands; sets that share a
band are candidates.  A candidate pair's signatures are compared batch by batch, and the pair goes
as soon as the posterior probability of reaching the threshold falls under the chosen miss
probability; survivors are confirmed on the full sets.

``candidates`` says how the pairs are drawn: no group gives all its pairs, and none is lost but by the
bands and the miss probability.

Cases: null, empty and blank texts have an empty set and no link; fewer words than a shingle give
the whole sequence as one; a row with a null ``doc_id`` is its own component (null) and kept;
rows that repeat a ``doc_id`` share its component; an empty table gives no rows; other columns are
not read.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hetgrid.llm.candidates import MISS, heads_of, least_matches, settle
from hetgrid.llm.common import batches_of, cut, release, written

WORDS = 5
PERCENT = 80
BANDS, ROWS = 25, 5
#: Hashes compared at a time.
BATCH = 25
SEED = 20240131
#: Shingles in a block of sets.
BLOCK = 60_000
#: Arrow batches: rows with texts, and pairs with two sets.
TEXT_ROWS, SET_ROWS = 2000, 500
REMEMBERED = 400_000
MASK = (1 << 64) - 1


class WordHash(dict):
    """64-bit hashes of words, remembered up to a bound."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= REMEMBERED:
            self.clear()
        found = xxhash.xxh3_64_intdigest(word)
        if len(word) <= 64:
            self[word] = found
        return found


def shingles(text: str | None, words: int, known: WordHash) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles; ASCII capitals count as small letters."""
    # bytes.split() parts exactly at blank, tab, line feed, vertical tab, form feed and return
    parts = text.encode("utf-8", "surrogatepass").lower().split() if text else []
    if not parts:
        return np.empty(0, np.uint64)
    h = np.fromiter((known[w] for w in parts), np.uint64, len(parts))
    n = min(words, len(h))
    out = np.zeros(len(h) - n + 1, np.uint64)
    for i in range(n):
        out = _mix(out * np.uint64(0x9E3779B97F4A7C15) + h[i : len(h) - n + 1 + i])
    return np.unique(out)


def _mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambler of 64-bit values."""
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x7FB5D329728EA185)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x81DADEF4BC2DD44D)
    return x ^ (x >> np.uint64(33))


@lru_cache(maxsize=4)
def _multipliers(n: int) -> np.ndarray:
    rng = np.random.default_rng(SEED)
    return rng.integers(1, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def signature(found: np.ndarray, n: int) -> np.ndarray:
    """``n`` minima of the set under independent multiply-shift hashes."""
    by = _multipliers(n)
    low = np.full(n, 0xFFFFFFFF, np.uint64)
    for at in range(0, len(found), 2048):
        low = np.minimum(low, ((found[at : at + 2048, None] * by[None, :]) >> np.uint64(32)).min(axis=0))
    return low.astype(np.uint32)


def sign(docs: DataFrame, words: int = WORDS, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """``(doc_id, n_shingles, set_hi, set_lo, sig, keys)``: the set's size and 128-bit name, signature and band keys."""

    def run(batches):
        known = WordHash()
        for batch in batches:
            out = []
            for doc, text in zip(batch["doc_id"], batch["text"], strict=True):
                found = shingles(text, words, known)
                if not len(found):
                    out.append((doc, 0, None, None, None, None))
                    continue
                name = xxhash.xxh3_128_intdigest(found.tobytes())
                sig = signature(found, bands * rows)
                flat = sig.tobytes()
                keys = [
                    xxhash.xxh3_64_intdigest(flat[4 * rows * b : 4 * rows * (b + 1)], seed=b) - (1 << 63)
                    for b in range(bands)
                ]
                out.append((doc, len(found), (name >> 64) - (1 << 63), (name & MASK) - (1 << 63), flat, keys))
            names = ["doc_id", "n_shingles", "set_hi", "set_lo", "sig", "keys"]
            yield pd.DataFrame(out, columns=names).astype({"doc_id": "Int64", "set_hi": "Int64", "set_lo": "Int64"})

    schema = "doc_id long, n_shingles long, set_hi long, set_lo long, sig binary, keys array<long>"
    return docs.select("doc_id", "text").mapInPandas(run, schema)


def full_sets(docs: DataFrame, wanted: DataFrame, words: int) -> DataFrame:
    """``(doc_id, n, found)``: the sorted shingle hashes, as bytes, of the documents in ``wanted``."""

    def to_sets(batches):
        known = WordHash()
        for batch in batches:
            made = [shingles(text, words, known) for text in batch["text"]]
            yield pd.DataFrame({"doc_id": batch["doc_id"], "n": [len(m) for m in made], "found": [m.tobytes() for m in made]})

    texts = docs.select("doc_id", "text").where("doc_id is not null and text is not null")
    texts = texts.join(wanted.select("doc_id").distinct().hint("merge"), "doc_id", "left_semi")
    return texts.mapInPandas(to_sets, "doc_id long, n long, found binary").where("n > 0")


def confirm(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs whose full sets reach the threshold: ``100 * intersection >= percent * union``.

    A hot partner is split by the skew handling of the joins.
    """

    def compare(batches):
        for batch in batches:
            keep = []
            for x, y in zip(batch["set_a"], batch["set_b"], strict=True):
                one, two = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                shared = len(np.intersect1d(one, two, assume_unique=True))
                keep.append(100 * shared >= percent * (len(one) + len(two) - shared))
            yield batch.loc[keep, ["a", "b"]]

    one = sets.select(F.col("doc_id").alias("a"), F.col("found").alias("set_a"))
    two = sets.select(F.col("doc_id").alias("b"), F.col("found").alias("set_b"))
    return pairs.hint("merge").join(one, "a").hint("merge").join(two, "b").mapInPandas(compare, "a long, b long").distinct()


def sets_of(found: pa.Array) -> list[np.ndarray]:
    """The sets that were written as bytes."""
    return [np.frombuffer(x.as_buffer(), np.uint64) for x in found]


def near_duplicates(
    docs: DataFrame,
    words: int = WORDS,
    percent: int = PERCENT,
    bands: int = BANDS,
    rows: int = ROWS,
    miss: float = MISS,
) -> DataFrame:
    """``(doc_id, n_shingles, component_id, kept)`` for every row of ``docs``."""
    spark = docs.sparkSession
    with batches_of(spark, TEXT_ROWS):
        signed = cut(sign(docs, words, bands, rows), "signed")
    named = signed.where("set_hi is not null and doc_id is not null")
    # written, so that the join below reads it as it is and can split a set that many documents share
    firsts = cut(named.groupBy("set_hi", "set_lo").agg(F.min("doc_id").alias("first")), "firsts")
    named = named.hint("merge").join(firsts.hint("merge"), ["set_hi", "set_lo"])
    copies = named.where("doc_id <> first").select(F.col("doc_id").alias("a"), F.col("first").alias("b"))
    signs = named.where("doc_id = first").select(F.col("doc_id").alias("v"), F.col("n_shingles").alias("size"), "sig", "keys")
    signs = cut(signs, "signs")

    # bands with two members or more, and the smallest of each
    spread = signs.select("v", F.explode("keys").alias("key"))
    heads = cut(heads_of(spread), "heads")
    members = cut(spread.hint("merge").join(heads.hint("merge"), "key"), "members")

    texts = cut(docs.select("doc_id", "text").join(members.select(F.col("v").alias("doc_id")).distinct().hint("merge"), "doc_id", "left_semi"), "texts")

    def confirmed(pairs: DataFrame) -> DataFrame:
        wanted = pairs.select(F.explode(F.array("a", "b")).alias("doc_id"))
        with batches_of(spark, TEXT_ROWS):
            sets = cut(full_sets(texts, wanted, words), "sets")
        with batches_of(spark, SET_ROWS):
            found = cut(confirm(pairs, sets, percent), "links")
        release(spark, len(written()) - 2, (written()[-1],))
        return found

    def contents(wanted: DataFrame) -> DataFrame:
        with batches_of(spark, TEXT_ROWS):
            sets = cut(full_sets(texts, wanted.withColumnRenamed("v", "doc_id"), words), "sets")
        return sets.select(F.col("doc_id").alias("v"), F.col("n").alias("weight"), F.col("found").alias("content"))

    labels = settle(members, signs, confirmed, contents, sets_of, percent, least_matches(bands * rows, BATCH, percent, miss), 4, BLOCK, copies)
    out = signed.select("doc_id", "n_shingles").hint("merge").join(labels.select(F.col("v").alias("doc_id"), "p").hint("merge"), "doc_id", "left")
    out = out.select("doc_id", "n_shingles", F.coalesce("p", "doc_id").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))

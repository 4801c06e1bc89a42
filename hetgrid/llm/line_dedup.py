"""Fuzzy line dedup by MinHash.

Lines are trimmed and put in small letters.  A signature holds ``BANDS * ROWS`` minima over all
shingles of ``CHARS`` characters, whatever the line's length, so the banding measures the same
similarity as the verification: a pair at exactly 0.8 shares a band with 1 - (1 - 0.8 ** 4) ** 14,
which is 0.9994.  Candidates are drawn as ``candidates`` says and verified exactly: the Jaccard
similarity of those sets reaches ``PERCENT``; lines too short for one shingle are compared as they
are.  Verified links are joined by a distributed union-find, and of each component the first line in
(doc_id, line_no) order stays.  Equal lines are one line from the start and make no pair.

All of it is DataFrame functions.  ``minima`` and ``line_sets`` state signatures and sets of one line in
numpy, with hashes of their own; no query runs them.

Lines are named by a 64-bit hash of their normal form; among n distinct lines two share a name
with a chance of n * n / 2 ** 65.

Cases: blank lines and null or empty texts are never duplicates and always kept; null ids sort
first; rows that repeat an id and a text keep the same lines as each other; an empty table gives no
rows; columns beside ``doc_id`` and ``text`` are passed through by ``drop_repeated_lines``.
"""

from __future__ import annotations

import random
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hetgrid.llm.candidates import MISS, ends_of, least_matches, plausible_pairs, settle_rows
from hetgrid.llm.common import cut, release, setting, whole, written

CHARS, PERCENT = 5, 80
BANDS, ROWS = 14, 4
#: Shingles worked on at a time by ``minima``.
CHUNK = 1 << 16
#: Bits of the membership test before an exact semi-join, for each wanted line; at least and at most so many in all.
BITS_A_LINE, LEAST_BITS, MOST_BITS = 8, 1 << 16, 1 << 24
#: Torn bands are worked on in so many parts, so that a part of them is in a shuffle at once.
KEY_PARTS = 4

# Odd multipliers of the shingle hash and of its scrambler.
BASE = np.uint64(0x9E3779B97F4A7C15)
SCRAMBLE = (np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB))
SEED = 20240131
#: Bytes of a character in UTF-32, and shingles in a row.
WIDE, STRIDE = 4, 4


def _norm(line: Column) -> Column:
    """A trimmed line of a small-letter text, null if blank."""
    norm = F.trim(line, F.lit(" \t\r\x0b\x0c"))
    return F.when(norm != "", norm)


def _mark() -> Column:
    """Tells apart rows of one ``doc_id`` that differ in text."""
    return F.xxhash64(whole("text"))


def occurrences(docs: DataFrame) -> DataFrame:
    """``(doc_id, mark, line_no, k, norm)`` of every line that is not blank."""
    split = docs.select("doc_id", _mark().alias("mark"), F.posexplode(F.split(F.lower(whole("text")), "\n", -1)).alias("line_no", "line"))
    named = split.select("doc_id", "mark", "line_no", _norm(F.col("line")).alias("norm")).where("norm is not null")
    return named.withColumn("k", F.xxhash64("norm")).select("doc_id", "mark", "line_no", "k", "norm")


def _norms(docs: DataFrame) -> DataFrame:
    return occurrences(docs).select("k", "norm")


def _mixed(x: np.ndarray) -> np.ndarray:
    """A bijective scrambler of 64-bit values."""
    x = (x ^ (x >> np.uint64(30))) * SCRAMBLE[0]
    x = (x ^ (x >> np.uint64(27))) * SCRAMBLE[1]
    return x ^ (x >> np.uint64(31))


def code_points(lines: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The characters of all lines one after another, and where each line starts; one more start at the end."""
    lines = lines.cast(pa.large_string())
    at = np.frombuffer(lines.buffers()[1], np.int64)[lines.offset : lines.offset + len(lines) + 1]
    raw = np.frombuffer(lines.buffers()[2] or b"", np.uint8)[at[0] : at[-1]]
    at = at - at[0]
    if not len(raw) or raw.max() < 128:
        return raw.astype(np.uint64), at
    try:
        text = raw.tobytes().decode()
        ahead = np.concatenate([[0], np.cumsum((raw & 0xC0) != 0x80)])
        at = ahead[at]
    except UnicodeDecodeError:  # bytes that are no text count as one sign each that stands for nothing
        parts = [raw[a:b].tobytes().decode(errors="replace") for a, b in zip(at[:-1], at[1:], strict=True)]
        text, at = "".join(parts), np.concatenate([[0], np.cumsum([len(p) for p in parts])])
    return np.frombuffer(text.encode("utf-32-le"), np.uint32).astype(np.uint64), at


def _hashes(points: np.ndarray, low: int, high: int) -> np.ndarray:
    """Hashes of the shingles that start at ``low`` up to ``high``."""
    x = points[low:high]
    for c in range(1, CHARS):
        x = x * BASE + points[low + c : high + c]
    return _mixed(x)


def _tiny(points: np.ndarray) -> np.uint64:
    """The hash of a line too short for one shingle."""
    x = np.array([len(points)], np.uint64)
    for p in points:
        x = x * BASE + p + np.uint64(1)
    return _mixed(x + SCRAMBLE[0])[0]


def minima(points: np.ndarray, at: np.ndarray, many: int) -> np.ndarray:
    """``many`` 32-bit minima of each line.

    Two halves of a shingle's hash, as they are and turned, give four values that are XORed with fixed
    numbers: a minimum is then the value nearest to a number, and any shingle is as likely as another.
    A line longer than ``CHUNK`` is worked on in parts.
    """
    rng = np.random.default_rng(SEED)
    masks = rng.integers(0, 1 << 32, many, dtype=np.uint32)
    lines = len(at) - 1
    out = np.full((many, lines), 0xFFFFFFFF, np.uint32)
    ends = at[1:] - (CHARS - 1)

    def rows_of(h: np.ndarray) -> list[np.ndarray]:
        turned = (h << np.uint64(17)) | (h >> np.uint64(47))
        turned = _mixed(turned)
        return [(h >> np.uint64(32)).astype(np.uint32), h.astype(np.uint32), (turned >> np.uint64(32)).astype(np.uint32), turned.astype(np.uint32)]

    last = len(points) - CHARS + 1
    for low in range(0, max(last, 0), CHUNK):
        high = min(low + CHUNK, last)
        first, stop = np.searchsorted(at, low, "right") - 1, np.searchsorted(at, high, "left")
        here = np.arange(first, stop)
        starts, stops = np.maximum(at[here], low) - low, np.minimum(ends[here], high) - low
        real = stops > starts
        if not real.any():
            continue
        here, spans = here[real], np.column_stack([starts[real], stops[real]]).ravel()
        rows = [np.append(r, np.uint32(0)) for r in rows_of(_hashes(points, low, high))]
        for i, mask in enumerate(masks):
            out[i, here] = np.minimum(out[i, here], np.minimum.reduceat(rows[i % len(rows)] ^ mask, spans)[::2])
    for line in np.flatnonzero(at[1:] - at[:-1] < CHARS):
        rows = rows_of(np.array([_tiny(points[at[line] : at[line + 1]])]))
        out[:, line] = [int(rows[i % len(rows)][0] ^ mask) for i, mask in enumerate(masks)]
    return out.T


def _least(x: list[Column]) -> Column:
    """The least of columns that hold no null; ``least`` keeps its state in fields, which takes longer."""
    if len(x) == 1:
        return x[0]
    one, two = _least(x[: len(x) // 2]), _least(x[len(x) // 2 :])
    return F.when(one < two, one).otherwise(two)


def sign_lines(lines: DataFrame, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """``(k, keys, s0, ...)`` of each distinct line of ``(k, norm)``: its band keys and four bits of each minimum.

    A minimum is the value nearest to a fixed number, as a shingle's two hashes, as they are and turned, are
    XORed with it.  ``STRIDE`` shingles stand in a row, so that a line's aggregate is touched once for all of
    them; past the end of a line its last shingle stands again.
    """
    held = lines.groupBy("k").agg(F.first("norm").alias("norm")).select("k", F.encode("norm", "UTF-32").alias("e"))
    held = held.withColumn("last", F.greatest(F.octet_length("e") - (WIDE * CHARS - 1), F.lit(1)))
    dealt = held.select("k", "e", "last", F.explode(F.sequence(F.lit(1), F.col("last"), F.lit(WIDE * STRIDE))).alias("at"))
    each = range(STRIDE)
    hashed = dealt.select("k", *[F.xxhash64(F.substring("e", F.least(F.col("at") + WIDE * j, F.col("last")), F.lit(WIDE * CHARS))).alias(f"h0_{j}") for j in each])
    again = hashed.select("*", *[F.xxhash64(f"h0_{j}").alias(f"h2_{j}") for j in each])
    turned = [F.shiftleft(f"h{r}_{j}", 32).bitwiseOR(F.shiftrightunsigned(f"h{r}_{j}", 32)).alias(f"h{r + 1}_{j}") for r in (0, 2) for j in each]
    many = bands * rows
    rnd = random.Random(SEED)
    masks = [F.lit(rnd.randrange(-(1 << 63), 1 << 63)) for _ in range(many)]
    nearest = [F.min(_least([F.col(f"h{i % 4}_{j}").bitwiseXOR(mask) for j in each])).alias(f"m{i}") for i, mask in enumerate(masks)]
    lows = again.select("*", *turned).groupBy("k").agg(*nearest)
    keys = [F.xxhash64(F.lit(b), *[f"m{b * rows + r}" for r in range(rows)]) for b in range(bands)]
    packed = []
    for low in range(0, many, 16):
        nibbles = [F.shiftleft(F.col(f"m{i}").bitwiseAND(F.lit(15)), 4 * (i - low)) for i in range(low, min(low + 16, many))]
        packed.append(reduce(Column.bitwiseOR, nibbles).alias(f"s{low // 16}"))
    return lows.select("k", F.array(*keys).alias("keys"), *packed)


def signatures(docs: DataFrame, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """``(k, keys, s0, ...)`` of the distinct lines of ``docs``."""
    return sign_lines(_norms(docs), bands, rows)


def line_sets(lines: pa.Array) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each line."""
    points, at = code_points(lines)
    out = []
    for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
        out.append(np.unique(_hashes(points, a, b - CHARS + 1)) if b - a >= CHARS else np.array([_tiny(points[a:b])]))
    return out


def _shingles(line: str) -> Column:
    """The hashes of all shingles of a line.  A variable of its own holds its bytes, which a column would copy for each."""
    wide, last = WIDE * CHARS, F.lit(1)

    def of(e: Column) -> Column:
        return F.transform(F.sequence(F.lit(1), F.greatest(F.octet_length(e) - (wide - 1), last), F.lit(WIDE)), lambda at: F.xxhash64(F.substring(e, at, F.lit(wide))))

    return F.get(F.transform(F.array(F.encode(line, "UTF-32")), of), F.lit(0))


def verified(pairs: DataFrame, texts: DataFrame, percent: int) -> DataFrame:
    """The pairs ``(a, b)`` of which 100 times the shared shingles reach ``percent`` times the union.

    Texts travel, not sets of shingles, which are eight times as large.
    """
    one = texts.select(F.col("k").alias("a"), F.col("norm").alias("x"))
    two = texts.select(F.col("k").alias("b"), F.col("norm").alias("y"))
    both = pairs.hint("merge").join(one, "a").hint("merge").join(two, "b")
    # a filter would be pushed below a projection and make the sets once for each time it names them
    sets = both.select("a", "b", F.inline(F.array(F.struct(_shingles("x").alias("x"), _shingles("y").alias("y")))))
    return sets.where(100 * F.size(F.array_intersect("x", "y")) >= percent * F.size(F.array_union("x", "y"))).select("a", "b")


def _bit_test(wanted: DataFrame, k: Column) -> Column:
    """Whether ``k`` may be among ``wanted``: one bit of a table sized by the wanted lines, as a scalar subquery.

    With more lines than ``MOST_BITS`` serves, more lines pass than need to; the exact join comes after.
    """
    size = LEAST_BITS
    while size < min(MOST_BITS, BITS_A_LINE * wanted.count()):
        size *= 2
    spot = F.pmod("k", F.lit(size))
    words = wanted.select(F.floor(spot / 64).alias("word"), (spot % 64).cast("int").alias("bit"))
    words = words.groupBy("word").agg(F.bit_or(F.expr("shiftleft(1L, bit)")).alias("bits"))
    every = wanted.sparkSession.range(size // 64).select(F.col("id").alias("word"))
    filled = every.join(words, "word", "left").select("word", F.coalesce("bits", F.lit(0).cast("long")).alias("bits"))
    table = filled.agg(F.transform(F.array_sort(F.collect_list(F.struct("word", "bits"))), lambda x: x["bits"]).alias("t"))
    at = F.pmod(k, F.lit(size))
    return F.getbit(F.get(cut(table, "bits").scalar(), F.floor(at / 64).cast("int")), (at % 64).cast("int")) == 1


def line_components(seen: DataFrame, percent: int = PERCENT, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """``(v, p)``: names of near-duplicate lines of ``seen`` and the smallest name of their component."""
    spark, start, many = seen.sparkSession, len(written()), bands * rows
    with setting(spark, "spark.sql.subexpressionElimination.enabled", "false"):
        signed = cut(sign_lines(seen.select("k", "norm"), bands, rows), "signatures")
    signs = [c for c in signed.columns if c not in ("k", "keys")]
    pairs, members = [], []
    # half of the bands at a time, so that half of the keys are in a shuffle at once
    for low, some in ((1, bands // 2), (bands // 2 + 1, bands - bands // 2)):
        spread = signed.select(F.col("k").alias("v"), F.explode(F.slice("keys", low, some)).alias("key"), *signs)
        heads = cut(ends_of(spread), "heads")
        pairs.append(heads.where("many = 2").select(F.col("tail").alias("a"), F.col("head").alias("b")))
        larger = heads.where("many > 2").select("key", "head")
        passing = spread.where(_bit_test(larger.select(F.col("key").alias("k")), F.col("key")))
        members.append(cut(passing.hint("merge").join(larger.hint("merge"), "key"), "members"))
    members = reduce(DataFrame.unionByName, members)
    least = least_matches(many, many, percent, MISS)[0][1]
    pairs = reduce(DataFrame.unionByName, [*pairs, members.where("v <> head").select(F.col("v").alias("a"), F.col("head").alias("b"))])
    pairs = cut(plausible_pairs(pairs.distinct(), signed.withColumnRenamed("k", "v").drop("keys"), signs, many, least), "plausible")
    ends = pairs.select(F.explode(F.array("a", "b")).alias("k")).unionByName(members.select(F.col("v").alias("k")))
    wanted = cut(ends.distinct(), "wanted")
    kept = written()
    release(spark, start, tuple(p for p in kept[start:] if p.rsplit("/", 1)[1] in ("members", "plausible", "wanted")))
    # copies of a line come down to one in each task before they are dealt out
    texts = seen.select("k", "norm").where(_bit_test(wanted, F.col("k"))).groupBy("k").agg(F.first("norm").alias("norm"))
    texts = cut(texts.hint("merge").join(wanted.hint("merge"), "k", "left_semi"), "texts")

    def confirmed(pairs: DataFrame) -> DataFrame:
        return cut(verified(pairs, texts, percent), "links")

    labels = settle_rows(pairs, members, confirmed, signs, many, least, KEY_PARTS)
    labels = cut(labels, "labels")
    release(spark, start, (written()[-1],))
    return labels


def judge_lines(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """``(doc_id, mark, line_no, first_doc_id, first_line_no, copies, kept)`` of every line that is not blank.

    ``first_doc_id`` and ``first_line_no`` name the line of the component that stays; ``copies``
    counts the component's lines.
    """
    start = len(written())
    # the lines are cut anew wherever they are wanted: written once they would take as much disk as the input
    seen = occurrences(docs.select("doc_id", "text"))
    labels = line_components(seen, percent)
    classed = seen.drop("norm").hint("merge").join(labels.select(F.col("v").alias("k"), "p").hint("merge"), "k", "left")
    classed = cut(classed.select("doc_id", "mark", "line_no", F.coalesce("p", "k").alias("comp")), "classed")
    firsts = classed.groupBy("comp").agg(F.min(F.struct("doc_id", "line_no")).alias("first"), F.count("*").alias("copies"))
    firsts = cut(firsts.where("copies > 1"), "firsts")
    release(docs.sparkSession, start, tuple(written()[-2:]))
    joined = classed.join(firsts.hint("merge"), "comp", "left")
    here = F.struct("doc_id", "line_no")
    first = F.coalesce("first", here)
    return joined.select(
        "doc_id",
        "mark",
        "line_no",
        first["doc_id"].alias("first_doc_id"),
        first["line_no"].alias("first_line_no"),
        F.coalesce("copies", F.lit(1).cast("long")).alias("copies"),
        here.eqNullSafe(first).alias("kept"),
    )


def drop_repeated_lines(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """``docs`` without the lines that repeat another; documents left without any line go.

    ``n_chars``, where there is such a column, is the new length of a text that changed.
    """
    judged = cut(judge_lines(docs, percent).select("doc_id", "mark", "line_no", "kept"), "judged")
    touched = judged.where(~F.col("kept")).select("doc_id", "mark", "line_no").distinct()
    gone = touched.groupBy("doc_id", "mark").agg(F.sort_array(F.collect_list("line_no")).alias("gone"))
    # every row travels as one struct, whatever its columns are called
    rows = docs.select(F.struct(*docs.columns).alias("row"), F.col("doc_id").alias("_id"), _mark().alias("_was"))
    joined = rows.join(gone, F.col("_id").eqNullSafe(F.col("doc_id")) & (F.col("_was") == F.col("mark")), "left")
    old, changed = F.col("row.text"), F.col("gone").isNotNull()
    joined = joined.select("row", "gone", F.when(changed, F.split(whole(old), "\n", -1)).alias("parts"))
    # array_except looks numbers up in a hash set, so this stays linear in the lines
    staying = F.array_except(F.sequence(F.lit(0), F.size("parts") - 1), F.col("gone"))
    left = F.array_join(F.transform(staying, lambda i: F.get("parts", i)), "\n")
    out = joined.select("row", changed.alias("changed"), F.when(changed, left).otherwise(old).alias("left"))
    out = out.where(~F.col("changed") | (F.trim("left", F.lit(" \t\r\n\x0b\x0c")) != ""))
    new = {"text": F.col("left")}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.when(F.col("changed"), F.length("left").cast("long")).otherwise(F.col("row.n_chars"))
    return out.select(*[new.get(c, F.col("row")[c]).alias(c) for c in docs.columns])

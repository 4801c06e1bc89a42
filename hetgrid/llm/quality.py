"""Quality rules with an isolation forest on rule statistics.

Each text gives rule statistics (exact counts over the whole text) and from them a few size-free
shares.  An isolation forest is grown on a bounded hash-ordered sample; a document's anomaly score
is ``2 ** (-mean path length / expected path length)``.  Shares that mark good rows rather than bad
ones are left out of the forest, one at a time, while that makes the cut-off of the sample reject more
of its bad labelled rows.  The cut-off itself is calibrated on all labelled rows, scored in Spark: of
all cut-offs that keep ``KEEP_CLEAN`` of the good rows which pass the base rule, the lowest; then half
way to the least odd bad row above it.

Cases: a null or empty text has no words and fails the base rule; null ids and repeated rows are
judged like any other; without labelled rows no document is rejected by the forest; an empty table
gives no rows; other columns are not read.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hetgrid.llm.common import cut

#: Bounds of the sample that grows the forest and of the labelled rows that choose its statistics.
FIT_ROWS, LABEL_ROWS = 3000, 4000
#: Steps of the score in which the cut-off is sought; they bound what reaches the driver.
STEPS = 100_000
TREES, LEAF_ROWS, SEED = 100, 256, 11
KEEP_CLEAN = 0.995
#: The base rule: fewer words fail, and so does a larger share (in percent) of repeated words.
LEAST_WORDS, MOST_REPEATED = 50, 50

# The white space that parts words, and the signs that are counted.
SPACE = " \t\n\x0b\x0c\r"
SIGNS = "#*$%&|<>"
STATS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_upper", "n_digits", "n_stops")
STOPS = re.compile(r"[.,;:!?]")


def statistics(text: str | None) -> tuple[int, ...]:
    """The counts of ``STATS`` over the whole text."""
    if not text:
        return (0,) * len(STATS)
    # bytes.split() parts exactly at the six characters of SPACE
    words = text.encode("utf-8", "surrogatepass").split()
    chars = len(text) - sum(text.count(c) for c in SPACE)
    symbols = sum(text.count(c) for c in SIGNS)
    lines = [x for x in text.split("\n") if x.strip(SPACE)]
    upper = sum(map(str.isupper, text)) if not text.islower() else 0
    digits = sum(text.count(c) for c in "0123456789")
    stops = len(STOPS.findall(text))
    return len(words), chars, symbols, len(lines) - len(set(lines)), repeated_words(words), upper, digits, stops


def repeated_words(words: list[bytes]) -> int:
    """Words in three-word windows that the text holds twice or more."""
    n = len(words)
    if n < 4:
        return 0
    number: dict[bytes, int] = {}
    ids = np.fromiter([number.setdefault(w, len(number)) for w in words], np.int64, n)
    v = len(number)
    pairs = ids[:-1] * v + ids[1:]
    if v > 2_000_000:  # three numbers no longer fit 63 bits
        pairs = np.unique(pairs, return_inverse=True)[1]
    _, place, count = np.unique(pairs[:-1] * v + ids[2:], return_inverse=True, return_counts=True)
    again = count[place] > 1
    covered = np.zeros(n, bool)
    for k in range(3):
        covered[k : n - 2 + k] |= again
    return int(covered.sum())


def shares(stats: np.ndarray) -> np.ndarray:
    """Size-free features of rows of ``STATS``."""
    words, chars, symbols, dups, repeats, upper, digits, stops = stats.T.astype(float)
    w, c = np.maximum(words, 1), np.maximum(chars, 1)
    return np.stack(
        [
            np.minimum(chars / w, 30),
            np.minimum(symbols / w, 5),
            np.minimum(dups / w, 1) * 10,
            repeats / w,
            upper / c,
            digits / c,
            np.minimum(stops / w, 3),
        ],
        axis=1,
    )


def usual_path(n: np.ndarray | float) -> np.ndarray:
    """Mean path length of an unsuccessful search in a random binary tree of ``n`` leaves."""
    n = np.asarray(n, float)
    long = 2 * (np.log(np.maximum(n - 1, 1)) + 0.5772156649) - 2 * (n - 1) / np.maximum(n, 1)
    return np.where(n > 2, long, np.where(n == 2, 1.0, 0.0))


class Forest:
    """Random splits, all trees in flat arrays; ``feature`` is -1 at a leaf, whose ``split`` is its path length."""

    def __init__(self, rows: np.ndarray, columns: list[int] | None = None, trees: int = TREES, leaf_rows: int = LEAF_ROWS, seed: int = SEED):
        rng = np.random.default_rng(seed)
        self.columns = list(range(rows.shape[1])) if columns is None else columns
        rows = rows[:, self.columns]
        self.feature, self.split, self.left, self.roots = [], [], [], []
        size = min(leaf_rows, len(rows))
        self.usual = float(usual_path(size)) if size > 1 else 1.0
        most = int(np.ceil(np.log2(max(size, 2))))
        for _ in range(trees if len(rows) else 0):
            self.roots.append(self._node())
            self._grow(self.roots[-1], rows[rng.choice(len(rows), size, replace=False)], 0, most, rng)
        self.feature, self.split, self.left = np.array(self.feature, int), np.array(self.split, float), np.array(self.left, int)

    def _node(self) -> int:
        self.feature.append(-1)
        self.split.append(0.0)
        self.left.append(0)
        return len(self.feature) - 1

    def _grow(self, at: int, rows: np.ndarray, depth: int, most: int, rng) -> None:
        low, high = rows.min(axis=0), rows.max(axis=0)
        wide = np.flatnonzero(high > low)
        if depth >= most or len(rows) <= 1 or not len(wide):
            self.split[at] = depth + float(usual_path(len(rows)))
            return
        f = int(rng.choice(wide))
        cut = float(rng.uniform(low[f], high[f]))
        under = rows[:, f] <= cut
        one, two = self._node(), self._node()
        self.feature[at], self.split[at], self.left[at] = f, cut, one
        self._grow(one, rows[under], depth + 1, most, rng)
        self._grow(two, rows[~under], depth + 1, most, rng)

    def score(self, rows: np.ndarray) -> np.ndarray:
        """Anomaly scores between 0 and 1; 0 throughout for a forest without trees."""
        rows = rows[:, self.columns]
        total = np.zeros(len(rows))
        every = np.arange(len(rows))
        for root in self.roots:
            at = np.full(len(rows), root)
            while True:
                f = self.feature[at]
                inner = f >= 0
                if not inner.any():
                    break
                step = self.left[at] + (rows[every, np.maximum(f, 0)] > self.split[at])
                at = np.where(inner, step, at)
            total += self.split[at]
        return 2.0 ** (-total / max(1, len(self.roots)) / self.usual) if self.roots else total


def base_failed(stats: np.ndarray) -> np.ndarray:
    words, repeats = stats[:, 0], stats[:, 4]
    return (words < LEAST_WORDS) | (100 * repeats > MOST_REPEATED * words)


def cut_off(scores: np.ndarray, good: np.ndarray, keep: float = KEEP_CLEAN) -> float:
    """The lowest cut-off that keeps the wanted share of the good rows; 1 if there is none."""
    return float(np.quantile(scores[good], keep, method="higher")) if good.any() else 1.0


def measure(docs: DataFrame) -> DataFrame:
    """``(doc_id, *STATS)`` of every row; whole texts are read once and never travel."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = pd.DataFrame([statistics(t) for t in batch["text"]], columns=list(STATS))
            out.insert(0, "doc_id", batch["doc_id"].astype("Int64").to_numpy())
            yield out

    return docs.select("doc_id", "text").mapInPandas(run, "doc_id long, " + ", ".join(f"{x} long" for x in STATS))


def fit(measured: DataFrame, labels: DataFrame) -> tuple[Forest, float]:
    """The forest, from bounded hash-ordered samples, and its cut-off, from all labelled rows."""
    known = labels.where("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.min("quality").cast("int").alias("quality"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(LABEL_ROWS)
    others = measured.select("doc_id").where("doc_id is not null").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(FIT_ROWS)
    # both samples are bounded by parameters, so their union may be broadcast; an id that repeats gives one row
    ids = others.join(chosen, "doc_id", "full_outer").select("doc_id", "quality")
    sample = measured.join(F.broadcast(ids), "doc_id").groupBy("doc_id", "quality").agg(F.min(F.struct(*STATS)).alias("s"))
    rows = sample.select("s.*", "quality").toPandas().sort_values(list(STATS)).reset_index(drop=True)
    forest, most = calibrated(rows[list(STATS)].to_numpy(np.int64), rows["quality"].to_numpy(float))
    return forest, _cut_off_of_all(measured, known, forest, most)


def _cut_off_of_all(measured: DataFrame, known: DataFrame, forest: Forest, most: float) -> float:
    """The cut-off over all labelled rows; ``most`` where no good one passes the base rule."""

    def scored(batches):
        for batch in batches:
            if len(batch):
                stats = batch[list(STATS)].to_numpy(np.int64)
                passed = ~base_failed(stats)
                steps = np.floor(forest.score(shares(stats)) * STEPS).astype(np.int64)
                yield pd.DataFrame({"step": steps[passed], "quality": batch["quality"].to_numpy()[passed]})

    marked = measured.hint("merge").join(known.hint("merge"), "doc_id").drop("doc_id")
    # at most two rows a step
    counts = marked.mapInPandas(scored, "step long, quality int").groupBy("step", "quality").count().toPandas().sort_values("step")
    good, bad = counts[counts["quality"] == 1], counts[counts["quality"] == 0]
    if not len(good):
        return most
    upto, wanted = good["count"].cumsum().to_numpy(), KEEP_CLEAN * good["count"].sum()
    first = int(good["step"].to_numpy()[np.searchsorted(upto, wanted)])
    over = bad["step"].to_numpy()[bad["step"].to_numpy() > first]
    return ((first + 1) + (float(over.min()) if len(over) else first + 1)) / 2 / STEPS


def calibrated(stats: np.ndarray, quality: np.ndarray) -> tuple[Forest, float]:
    """A forest on the shares that serve the labelled rows best, and its cut-off.

    ``quality`` is 1 or 0 for labelled rows and not a number for the others.
    """
    rows, passed = shares(stats), ~base_failed(stats)
    good, bad = (quality == 1) & passed, (quality == 0) & passed

    def grown(columns: list[int], trees: int) -> tuple[Forest, float, float]:
        forest = Forest(rows, columns, trees)
        scores = forest.score(rows)
        most = cut_off(scores, good)
        over = scores[bad & (scores > most)]
        if len(over):  # half way to the least odd row that it rejects rightly
            most = (most + float(over.min())) / 2
        return forest, most, float((scores[bad] > most).mean()) if bad.any() else 0.0

    columns = list(range(rows.shape[1]))
    caught = grown(columns, TREES // 2)[2]
    while bad.any() and good.any() and len(columns) > 2:
        without = [[c for c in columns if c != x] for x in columns]
        gain, best = max((grown(w, TREES // 2)[2], w) for w in without)
        if gain <= caught:
            break
        caught, columns = gain, best
    return grown(columns, TREES)[:2]


def judge(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Per row: ``doc_id``, the statistics, ``base_failed``, ``kept`` and ``anomaly``."""
    measured = cut(measure(docs), "statistics")
    forest, most = fit(measured, labels)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            if len(batch):
                stats = batch[list(STATS)].to_numpy(np.int64)
                score, failed = forest.score(shares(stats)), base_failed(stats)
                yield batch.assign(doc_id=batch["doc_id"].astype("Int64"), base_failed=failed, kept=~failed & (score <= most), anomaly=score)

    columns = ", ".join(f"{x} long" for x in STATS)
    return measured.mapInPandas(run, f"doc_id long, {columns}, base_failed boolean, kept boolean, anomaly double")

"""Counterfactual-regularised toxicity classifier.

A sparse logistic model over the distinct words of a text and their openings (three to five
letters).  Beside the log-loss it carries a counterfactual penalty: in labelled sentences each
identity term is swapped for other terms of its group and for a neutral word, and the squared
change of the log-odds is added.  Sentences without any such term stand as carriers: the change
between two mentions in one carrier is the difference of the mentions alone.  So a mere mention of
a group can't carry weight that its label-mates happened to give it.

Fitting takes a bounded sample of the labelled rows, ``FIT_TOXIC`` and ``FIT_CLEAN`` at most, by
order of a hash; the intercept is then moved to the class shares of all usable labelled rows.
Scoring reads every whole text.

Cases: a null or empty text scores the intercept; a null ``doc_id`` is not held out and never fits;
null labels are left out and the larger label of a repeated id counts; without labels every score
is the prior of ``PRIOR``; repeated rows score alike, and of texts that repeat a labelled id the smallest is
fitted; an empty table gives no rows; other columns are not read and travel, whatever they are called,
inside ``row``.
"""

import re
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

FIT_TOXIC, FIT_CLEAN = 1500, 4500
BUCKETS = 1 << 18
OPENINGS = (3, 4, 5)
#: A feature has to stand in so many fitted texts.
LEAST_TEXTS = 4
ROUNDS, RATE, SPARSITY, COUNTERFACTUAL = 200, 0.3, 6e-4, 0.05
THRESHOLD = 0.3
#: Pseudo-counts of toxic and clean rows.
PRIOR = (0.5, 9.5)
REMEMBERED = 400_000
WORD = re.compile(r"[^\W\d_]+")

# Identity terms by group, in the four languages of the corpus, and the neutral word.
IDENTITY = {
    "gender": ("women", "men", "woman", "man", "girls", "boys", "femmes", "hommes", "frauen", "männer", "mujeres", "hombres"),
    "faith": ("christian", "muslim", "jewish", "hindu", "buddhist", "atheist", "chrétien", "musulman", "juif", "christlich", "muslimisch", "jüdisch", "cristiano", "judío"),
    "orientation": ("gay", "straight", "lesbian", "bisexual", "heterosexual", "homosexual"),
    "origin": ("black", "white", "asian", "african", "european", "american", "latino", "arab"),
    "ability": ("blind", "deaf", "disabled", "autistic"),
    "age": ("old", "young", "elderly", "teenage"),
}
NEUTRAL = "people"
GROUP_OF = {term: group for group, terms in IDENTITY.items() for term in terms}


def features(word: str) -> tuple[int, ...]:
    """Hash buckets of a small-letter word: itself and its openings."""
    names = ["w" + word, *(f"{n}{word[:n]}" for n in OPENINGS if len(word) > n)]
    return tuple(zlib.crc32(x.encode("utf-8", "surrogatepass")) % BUCKETS for x in names)


class Known(dict):
    """Feature buckets by word, remembered up to a bound; only those of ``wanted`` if given."""

    def __init__(self, wanted: frozenset[int] | None = None):
        super().__init__()
        self.wanted = wanted

    def __missing__(self, word: str) -> tuple[int, ...]:
        if len(self) >= REMEMBERED:
            self.clear()
        found = features(word)
        if self.wanted is not None:
            found = tuple(x for x in found if x in self.wanted)
        if len(word) <= 64:
            self[word] = found
        return found

    def of(self, text: str | None) -> set[int]:
        found: set[int] = set()
        for word in set(WORD.findall(text.lower())) if text else ():
            if buckets := self[word]:
                found.update(buckets)
        return found


def swaps(text: str | None) -> Counter:
    """Over all sentences with an identity term: how often a swap loses and wins the same features."""
    out: Counter = Counter()
    for line in re.split(r"[\n.!?]+", text or ""):
        words = set(WORD.findall(line.lower()))
        for term in sorted(words & GROUP_OF.keys()):
            others = [x for x in IDENTITY[GROUP_OF[term]] if x != term] + [NEUTRAL]
            out.update(_change(words, term, other) for other in others)
    return out


def _change(words: set[str], term: str, other: str) -> tuple[tuple[int, ...], tuple[int, ...]]:
    before = {f for w in words for f in features(w)}
    after = {f for w in (words - {term}) | {other} for f in features(w)}
    return tuple(sorted(before - after)), tuple(sorted(after - before))


def carriers() -> Counter:
    """The changes between two mentions, or a mention and the neutral word, in any carrier sentence."""
    out: Counter = Counter()
    for terms in IDENTITY.values():
        for a, b in zip(terms, (*terms[1:], NEUTRAL), strict=True):
            out.update([_change({a}, a, b), _change({a}, a, NEUTRAL)])
    return out


class Model:
    """Weights by bucket, zero ones left out, and the intercept."""

    def __init__(self, weights: dict[int, float], intercept: float):
        self.weights, self.intercept = weights, intercept

    def scorer(self):
        known = Known(frozenset(self.weights))
        return lambda text: 1 / (1 + np.exp(-np.clip(self.intercept + sum(map(self.weights.__getitem__, sorted(known.of(text)))), -40, 40)))


def fit_rows(sets: list, labels: np.ndarray, pairs: Counter, shares: tuple[int, int], counterfactual: float = COUNTERFACTUAL) -> Model:
    """Proximal adaptive gradient steps on log-loss, counterfactual penalty and an absolute-value penalty."""
    toxic, clean = shares[0] + PRIOR[0], shares[1] + PRIOR[1]
    prior = float(np.log(toxic / clean))
    if len(labels) == 0 or labels.min() == labels.max():
        return Model({}, prior)
    seen = np.bincount(np.concatenate([np.asarray(s, np.int64) for s in sets]), minlength=BUCKETS)
    usable = seen >= LEAST_TEXTS
    sets = [x[usable[x]] for x in (np.asarray(s, np.int64) for s in sets)]
    flat, row = np.concatenate(sets), np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    n, m = len(sets), max(1, pairs.total())
    often = np.array(list(pairs.values()), float)
    lost = [(k, f, s) for k, pair in enumerate(pairs) for s, side in ((-1.0, pair[0]), (1.0, pair[1])) for f in side if usable[f]]
    pk, pf, ps = (np.array(x) for x in zip(*lost, strict=True)) if lost else (np.empty(0, int), np.empty(0, int), np.empty(0))
    w, h = np.zeros(BUCKETS), np.full(BUCKETS, 1e-8)
    b, hb = float(np.log(labels.sum() / (n - labels.sum()))), 1e-8
    fitted = b
    for _ in range(ROUNDS):
        z = np.bincount(row, w[flat], n) + b
        slope = (1 / (1 + np.exp(-np.clip(z, -40, 40))) - labels) / n
        g = np.bincount(flat, slope[row], BUCKETS)
        if len(pk):
            moved = np.bincount(pk, w[pf] * ps, len(often)) * often
            g += np.bincount(pf, 2 * counterfactual / m * moved[pk] * ps, BUCKETS)
        h += g * g
        step = RATE / np.sqrt(h)
        w -= step * g
        w = np.sign(w) * np.maximum(0, np.abs(w) - step * SPARSITY)
        hb += slope.sum() ** 2
        b -= RATE / np.sqrt(hb) * slope.sum()
    used = np.flatnonzero(w)
    return Model({int(i): float(w[i]) for i in used}, b - fitted + prior)


def held_out(doc_id: Column) -> Column:
    """Rows whose crc32 of the id as text leaves 2 when divided by 4."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def fit(docs: DataFrame, labels: DataFrame, toxic: int = FIT_TOXIC, clean: int = FIT_CLEAN) -> Model:
    """Fit on a bounded hash-ordered sample of the labelled rows that are not held out."""
    usable = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull() & ~held_out(F.col("doc_id")))
    usable = usable.groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    usable = usable.select(F.col("doc_id"), (F.col("toxic") != 0).cast("int").alias("toxic"))
    counts = {r["toxic"]: r["count"] for r in usable.groupBy("toxic").count().collect()}
    chosen = [
        usable.where(F.col("toxic") == kind).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
        for kind, most in ((1, toxic), (0, clean))
    ]
    chosen = chosen[0].unionByName(chosen[1])

    def prepare(batches):
        known = Known()
        for batch in batches:
            sets = [np.fromiter(known.of(t), np.int32).tobytes() for t in batch["text"]]
            pairs = [[{"lost": a, "won": b, "times": n} for (a, b), n in swaps(t).items()] for t in batch["text"]]
            yield pd.DataFrame({"doc_id": batch["doc_id"], "toxic": batch["toxic"], "found": sets, "pairs": pairs})

    # the sample's size is bounded by the two parameters, so it may be broadcast
    sample = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "toxic").agg(F.min("text").alias("text"))
    rows = sample.mapInPandas(prepare, "doc_id long, toxic int, found binary, pairs array<struct<lost: array<int>, won: array<int>, times: long>>").collect()
    rows.sort(key=lambda r: (r["doc_id"], r["found"]))
    sets = [np.sort(np.frombuffer(r["found"], np.int32)) for r in rows]
    pairs = carriers()
    for p in (p for r in rows for p in r["pairs"]):
        pairs[tuple(p["lost"]), tuple(p["won"])] += p["times"]
    return fit_rows(sets, np.array([float(r["toxic"]) for r in rows]), pairs, (counts.get(1, 0), counts.get(0, 0)))


def score(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """``(doc_id, held_out, score, predicted, row)``; ``row`` holds all columns of ``docs`` as they were."""

    @F.pandas_udf("double")
    def rate(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        of = model.scorer()
        for texts in batches:
            yield pd.Series([float(of(t)) for t in texts], dtype=float)

    scored = docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), rate("text").alias("score"), F.struct(*docs.columns).alias("row"))
    return scored.select("doc_id", "held_out", "score", (F.col("score") >= threshold).cast("int").alias("predicted"), "row")


def classify(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """Fit on the labels and score every row."""
    return score(docs, fit(docs, labels), threshold)

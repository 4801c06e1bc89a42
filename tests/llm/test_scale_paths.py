"""Paths that only large tables take, forced on small ones."""

import random

import numpy as np
from hetgrid import _tokenizer_assets
from pyspark.sql import functions as F

import corpus_pipeline
from hetgrid.llm import packing, piece_sampling, quality, toxicity

WORD_BPE = _tokenizer_assets.path("word_bpe_49k.json")
PIECES = _tokenizer_assets.path("piece_bpe_32k.model")


def texts_of(seed, many):
    rnd = random.Random(seed)
    return [(i, " ".join(rnd.choice(["alpha", "beta", "gamma", "delta"]) + str(rnd.randint(0, 99)) for _ in range(rnd.randint(40, 300)))) for i in range(many)]


def test_sequences_are_numbered_without_gaps_over_many_spans(spark, monkeypatch):
    monkeypatch.setattr(packing, "GROUP_ROWS", 9)
    monkeypatch.setattr(packing, "SPAN_GROUPS", 3)
    rows = packing.pack(spark.createDataFrame(texts_of(1, 120), "doc_id long, text string"), WORD_BPE).collect()
    ordered = sorted(rows, key=lambda r: r["sequence_id"])
    assert [r["sequence_id"] for r in ordered] == list(range(len(rows)))
    assert [r["length"] for r in ordered] == sorted((r["length"] for r in rows), reverse=True)


def test_cut_off_comes_from_all_labelled_rows(spark, monkeypatch):
    monkeypatch.setattr(quality, "LABEL_ROWS", 20)
    monkeypatch.setattr(quality, "FIT_ROWS", 60)
    docs = spark.createDataFrame(texts_of(2, 200), "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 5 > 0)) for i in range(200)], "doc_id long, quality int")
    measured = quality.measure(docs)
    forest, most = quality.fit(measured, labels)
    stats = measured.toPandas().sort_values("doc_id")[list(quality.STATS)].to_numpy(np.int64)
    scores, passed = forest.score(quality.shares(stats)), ~quality.base_failed(stats)
    good = np.sort(scores[passed & (np.arange(200) % 5 > 0)])
    kept = (good <= most).sum()
    assert kept >= quality.KEEP_CLEAN * len(good)
    wanted = good[int(np.ceil(quality.KEEP_CLEAN * len(good))) - 1]
    bad = scores[passed & (np.arange(200) % 5 == 0)]
    over = bad[bad > wanted + 1 / quality.STEPS]
    assert wanted <= most <= (min(over, default=wanted) + wanted) / 2 + 2 / quality.STEPS


def test_a_repeated_id_is_fitted_once(spark):
    docs = spark.createDataFrame([(7, "same id " + str(k % 3)) for k in range(500)] + texts_of(3, 30), "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 2), int(i % 7 == 0)) for i in range(30)], "doc_id long, quality int, toxic int")
    assert toxicity.classify(docs, labels).count() == 530
    assert quality.judge(docs, labels).count() == 530


def test_toxicity_stage_returns_clashing_columns_as_they_were(spark, tmp_path):
    rows = [(i, t, 777.0, "mine", i) for i, t in texts_of(4, 20)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, score double, held_out string, predicted long")
    spark.createDataFrame([(i, 0) for i in range(20)], "doc_id long, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    kept = corpus_pipeline.drop_toxic(spark, docs, str(tmp_path))
    assert kept.columns == docs.columns
    assert kept.exceptAll(docs).count() == 0 and kept.where(F.col("score") == 777.0).count() == kept.count() > 0


def test_every_swap_of_a_long_text_counts():
    text = ". ".join(f"filler{k} women and men work here" for k in range(50))
    found = toxicity.swaps(text)
    terms = len(toxicity.IDENTITY["gender"])
    assert found.total() == 50 * 2 * terms


def test_the_shipped_weight_lowers_the_score_of_a_mere_mention():
    rnd = random.Random(8)
    names = ["filler" + str(i) for i in range(200)]
    texts, marks = [], []
    for k in range(600):
        toxic = k % 4 == 0
        words = rnd.sample(names, 30) + (["vilewordish"] * toxic) + (["women"] if rnd.random() < (0.9 if toxic else 0.05) else [])
        texts.append(" ".join(words) + ".")
        marks.append(float(toxic))
    known = toxicity.Known()
    sets = [np.sort(np.fromiter(known.of(t), np.int32)) for t in texts]
    pairs = toxicity.carriers()
    for t in texts:
        pairs.update(toxicity.swaps(t))
    plain, fair = (toxicity.fit_rows(sets, np.array(marks), pairs, (150, 450), counterfactual=w).scorer() for w in (0.0, toxicity.COUNTERFACTUAL))
    assert fair("women filler1 filler2") < plain("women filler1 filler2")


def test_words_filtered_together_have_the_lattices_of_words_filtered_alone(monkeypatch):
    texts = ["a word, another word. Two  blanks ▁ literal", "①é中😀" * 40, "x" * 500 + " y", "12,345 line\nfeed!?", "", "\udc80 odd"]
    alone = []
    one = piece_sampling.Lattice._filter
    monkeypatch.setattr(piece_sampling.Lattice, "_filter", lambda self, word: alone.append(word) or one(self, word))
    drawn = []
    for most in (0, 6, 200):
        monkeypatch.setattr(piece_sampling, "TOGETHER", most)
        lattice = piece_sampling.Lattice(PIECES)
        alone.clear()
        drawn.append([lattice.sample(texts, list(range(k, k + len(texts)))) for k in range(50)])
        lattice.sample(["plain"], [1])
    assert all(np.array_equal(a, b) for other in drawn[1:] for x, y in zip(drawn[0], other, strict=True) for a, b in zip(x, y, strict=True))
    # only a long word, one that needs a scale and those with a closing sign are left to themselves
    assert sorted(alone) == sorted(["▁word,", "▁word.", "▁" + "x" * 500, "▁" + "①é中😀" * 40])

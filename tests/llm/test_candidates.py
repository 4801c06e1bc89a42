"""The rounds that draw candidates: both ways of confirming a block, and groups that the star leaves torn."""

import random

import numpy as np
import pytest

from hetgrid.llm import candidates, line_dedup, near_dedup

from .test_documents import brute_components


def torn_groups(seed):
    """Documents in chains around one centre: many alike pairs do not reach the smallest member of their bands."""
    rnd = random.Random(seed)
    texts = {}
    for _ in range(4):
        words = [f"w{rnd.randint(0, 10**6)}" for _ in range(60)]
        for _ in range(40):
            copy = list(words)
            for place in rnd.sample(range(60), rnd.randint(1, 5)):
                copy[place] = f"x{rnd.randint(0, 10**6)}"
            texts[rnd.randint(0, 10**9)] = " ".join(copy)
    return texts


@pytest.mark.parametrize("dense", [0, 10**9])
def test_both_ways_of_confirming_give_the_components_of_all_pairs(spark, monkeypatch, dense):
    monkeypatch.setattr(candidates, "DENSE", dense)
    texts = torn_groups(31)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.near_duplicates(docs, words=2).collect()}
    sets = {i: {tuple(w) for w in zip(t.split(" "), t.split(" ")[1:], strict=False)} for i, t in texts.items()}
    assert got == brute_components(sets, 80)


def test_shared_counts_are_the_sizes_of_the_intersections():
    rng = np.random.default_rng(3)
    one, two = ([np.unique(rng.integers(0, 60, n).astype(np.uint64)) for n in rng.integers(1, 50, 20)] for _ in range(2))
    want = [[len(np.intersect1d(a, b)) for b in two] for a in one]
    assert candidates.shared_counts(one, two).tolist() == want


def test_minima_of_long_and_short_lines_are_those_of_the_whole_set(monkeypatch):
    import pyarrow as pa

    lines = pa.array(["abcdefgh" * 40, "é" + "xyzuv" * 9, "abc", "x" * 300, "hello world"])
    whole = line_dedup.minima(*line_dedup.code_points(lines), 8)
    monkeypatch.setattr(line_dedup, "CHUNK", 7)  # lines are worked on in parts
    assert np.array_equal(line_dedup.minima(*line_dedup.code_points(lines), 8), whole)
    alone = [line_dedup.minima(*line_dedup.code_points(lines.slice(k, 1)), 8)[0] for k in range(len(lines))]
    assert np.array_equal(np.array(alone), whole)
    assert [len(s) for s in line_dedup.line_sets(lines)] == [len({t[k : k + 5] for k in range(len(t) - 4)} or {t}) for t in lines.to_pylist()]


def test_bands_in_parts_give_the_components_of_all_at_once(spark, monkeypatch):
    docs = spark.createDataFrame(list(torn_groups(32).items()), "doc_id long, text string")
    got = []
    for parts in (1, 3):
        monkeypatch.setattr(line_dedup, "KEY_PARTS", parts)
        got.append(sorted(tuple(r) for r in line_dedup.judge_lines(docs).collect()))
    assert got[0] == got[1] and any(not r[-1] for r in got[0])


def test_only_texts_of_candidates_are_written(spark, monkeypatch):
    """Lines that resemble no other never reach the disk as texts."""
    from hetgrid.llm import common

    rows = [(i, "\n".join(f"{i}{k}{random.Random(100 * i + k).random()}" for k in range(20))) for i in range(30)]
    rows += [(30 + i, "one line that is nearly the same, number " + "ab"[i]) for i in range(2)]
    held = []

    def cut(df, name):
        out = common.cut(df, name)
        if {"norm", "text"} & set(out.columns):
            held.append(out.count())
        return out

    monkeypatch.setattr(line_dedup, "cut", cut)
    judged = line_dedup.judge_lines(spark.createDataFrame(rows, "doc_id long, text string"))
    assert judged.where("not kept").count() == 1 and held and max(held) <= 10


@pytest.mark.parametrize(("rows", "parts"), [(1, 3), (10**9, 1)])
def test_few_members_take_one_part_and_many_take_all(spark, monkeypatch, rows, parts):
    docs = spark.createDataFrame(list(torn_groups(32).items()), "doc_id long, text string")
    flagged, cut = [], candidates.cut
    monkeypatch.setattr(candidates, "cut", lambda df, name: flagged.append(name) or cut(df, name))
    monkeypatch.setattr(candidates, "PART_ROWS", rows)
    monkeypatch.setattr(line_dedup, "KEY_PARTS", 3)
    got = sorted(tuple(r) for r in line_dedup.judge_lines(docs).collect())
    assert flagged.count("flagged") == parts and any(not r[-1] for r in got)
    monkeypatch.setattr(candidates, "PART_ROWS", 10**9 + 1 - rows)
    assert got == sorted(tuple(r) for r in line_dedup.judge_lines(docs).collect())

"""Recall of the line signatures on pairs that the exact rule calls alike."""

import random

import pytest

from hetgrid.llm import line_dedup


def shingles(line):
    return {line[k : k + 5] for k in range(len(line) - 4)} or {line}


def jaccard(one, two):
    a, b = shingles(one), shingles(two)
    return len(a & b) / len(a | b)


def line_of(rnd, size):
    words = []
    while sum(map(len, words)) + len(words) < size:
        words.append("".join(rnd.choice("abcdefghijklmnoprstuvw") for _ in range(rnd.randint(2, 9))))
    return " ".join(words)[:size].strip()


def edited(rnd, line, at_words, low, high):
    """``line`` with one-character changes in scattered places until its Jaccard similarity is within bounds."""
    places = [k for k in range(len(line)) if line[k] != " " and (not at_words or k == 0 or line[k - 1] == " ")]
    rnd.shuffle(places)
    out = line
    for k in places:
        new = out[:k] + rnd.choice("xyz") + out[k + 1 :]
        if jaccard(line, new) < low:
            return out if jaccard(line, out) <= high else None
        out = new
    return None


def found(spark, pairs):
    """The share of the pairs of lines that have a band in common."""
    docs = spark.createDataFrame([(i, "\n".join(p)) for i, p in enumerate(pairs)], "doc_id long, text string")
    names = {r["norm"]: r["k"] for r in line_dedup._norms(docs).collect()}
    keys = {}
    for r in line_dedup.signatures(docs).collect():
        keys.setdefault(r["k"], set()).update(r["keys"])
    return sum(bool(keys[names[a]] & keys[names[b]]) for a, b in pairs) / len(pairs)


@pytest.mark.parametrize("at_words", [False, True])
@pytest.mark.parametrize("sizes", [(85, 130), (150, 300), (600, 1200)])
def test_long_lines_with_scattered_edits_become_candidates(spark, sizes, at_words):
    rnd = random.Random(17)
    pairs = []
    while len(pairs) < 150:
        line = line_of(rnd, rnd.randint(*sizes))
        other = edited(rnd, line, at_words, 0.80, 0.86)
        if other:
            pairs.append((line, other))
    assert found(spark, pairs) >= 0.99


def test_short_lines_of_few_shingles_become_candidates(spark):
    rnd = random.Random(23)
    pairs = []
    while len(pairs) < 400:
        line = "".join(rnd.choice("abcdefghijklmnoprstuvw") for _ in range(rnd.randint(12, 24)))
        other = line + rnd.choice("xyz") * rnd.randint(1, 3)
        if jaccard(line, other) >= 0.8:
            pairs.append((line, other))
    assert found(spark, pairs) >= 0.99


def test_pairs_on_both_sides_of_a_size_are_joined(spark):
    rnd = random.Random(29)
    docs = [(0, "-" * 60), (1, "-" * 100), (2, "=-" * 30), (3, "=-" * 50)]
    for i in range(4, 24, 2):
        # 100 characters in 4 words: one character more is more than 25 characters a word
        line = " ".join("".join(rnd.choice("abcdefghijklmnoprstuvw") for _ in range(n)) for n in (24, 24, 24, 25))
        docs += [(i, line), (i + 1, line + "x")]
    got = line_dedup.judge_lines(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    assert {r["doc_id"]: r["first_doc_id"] for r in got} == {i: i - i % 2 for i in range(24)}

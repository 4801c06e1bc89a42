"""Licence scans by Dice coefficient over word bigrams, in DataFrame functions only.

Each line of a text, and the whole text where it has several lines, is a unit.  So is each window of
a text's words, across lines, whose bigrams are as many as a match allows; windows find notices that
are wrapped over lines of a longer text or stand inside a line.  Units and
templates are normalised (small letters; runs of other characters than letters and digits part
words) and turned into sets of word bigrams.  Dice is ``2 * shared / (size of unit + size of
template)``.  A unit is laid only against templates whose size lets it reach the threshold:
``t * (a + b) <= 200 * min(a, b)`` for a threshold of t percent.  Templates are a small table given by the caller, of at most
``MOST_TEMPLATES`` rows, which is checked before it is broadcast.

A unit that reaches the threshold shares so many of a template's bigrams that of any few more than
the rest at least one is there.  For each template such few are chosen, the longest ones, and a text
or line that holds none of these bigrams is left out before it is cut up; no match is lost.

For windows, a text that matches a template as a whole is done, and words of lines that match it are
blanked.  Best windows begin and end with a bigram of the template, as cutting others off never lowers
Dice, so only those are laid against it; of windows that overlap, the one of the highest Dice stays,
then the first.

Cases: null and empty texts and units or templates of fewer than two words match nothing; repeated
rows give repeated matches; null ids are kept; an empty table gives no rows; other columns are not
read.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hetgrid.llm.common import cut, whole

PERCENT = 80
MOST_TEMPLATES = 2000

# Names and wordings of public licence notices.
NOTICES = (
    ("MIT", "Released under the MIT License."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("proprietary", "All rights reserved."),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("BSD-3-Clause", "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file."),
    (
        "MIT",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated "
        "documentation files (the Software), to deal in the Software without restriction, including without limitation "
        "the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, "
        "and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
    ),
    (
        "ISC",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby "
        "granted, provided that the above copyright notice and this permission notice appear in all copies.",
    ),
    ("Unlicense", "This is free and unencumbered software released into the public domain."),
)


def notices(spark: SparkSession) -> DataFrame:
    """The built-in templates, ``(template_id, license, text)``."""
    return spark.createDataFrame([(n, *row) for n, row in enumerate(NOTICES)], "template_id int, license string, text string")


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once, however often ``body`` names it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _with(df: DataFrame, name: str, value: Column) -> DataFrame:
    """``df`` with one more column, which later filters read and do not compute again."""
    return df.select("*", F.explode(F.array(value)).alias(name))


def words_of(text: Column) -> Column:
    """The words of a normalised text."""
    return F.filter(F.split(F.lower(text), r"[^\p{L}\p{N}]+", -1), lambda w: w != "")


def pairs_of(words: Column) -> Column:
    """The word bigrams in order, repeated ones too."""
    pairs = F.zip_with(words, F.slice(words, 2, F.greatest(F.size(words) - 1, F.lit(0))), lambda a, b: F.concat_ws(" ", a, b))
    return F.slice(pairs, 1, F.greatest(F.size(words) - 1, F.lit(0)))


def bigrams(text: Column) -> Column:
    """The distinct word bigrams of a normalised text."""
    return _let(words_of(text), lambda w: F.array_distinct(pairs_of(w)))


def units(docs: DataFrame) -> DataFrame:
    """``(doc_id, unit, text)``: unit 0 is the whole text, lines count from 1; one-line texts give their line."""
    lines = F.split(whole("text"), "\n", -1)
    every = F.when(F.size(lines) > 1, F.concat(F.array(whole("text")), lines)).otherwise(F.concat(F.array(F.lit("")), lines))
    return docs.select("doc_id", F.posexplode(every).alias("unit", "text"))


def needed_bigrams(templates: list[list[str]], percent: int) -> list[str]:
    """Bigrams of which any text with a match holds one; ``templates`` are lists of bigrams."""
    needed = set()
    for t in templates:
        b = len(t)
        least_unit = -(-b * percent // (200 - percent))
        least_shared = -(-percent * (least_unit + b) // 200)
        needed.update(sorted(t, key=lambda x: (-len(x), x))[: b - least_shared + 1])
    return sorted(needed)


def hint(text: Column, needed: list[str]) -> Column:
    """Whether a text holds one of the bigrams; alternatives are tried where a word begins only."""
    if not needed:
        return F.lit(False)
    part = r"[^\p{L}\p{N}]"
    every = "|".join(x.replace(" ", part + "+") for x in needed)
    return F.lower(text).rlike(f"(?:^|{part})(?:{every})(?:{part}|$)")


def _reaches(shared: Column, a: Column, b: Column, percent: int) -> Column:
    return 200 * shared >= percent * (a + b)


def windows(docs: DataFrame, known: DataFrame, every: list[str], percent: int) -> DataFrame:
    """Matches of word windows, as ``match`` gives them; ``unit`` is minus the number of the first word, from 1.

    ``every`` holds the bigrams of all templates; a text comes down to those once, before it meets each template.
    """
    b = F.size("t")
    least = F.ceil(b * percent / F.lit(200 - percent)).cast("int")
    most = F.floor(b * (200 - percent) / F.lit(percent)).cast("int")
    held = _with(docs.select("doc_id", "text"), "d", bigrams(whole("text")))
    held = _with(held.withColumn("n", F.size("d")), "own", F.array_intersect("d", F.lit(every))).drop("d").where(F.size("own") > 0)
    met = _with(held.join(F.broadcast(known)), "shared", F.size(F.array_intersect("own", "t")))
    met = met.where((F.col("shared") >= least) & ~_reaches(F.col("shared"), F.col("n"), b, percent))

    def blanked(line: Column) -> Column:
        own = lambda w: F.struct(w.alias("w"), F.array_distinct(pairs_of(w)).alias("u"))
        matched = lambda x: _reaches(F.size(F.array_intersect(x["u"], F.col("t"))), F.size(x["u"]), b, percent)
        return _let(_let(words_of(line), own), lambda x: F.when(matched(x), F.transform(x["w"], lambda w: F.lit(""))).otherwise(x["w"]))

    words = F.flatten(F.transform(F.split(whole("text"), "\n", -1), blanked))
    met = _with(met.select("doc_id", "template_id", "license", "t", "text", least.alias("least"), most.alias("most")), "pairs", _let(words, pairs_of))
    places = F.filter(F.transform("pairs", lambda x, i: F.when(F.array_contains("t", x), i)), lambda i: i.isNotNull())
    met = _with(met.drop("text"), "places", places).where(F.size("places") >= F.col("least"))
    # a window of the least number of shared bigrams has that many places, and no more than the most
    ends = F.flatten(
        F.transform(
            "places",
            lambda i, n: F.transform(
                F.filter(F.slice("places", n + F.col("least"), F.col("most")), lambda j: j - i < F.col("most")),
                lambda j: F.struct(i.alias("start"), j.alias("end")),
            ),
        )
    )
    met = _with(met, "ends", ends).where(F.size("ends") > 0)

    def sized(x: Column) -> Column:
        own = F.array(F.array_distinct(F.slice("pairs", x["start"] + 1, x["end"] - x["start"] + 1)))
        fields = lambda u: F.struct(x["start"].alias("start"), x["end"].alias("end"), F.size(F.array_intersect(u, "t")).alias("shared"), F.size(u).alias("a"))
        return F.get(F.transform(own, fields), F.lit(0))

    met = _with(met.withColumn("b", b), "sized", F.transform("ends", sized))
    near = F.filter("sized", lambda x: _reaches(x["shared"], x["a"], F.col("b"), percent))
    order = F.transform("near", lambda x: F.struct((-2 * x["shared"] / (x["a"] + F.col("b"))).alias("less"), x["start"], x["end"], x["shared"], x["a"]))
    met = _with(_with(met, "near", near), "found", F.array_sort(order)).where(F.size("found") > 0)
    apart = lambda acc, x: ~F.exists(acc, lambda y: (y["start"] <= x["end"]) & (x["start"] <= y["end"]))
    none = F.filter("found", lambda x: F.lit(False))
    best = F.aggregate("found", none, lambda acc, x: F.when(apart(acc, x), F.concat(acc, F.array(x))).otherwise(acc))
    met = met.select("doc_id", "template_id", "license", "b", F.explode(best).alias("x"))
    shared, a = F.col("x.shared"), F.col("x.a")
    return _rows(met, -(F.col("x.start") + 1), shared, a, F.col("b"))


def _rows(met: DataFrame, unit: Column, shared: Column, a: Column, b: Column) -> DataFrame:
    dice = F.round(2 * shared / (a + b), 6)
    return met.select("doc_id", unit.alias("unit"), "template_id", "license", shared.alias("shared"), a.alias("unit_size"), b.alias("template_size"), dice.alias("dice"))


def match(docs: DataFrame, templates: DataFrame, percent: int = PERCENT) -> DataFrame:
    """``(doc_id, unit, template_id, license, shared, unit_size, template_size, dice)`` of all matches."""
    known = templates.select("template_id", "license", bigrams(F.col("text")).alias("t")).where(F.size("t") > 0)
    held = known.limit(MOST_TEMPLATES + 1).collect()
    if len(held) > MOST_TEMPLATES:
        raise ValueError(f"more than {MOST_TEMPLATES} templates")
    needed = needed_bigrams([r["t"] for r in held], percent)
    docs = cut(docs.select("doc_id", "text").where(hint(F.col("text"), needed)), "hinted")
    sizes = [len(r["t"]) for r in held]
    every = sorted({x for r in held for x in r["t"]})
    # the two sizes may differ by this factor at most
    low = min(sizes, default=1) * percent // (200 - percent)
    high = -(-max(sizes, default=0) * (200 - percent) // percent)
    text = F.col("text")
    each = units(docs).where(hint(text, needed))
    each = _with(each, "u", bigrams(text)).where(F.size("u").between(max(1, low), high))
    a, b = F.size("u"), F.size("t")
    near = percent * (a + b) <= 200 * F.least(a, b)
    shared = F.size(F.array_intersect("u", "t"))
    met = _with(each.join(F.broadcast(known), near), "shared", shared).where(_reaches(F.col("shared"), a, b, percent))
    found = _rows(met, F.col("unit"), F.col("shared"), a, b)
    return found.unionByName(windows(docs, known, every, percent)) if every else found

"""License notices that are neither a line nor a whole text."""

import re
import textwrap

from pyspark.sql import functions as F

from hetgrid.llm import licenses


def test_wrapped_and_inline_notices(spark):
    mit = licenses.NOTICES[8][1]
    code = "\n".join(f"value_{i} = compute_{i}(left_{i}, right_{i})" for i in range(60))
    wrapped = "\n".join(textwrap.wrap(mit, 76))
    edited = wrapped.replace("without restriction", "with no restriction")
    inline = "A small tool for lists. Released under the MIT License. Send patches to the list, please."
    own_line = "Title\nReleased under the MIT License.\nMore words here"
    docs = [(0, wrapped + "\n" + code), (1, inline), (2, own_line), (3, edited + "\n" + code + "\n" + wrapped), (4, code), (5, inline + " " + inline), (None, own_line + "\n" + inline)]
    got = licenses.match(spark.createDataFrame(docs, "doc_id long, text string"), licenses.notices(spark)).collect()
    found = sorted(((r["doc_id"], r["unit"], r["template_id"], r["dice"] == 1) for r in got), key=str)
    n = len([w for w in re.split(r"[^A-Za-z0-9]+", edited + "\n" + code) if w])
    want = [(0, -1, 8, True), (1, -6, 0, True), (2, 2, 0, True), (3, -1, 8, False), (3, -n - 1, 8, True), (5, -6, 0, True), (5, -22, 0, True), (None, 2, 0, True), (None, -15, 0, True)]
    assert found == sorted(want, key=str)


def test_texts_and_lines_without_a_needed_bigram_are_left_out(spark):
    known = licenses.notices(spark).select(licenses.bigrams(F.col("text")).alias("t")).collect()
    needed = licenses.needed_bigrams([r["t"] for r in known], licenses.PERCENT)
    texts = ["released by the software under general conditions", "by", "cc by nd", "a rights -- reserved", "(All rights\nreserved)", "RIGHTS RESERVED", "bright reserved", "rights reservedly", None, ""]
    rows = spark.createDataFrame(list(enumerate(texts)), "n int, text string")
    assert [r["n"] for r in rows.where(licenses.hint(F.col("text"), needed)).orderBy("n").collect()] == [3, 4, 5]
    assert rows.where(licenses.hint(F.col("text"), [])).count() == 0


def test_a_text_is_cut_into_words_a_bounded_number_of_times(spark):
    docs = spark.createDataFrame([(0, "x")], "doc_id long, text string")
    plan = licenses.match(docs, licenses.notices(spark))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("split(lower(") <= 8

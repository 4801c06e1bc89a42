"""Edge cases and brute-force versions of vector search and tool-call linking."""

import json

import numpy as np
from pyspark.sql import functions as F

from hetgrid.llm import multi_index, tool_calls


def vectors(spark, rows):
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int, c1 int, raw int")


def test_search_against_brute_force_and_odd_vectors(spark):
    rng = np.random.default_rng(1)
    x = rng.normal(size=(700, 16)).astype(np.float32)
    x[500:560] = x[500]  # copies tie
    rows = [(i, [float(v) for v in x[i]], 0, 1, 1) for i in range(700)]
    odd = [(700, None, 0, 1, 1), (720, [0.0] * 16, 0, 1, 1), (740, [None] + [1.0] * 15, 0, 1, 1), (760, [float("nan")] * 16, 0, 1, 1), (780, [float("inf")] * 16, 0, 1, 1), (None, [1.0] * 16, 0, 1, 1), (800, [1.0], 0, 1, 1)]
    got = multi_index.search(vectors(spark, rows + odd), F.col("vec_id") % 20 == 0).toPandas()
    wide = x.astype(float)
    hit = total = 0
    for q, g in got.groupby("query_id"):
        scores = (wide * wide[q]).sum(axis=1)
        scores[q] = -np.inf
        best = np.lexsort((np.arange(700), -scores))[:20]
        g = g.sort_values("rank")
        assert list(g["rank"]) == list(range(1, 21)) and q not in set(g["vec_id"])
        assert np.allclose(g["score"], scores[g["vec_id"]], rtol=0, atol=1e-12)
        assert list(zip(-g["score"], g["vec_id"], strict=True)) == sorted(zip(-g["score"], g["vec_id"], strict=True))
        hit, total = hit + len(set(best) & set(g["vec_id"])), total + 20
    assert got["query_id"].nunique() == 35 and hit / total >= 0.9


def test_search_of_few_and_of_none(spark):
    few = multi_index.search(vectors(spark, [(i, [1.0, float(i)], 0, 1, 1) for i in range(4)]), F.col("vec_id") == 0).collect()
    assert [r["vec_id"] for r in sorted(few, key=lambda r: r["rank"])] == [1, 2, 3]  # all tie
    assert multi_index.search(vectors(spark, []), F.col("vec_id") == 0).count() == 0


def test_traverse_visits_pairs_in_order():
    rng = np.random.default_rng(2)
    a, b = rng.normal(size=8), rng.normal(size=8)
    pairs = multi_index.traverse(a, b, np.ones((8, 8), int), 64)
    sums = [a[i] + b[j] for i, j in pairs]
    assert len(set(pairs)) == 64 and sums == sorted(sums, reverse=True)


SCHEMAS = [("search", "query", "string", True), ("search", "limit", "integer", False), ("sum", "values", "array", True)]


def call(i, name="search", args=None, needs=(), conv=1, turn=0):
    return (conv, i, turn, name, json.dumps(args) if args is not None else None, list(needs))


def linked(spark, calls, results):
    got = tool_calls.link(spark.createDataFrame(calls, tool_calls.CALLS), spark.createDataFrame(results, "conv_id long, call_id string, turn long, content string"), tool_calls.schema_table(spark, SCHEMAS))
    return {(r["conv_id"], r["call_id"]): r for r in got.collect()}


def test_calls_are_linked_ordered_and_validated(spark):
    calls = [
        call("a", args={"query": "x", "limit": 3}, turn=5), call("b", args={"query": "y"}, needs=["a"], turn=1), call("c", "sum", {"values": [1, 2]}, ["b", "a"], turn=1),
        call("bad", args={"limit": 1}), call("type", args={"query": 7}), call("extra", args={"query": "q", "more": 1}), call("text", args=None),
        call("none", "unknown", {"x": 1}), call("loop1", args={"query": "l"}, needs=["loop2"]), call("loop2", args={"query": "l"}, needs=["loop1"]),
        call("lost", args={"query": "l"}, needs=["nowhere"]), call("open", args={"query": "l"}), call("a", args={"query": "later"}, turn=9),
        (None, "z", 0, "search", "{}", []), (1, None, 0, "search", "{}", []), call("a", args={"query": "x"}, conv=2),
    ]
    results = [(1, i, 9, f"out {i} é\n\"") for i in ("a", "b", "c", "bad", "type", "extra", "text", "none", "loop1", "loop2", "lost")] + [(1, "a", 10, "again"), (2, "a", 1, ""), (None, "a", 1, "x"), (1, "ghost", 1, "x")]
    got = linked(spark, calls, results)
    status = {i: r["status"] for (c, i), r in got.items() if c == 1}
    assert status == {
        "a": "ok", "b": "ok", "c": "ok", "bad": "bad_arguments", "type": "bad_arguments", "extra": "bad_arguments", "text": "bad_arguments", "none": "no_schema",
        "loop1": "cycle", "loop2": "cycle", "lost": "missing_dependency", "open": "no_result",
    }
    assert got[1, "a"]["level"] < got[1, "b"]["level"] < got[1, "c"]["level"]
    for (conv, i), r in got.items():
        message = json.loads(r["message"])
        assert list(message) == ["arguments", "id", "name", "result"] and message["id"] == i
    assert json.loads(got[1, "a"]["message"]) == {"arguments": {"limit": 3, "query": "x"}, "id": "a", "name": "search", "result": 'out a é\n"'}
    assert '{"arguments":{"limit":3,"query":"x"}' in got[1, "a"]["message"]  # keys sorted
    assert got[2, "a"]["status"] == "ok"


def test_no_calls(spark):
    assert linked(spark, [], []) == {}


def test_messages_of_both_kinds(spark):
    rows = [
        (1, 0, "user", "hi"), (1, 1, "assistant", "yes"), (1, 2, "user", "more"), (2, 0, "system", "s"), (2, 1, "user", None), (None, 0, "user", "x"), (3, None, "user", "x"),
        (4, 0, "assistant", '{"id":"c1","name":"reply","arguments":{"turn":1,"prompt":"p"}}'), (4, 1, "tool", '{"call_id":"c1","content":"done"}'), (1, 0, "user", "hi"),
    ]
    table = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("name", F.lit(1)).withColumn("x", F.lit(2))
    calls, results = tool_calls.from_messages(table)
    got = {(r["conv_id"], r["call_id"]): r for r in tool_calls.link(calls, results, tool_calls.schema_table(spark)).collect()}
    assert {k: r["status"] for k, r in got.items()} == {(1, "t0"): "ok", (1, "t2"): "no_result", (2, "t1"): "no_result", (4, "c1"): "ok"}
    assert got[4, "c1"]["message"] == '{"arguments":{"prompt":"p","turn":1},"id":"c1","name":"reply","result":"done"}'

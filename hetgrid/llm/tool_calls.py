"""Tool-call linking, in DataFrame functions only.

Calls ``(conv_id, call_id, turn, name, arguments, depends_on)`` and results
``(conv_id, call_id, turn, content)`` are joined by conversation and identifier.  Of calls that
repeat an identifier the earliest counts, and so of results.  Calls are ordered topologically: a
call's level is above the levels of the calls it depends on.  Levels start at the turns, which
already order well-formed conversations, and only edges that this leaves out of order are relaxed;
a call whose level passes the number of calls that its conversation allows lies on or behind a
cycle.  Arguments are validated against a schema ``(name, field, type, required)`` and every call is
written as canonical JSON: keys sorted, no blanks.

``from_messages`` reads both explicit calls (JSON objects in assistant texts with ``id``, ``name``
and ``arguments``; ``tool`` texts with ``call_id`` and ``content``) and the plain exchange of a
conversation table, where each user turn is a call to ``reply`` and the next assistant turn its
result.

Status, the first that holds: ``no_schema``, ``bad_arguments`` (not a JSON object, a missing
required field, an unknown field or a wrong type), ``cycle``, ``missing_dependency``,
``no_result``, ``ok``.

Cases: null conversations or identifiers take no part; null texts count as empty; ties between
repeated calls go to the smaller arguments, between results to the smaller content; an empty table
gives no rows; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hetgrid.llm.common import cut, whole

CALLS = "conv_id bigint, call_id string, turn bigint, name string, arguments string, depends_on array<string>"
#: ``(name, field, type, required)`` of the exchange of a plain conversation.
EXCHANGE = (("reply", "prompt", "string", True), ("reply", "turn", "integer", True), ("reply", "system", "string", False))
# JSON types by the type names that Spark gives parsed values.
TYPES = {
    "string": ("STRING",),
    "integer": ("BIGINT", "INT", "SMALLINT", "TINYINT"),
    "number": ("BIGINT", "INT", "SMALLINT", "TINYINT", "DOUBLE", "FLOAT", "DECIMAL"),
    "boolean": ("BOOLEAN",),
    "array": ("ARRAY",),
    "object": ("OBJECT",),
}
OBJECT = "id string, name string, arguments variant, depends_on array<string>, call_id string, content string"


def schema_table(spark: SparkSession, rows=EXCHANGE) -> DataFrame:
    return spark.createDataFrame(list(rows), "name string, field string, type string, required boolean")


def from_messages(messages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Calls and results of a message table ``(conv_id, turn, role, text)``."""
    read = messages.where("conv_id is not null and turn is not null").select("conv_id", "turn", "role", whole("text").alias("text"))
    parsed = F.when(F.col("text").startswith("{"), F.from_json("text", OBJECT, {"mode": "PERMISSIVE"}))
    read = read.withColumn("x", parsed)
    explicit = F.col("x.id").isNotNull() & F.col("x.name").isNotNull()
    told = read.where((F.col("role") == "assistant") & explicit).select(
        "conv_id", F.col("x.id").alias("call_id"), "turn", F.col("x.name").alias("name"), F.to_json("x.arguments").alias("arguments"), F.coalesce("x.depends_on", F.array().cast("array<string>")).alias("depends_on")
    )
    answered = read.where((F.col("role") == "tool") & F.col("x.call_id").isNotNull()).select(
        "conv_id", F.col("x.call_id").alias("call_id"), "turn", F.coalesce("x.content", F.lit("")).alias("content")
    )
    # the plain exchange: the user turn t is call t, and the assistant turn t + 1 its result
    asked = read.where("role = 'user'")
    named = F.concat(F.lit("t"), F.col("turn").cast("string"))
    before = F.concat(F.lit("t"), (F.col("turn") - 2).cast("string"))
    earlier = asked.select("conv_id", (F.col("turn") + 2).alias("turn"), F.lit(True).alias("_more")).distinct()
    plain = asked.join(earlier, ["conv_id", "turn"], "left").select(
        "conv_id",
        named.alias("call_id"),
        "turn",
        F.lit("reply").alias("name"),
        F.to_json(F.struct(F.col("text").alias("prompt"), "turn")).alias("arguments"),
        F.when(F.col("_more"), F.array(before)).otherwise(F.array().cast("array<string>")).alias("depends_on"),
    )
    replies = read.where((F.col("role") == "assistant") & ~F.coalesce(explicit, F.lit(False))).select(
        "conv_id", F.concat(F.lit("t"), (F.col("turn") - 1).cast("string")).alias("call_id"), "turn", F.col("text").alias("content")
    )
    return told.unionByName(plain), answered.unionByName(replies)


def _levels(calls: DataFrame) -> DataFrame:
    """``(conv_id, call_id, level, cyclic)``; one round for each step of a chain that the turns leave out of order."""
    edges = calls.select("conv_id", "call_id", F.explode(F.array_distinct("depends_on")).alias("needs"))
    known = calls.select("conv_id", F.col("call_id").alias("needs"))
    edges = cut(edges.join(known, ["conv_id", "needs"]), "edges")
    sizes = calls.groupBy("conv_id").agg((F.count("*") + F.max("turn")).alias("most"))
    level = cut(calls.select("conv_id", "call_id", F.col("turn").alias("level")).join(sizes, "conv_id"), "levels")
    while True:
        above = level.select("conv_id", F.col("call_id").alias("needs"), F.col("level").alias("under"))
        pushed = edges.join(above, ["conv_id", "needs"]).groupBy("conv_id", "call_id").agg((F.max("under") + 1).alias("least"))
        raised = pushed.join(level, ["conv_id", "call_id"]).where((F.col("least") > F.col("level")) & (F.col("level") <= F.col("most")))
        raised = cut(raised.select("conv_id", "call_id", "least"), "raised")
        if raised.isEmpty():
            return level.select("conv_id", "call_id", "level", (F.col("level") > F.col("most")).alias("cyclic"))
        level = level.join(raised, ["conv_id", "call_id"], "left")
        level = cut(level.select("conv_id", "call_id", F.greatest("level", F.coalesce("least", "level")).alias("level"), "most"), "levels")


def _valid() -> tuple[Column, Column]:
    """Types of the parsed arguments by field, and whether they suit the joined schema ``fields``."""
    kinds = F.transform_values(
        F.expr("cast(_args as map<string, variant>)"), lambda k, v: F.regexp_extract(F.schema_of_variant(v), r"^[A-Z]+", 0)
    )
    accepted = F.create_map(*[x for k, v in TYPES.items() for x in (F.lit(k), F.array(*map(F.lit, v)))])
    present = F.forall("fields", lambda f: ~f["required"] | F.array_contains(F.map_keys("_kinds"), f["field"]))
    known = F.forall(F.map_keys("_kinds"), lambda k: F.exists("fields", lambda f: f["field"] == k))
    typed = F.forall(
        "fields",
        lambda f: F.coalesce(F.array_contains(F.try_element_at(accepted, f["type"]), F.try_element_at(F.col("_kinds"), f["field"])), F.lit(True)),
    )
    return kinds, present & known & typed


def link(calls: DataFrame, results: DataFrame, schemas: DataFrame) -> DataFrame:
    """``(conv_id, call_id, level, status, message)``; ``message`` is the call and its result as canonical JSON."""
    order = F.struct("turn", "arguments", "name")
    firsts = calls.where("conv_id is not null and call_id is not null").groupBy("conv_id", "call_id")
    calls = cut(firsts.agg(F.min_by(F.struct("turn", "name", "arguments", "depends_on"), order).alias("c")).select("conv_id", "call_id", "c.*"), "calls")
    answers = results.where("conv_id is not null and call_id is not null").groupBy("conv_id", "call_id")
    answers = answers.agg(F.min(F.struct("turn", "content")).alias("r")).select("conv_id", "call_id", F.col("r.content").alias("content"))
    levels = _levels(calls)
    needed = calls.select("conv_id", "call_id", F.explode("depends_on").alias("needs"))
    absent = needed.join(calls.select("conv_id", F.col("call_id").alias("needs")), ["conv_id", "needs"], "left_anti")
    absent = absent.select("conv_id", "call_id", F.lit(True).alias("absent")).distinct()
    # the schemas are a parameter of a few rows for each tool
    fields = schemas.groupBy("name").agg(F.collect_list(F.struct("field", "type", "required")).alias("fields"))
    rows = calls.join(fields, "name", "left").join(levels, ["conv_id", "call_id"])
    rows = rows.join(absent, ["conv_id", "call_id"], "left").join(answers, ["conv_id", "call_id"], "left")
    rows = rows.withColumn("_args", F.try_parse_json("arguments"))
    rows = rows.withColumn("_object", F.coalesce(F.schema_of_variant("_args").startswith("OBJECT"), F.lit(False)))
    kinds, valid = _valid()
    rows = rows.withColumn("_kinds", F.when(F.col("_object"), kinds))
    status = (
        F.when(F.col("fields").isNull(), "no_schema")
        .when(~F.col("_object") | ~F.coalesce(valid, F.lit(False)), "bad_arguments")
        .when(F.col("cyclic"), "cycle")
        .when(F.col("absent"), "missing_dependency")
        .when(F.col("content").isNull(), "no_result")
        .otherwise("ok")
    )
    # objects inside a parsed value are written with sorted keys; a text that is no JSON stays a string
    quoted = lambda c: F.regexp_replace(F.to_json(F.array(c)), r"^\[|\]$", "")
    shown = F.when(F.col("_args").isNotNull(), F.to_json("_args")).otherwise(quoted(F.coalesce("arguments", F.lit(""))))
    message = F.concat(
        F.lit('{"arguments":'), shown, F.lit(',"id":'), quoted(F.col("call_id")), F.lit(',"name":'), quoted(F.coalesce("name", F.lit(""))),
        F.lit(',"result":'), F.when(F.col("content").isNotNull(), quoted(F.col("content"))).otherwise("null"), F.lit("}"),
    )
    return rows.select("conv_id", "call_id", "level", status.alias("status"), message.alias("message"))

"""Secret scans with corpus-wide ownership frequency, in DataFrame functions only.

Every whole text is searched for three kinds of credential (the base spans).  The hash of each
candidate's value is counted over the corpus by distinct repositories and distinct owners.  A value
that ``EXAMPLE_OWNERS`` owners or more share is a widely copied example; the others look live.
The method adds spans of kind ``reuse``: bare words elsewhere that equal a live value and overlap
no base span of their text.

Positions are code points: a text is split by the pattern, and the lengths of the parts and of the
matches between them, added up in order, are the places.

Cases: a null or empty text has no spans; null ids are kept; rows that repeat id, text and owner
get one result, which each of them carries; a null owner counts as one owner; an empty table gives
no rows; other columns are passed through by ``redact`` and not read by the rest.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hetgrid.llm.common import cut, whole

EXAMPLE_OWNERS = 3
REDACTED = "[SECRET]"

# Kind, pattern, group that is measured, its least length, and a test that every text
# with such a match passes.  For the last three a run that is too short can't hold a match further
# on, so their least lengths stand in the pattern; for ``assign`` a match that is too short still
# uses up its characters.  ``reuse`` words need a digit.
KINDS = (
    (
        "assign",
        r"""((?i)password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""",
        2,
        6,
        r"(?i)(password|passwd|secret|token|api_?key)",
    ),
    ("access", r"AKIA[A-Z0-9]{16,}", 0, 20, "AKIA"),
    ("hex", r"[0-9a-f]{24,}", 0, 24, r"[0-9a-f]{24}"),
    ("reuse", r"(?=[A-Za-z+/_=-]*[0-9])[A-Za-z0-9+/_=-]{16,}", 0, 16, r"(?=[A-Za-z+/_=-]*[0-9])[A-Za-z0-9+/_=-]{16}"),
)
BASE_KINDS = 3
PART = "rank:int,kind:string,least:int,i:int,gap:int,long:int,value:string"
SPAN = "start:int,rank:int,kind:string,end:int,live:boolean"


def _parts(text: Column, rank: int, kind: str, pattern: str, group: int, least: int, hint: str) -> Column:
    """One entry for each match, in order: length of the text before it, its own length and its value."""
    hits = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    values = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else hits
    rows = F.arrays_zip(F.split(text, pattern, -1).alias("gap"), hits.alias("hit"), values.alias("value"))
    sized = F.transform(
        rows,
        lambda r, i: F.struct(
            F.lit(rank).alias("rank"),
            F.lit(kind).alias("kind"),
            F.lit(least).alias("least"),
            i.alias("i"),
            F.length(r["gap"]).alias("gap"),
            F.length(r["hit"]).alias("long"),
            r["value"].alias("value"),
        ),
    )
    # the part behind the last match has no match beside it
    sized = F.filter(sized, lambda r: r["long"].isNotNull())
    return F.when(text.rlike(hint), sized).otherwise(F.array().cast(f"array<struct<{PART}>>"))


def _keyed(docs: DataFrame, owner: str, repository: list[str]) -> DataFrame:
    """``_mark`` tells apart rows of one ``doc_id`` that differ in text or ownership."""
    names = [F.coalesce(F.col(c).cast("string"), F.lit("")) for c in (owner, *repository)]
    return docs.select(
        F.col("doc_id").alias("_doc"),
        F.xxhash64(whole("text"), *names).alias("_mark"),
        names[0].alias("_owner"),
        F.concat_ws("\x1f", *names).alias("_repo"),
        whole("text").alias("_text"),
    )


def candidates(docs: DataFrame, owner: str, repository: list[str]) -> DataFrame:
    """``(_doc, _mark, _owner, _repo, rank, kind, start, end, value)`` of all base spans and bare words."""
    parts = F.concat(*[_parts(F.col("_text"), n, *kind) for n, kind in enumerate(KINDS)])
    rows = _keyed(docs, owner, repository).select("_doc", "_mark", "_owner", "_repo", F.inline(parts)).distinct()
    # a window group is one kind in one text
    order = Window.partitionBy("_doc", "_mark", "rank").orderBy("i")
    placed = rows.withColumn("end", F.sum(F.col("gap") + F.col("long")).over(order).cast("int"))
    kept = placed.where(F.length("value") >= F.col("least"))
    start = (F.col("end") - F.col("long")).alias("start")
    return kept.select("_doc", "_mark", "_owner", "_repo", "rank", "kind", start, "end", "value")


def ownership(spans: DataFrame, example_owners: int = EXAMPLE_OWNERS) -> DataFrame:
    """``(value, hash, n_owners, n_repositories, live)`` of each value in a base span.

    Distinct pairs are made before counting, so a value that a third of all rows share has come
    down to its owners before it is grouped alone.
    """
    base = spans.where(F.col("rank") < BASE_KINDS).withColumn("hash", F.sha2("value", 256))
    owners = base.select("hash", "_owner").distinct().groupBy("hash").agg(F.count("*").alias("n_owners"))
    repos = base.select("hash", "_repo").distinct().groupBy("hash").agg(F.count("*").alias("n_repositories"))
    return owners.join(repos, "hash").withColumn("live", F.col("n_owners") < example_owners)


def find(docs: DataFrame, owner: str = "source", repository: tuple[str, ...] = ("lang",), example_owners: int = EXAMPLE_OWNERS) -> DataFrame:
    """``(_doc, _mark, spans)`` for texts with spans, each ``(start, rank, kind, end, live)``, in order."""
    spans = cut(candidates(docs, owner, list(repository)), "candidates")
    verdicts = cut(ownership(spans, example_owners), "ownership").select("hash", "live")
    hashed = spans.withColumn("hash", F.sha2("value", 256)).join(verdicts, "hash")
    hashed = hashed.where((F.col("rank") < BASE_KINDS) | F.col("live"))
    grouped = hashed.groupBy("_doc", "_mark").agg(
        F.array_sort(F.collect_list(F.struct("start", "rank", "kind", "end", "live"))).alias("spans")
    )
    base = F.filter("spans", lambda s: s["rank"] < BASE_KINDS)
    apart = F.filter(
        "spans",
        lambda s: (s["rank"] < BASE_KINDS)
        | ~F.exists(F.col("_base"), lambda b: (b["start"] < s["end"]) & (s["start"] < b["end"])),
    )
    return grouped.withColumn("_base", base).select("_doc", "_mark", apart.alias("spans")).where(F.size("spans") > 0)


def with_spans(docs: DataFrame, owner: str = "source", repository: tuple[str, ...] = ("lang",), example_owners: int = EXAMPLE_OWNERS) -> DataFrame:
    """``(row, spans)``: every row of ``docs`` as one struct, whatever its columns are called, and its spans."""
    found = find(docs, owner, repository, example_owners)
    names = [F.coalesce(F.col(c).cast("string"), F.lit("")) for c in (owner, *repository)]
    rows = docs.select(F.struct(*docs.columns).alias("row"), F.col("doc_id").alias("_id"), F.xxhash64(whole("text"), *names).alias("_was"))
    joined = rows.join(found, F.col("_id").eqNullSafe(F.col("_doc")) & (F.col("_was") == F.col("_mark")), "left")
    return joined.select("row", F.coalesce("spans", F.array().cast(f"array<struct<{SPAN}>>")).alias("spans"))


def named(spans: Column) -> Column:
    """Spans as ``kind:start:end``, joined by commas."""
    each = F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string")))
    return F.concat_ws(",", each)


def report(docs: DataFrame, owner: str = "source", repository: tuple[str, ...] = ("lang",), example_owners: int = EXAMPLE_OWNERS) -> DataFrame:
    """Counts, span lists and verdicts for every row of ``docs``."""
    read = docs.select("doc_id", "text", *dict.fromkeys((owner, *repository)))
    rows = with_spans(read, owner, repository, example_owners)
    spans = F.col("spans")
    base = F.filter(spans, lambda s: s["rank"] < BASE_KINDS)
    ranks = F.transform(base, lambda s: s["rank"])
    counts = [(F.size(base) - F.size(F.array_remove(ranks, n))).cast("long").alias(f"n_{KINDS[n][0]}") for n in range(BASE_KINDS)]
    return rows.select(
        F.col("row.doc_id").alias("doc_id"),
        *counts,
        F.sha2(named(base), 256).alias("base_sha256"),
        named(spans).alias("spans"),
        F.size(F.filter(spans, lambda s: s["live"])).cast("long").alias("n_live"),
        F.size(F.filter(spans, lambda s: ~s["live"])).cast("long").alias("n_example"),
    )


def redact(docs: DataFrame, owner: str = "source", repository: tuple[str, ...] = ("lang",), example_owners: int = EXAMPLE_OWNERS) -> DataFrame:
    """``docs`` with every live-looking credential replaced; widely copied examples stay.

    ``n_chars``, where there is such a column, is the new length of a text that changed.
    """
    rows = with_spans(docs, owner, repository, example_owners)
    live, old = F.filter("spans", lambda s: s["live"]), F.col("row.text")
    done = F.aggregate(
        live,
        F.struct(F.lit(0).alias("at"), F.lit("").alias("out")),
        lambda acc, s: F.struct(
            F.greatest(acc["at"], s["end"]).alias("at"),
            # spans of different kinds may overlap: only what lies past the last one is new
            F.when(s["start"] >= acc["at"], F.concat(acc["out"], old.substr(acc["at"] + 1, s["start"] - acc["at"]), F.lit(REDACTED)))
            .otherwise(acc["out"])
            .alias("out"),
        ),
        lambda acc: F.concat(acc["out"], old.substr(acc["at"] + 1, F.length(old))),
    )
    changed = F.size(live) > 0
    new = {"text": F.when(changed, done).otherwise(old)}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.when(changed, F.length(done).cast("long")).otherwise(F.col("row.n_chars"))
    return rows.select(*[new.get(c, F.col("row")[c]).alias(c) for c in docs.columns])

"""Corpus pipeline: toxicity, line dedup, MinHash near-dedup, secret scans, packing.

Every stage works on all that its predecessor kept; its result is written as Parquet and read back
as the next stage's documents.

- ``toxicity`` drops the documents that the classifier predicts to be toxic.
- ``line_dedup`` drops lines that repeat another line of the corpus, and documents without any
  line left by that.
- ``near_dedup`` keeps one document of each group of near-duplicates (five-word shingles, 0.8).
- ``secrets`` replaces live-looking credentials; no document goes.
- ``packing`` returns the packed pieces.
"""

from __future__ import annotations

from hetgrid import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from hetgrid.llm import line_dedup, near_dedup, packing, secrets, toxicity
from hetgrid.llm.common import cut, release, table, written


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    judged = toxicity.classify(docs, table(spark, sf_dir, "labels"))
    return judged.where("predicted = 0").select("row.*")


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return line_dedup.drop_repeated_lines(docs)


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    kept = near_dedup.near_duplicates(docs).where("kept and doc_id is not null").select("doc_id").distinct()
    return docs.join(kept.hint("merge"), "doc_id", "left_semi").unionByName(docs.where("doc_id is null")).select(*docs.columns)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secrets.redact(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_lines),
    ("near_dedup", keep_one_of_each_group),
    ("secrets", redact_secrets),
    ("packing", pack),
]

#: A trained classifier and a tokenizer are no SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; every stage but the last is written and read back.

    A stage's intermediate tables are deleted once its result is written.
    """
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        before = len(written())
        docs = cut(stage(spark, docs, sf_dir), name)
        release(spark, before, keep=(written()[-1],))
    return STAGES[-1][1](spark, docs, sf_dir)

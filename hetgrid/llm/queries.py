"""Queries of the corpus operators, by name, and the SQL that checks them."""

from __future__ import annotations

import corpus_pipeline
from hetgrid import _tokenizer_assets
from pyspark.sql import functions as F

from hetgrid.llm import licenses, line_dedup, multi_index, near_dedup, packing, piece_sampling, quality, secrets, tool_calls, toxicity
from hetgrid.llm.common import table
from hetgrid.llm.oracles import ORACLES


def op1_line_dedup(spark, sf_dir):
    return line_dedup.judge_lines(table(spark, sf_dir, "documents")).drop("mark")


def op2_secret_scan(spark, sf_dir):
    return secrets.report(table(spark, sf_dir, "documents"))


def op3_multi_index(spark, sf_dir):
    return multi_index.search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)


def op4_packing(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


def op5_quality_rules(spark, sf_dir):
    judged = quality.judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    first = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]
    return judged.select(*first, "anomaly")


def op6_tool_call_linking(spark, sf_dir):
    calls, results = tool_calls.from_messages(table(spark, sf_dir, "conversations"))
    return tool_calls.link(calls, results, tool_calls.schema_table(spark))


def op7_license_scan(spark, sf_dir):
    return licenses.match(table(spark, sf_dir, "documents"), licenses.notices(spark))


def op8_minhash_near_dedup(spark, sf_dir):
    return near_dedup.near_duplicates(table(spark, sf_dir, "documents"), words=2)


def op9_piece_sampling(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return piece_sampling.sample_segmentations(docs, _tokenizer_assets.path("piece_bpe_32k.model"), with_ids=False)


def op10_toxicity(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return toxicity.classify(docs, table(spark, sf_dir, "labels")).drop("row")


QUERIES = {
    "op1_line_dedup": op1_line_dedup,
    "op2_secret_scan": op2_secret_scan,
    "op3_multi_index": op3_multi_index,
    "op4_packing": op4_packing,
    "op5_quality_rules": op5_quality_rules,
    "op6_tool_call_linking": op6_tool_call_linking,
    "op7_license_scan": op7_license_scan,
    "op8_minhash_near_dedup": op8_minhash_near_dedup,
    "op9_piece_sampling": op9_piece_sampling,
    "op10_toxicity": op10_toxicity,
    "pipeline": corpus_pipeline.run,
}

__all__ = ["ORACLES", "QUERIES"]

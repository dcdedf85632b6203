"""The corpus operators bound to whole tables, as (spark, sf_dir) -> DataFrame."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pdftree.llm import collision_search, exact_topk, jaccard_join, license_scan, line_dedup, packing, pii, source_mixing, token_rollup, toxicity
from pdftree.llm.common import materialise, scratch, scratch_path, table


def tokenizer_file(name: str = "byte_bpe_50k.json") -> str:
    from pdftree import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_cost_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents", "doc_id", "text"), tokenizer_file())


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity_query(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "labels", "doc_id", "toxic"))


def op3_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.jaccard_components(table(spark, sf_dir, "documents", "doc_id", "text"))


def op4_token_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "source", "lang")
    with scratch(spark):
        rollup = token_rollup.rollup_of(docs, scratch_path(spark, "rollup"), {"byte_bpe_50k": tokenizer_file(), "words-1": None})
        return materialise(rollup, "totals", keep=True)


def token_rollup_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The half of the rollup that SQL can count."""
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "source", "lang")
    with scratch(spark):
        return materialise(token_rollup.rollup_of(docs, scratch_path(spark, "rollup"), {"words-1": None}), "totals", keep=True)


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.line_dedup_query(table(spark, sf_dir, "documents", "doc_id", "text"))


def op6_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source_mixing.mixing_query(table(spark, sf_dir, "documents", "doc_id", "text", "source", "lang"))


def op7_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.license_query(table(spark, sf_dir, "documents", "doc_id", "text"))


def op8_collision_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = table(spark, sf_dir, "embeddings", "vec_id", "embedding")
    with scratch(spark):
        return materialise(collision_search.nearest(v, v.filter("vec_id % 20 = 0")), "nearest", keep=True)


def op10_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = table(spark, sf_dir, "embeddings", "vec_id", "embedding")
    with scratch(spark):
        return materialise(exact_topk.exact_top_k(v, v.filter("vec_id % 50 = 0")), "top", keep=True)


def op9_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find_personal_data(table(spark, sf_dir, "documents", "doc_id", "text"))


QUERIES = {f.__name__: f for f in (op1_cost_packing, op2_toxicity, op3_ngram_jaccard, op4_token_rollup, op5_line_dedup, op6_source_mixing, op7_license_scan, op8_collision_search, op9_personal_data, op10_exact_topk, token_rollup_words)}

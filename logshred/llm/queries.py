"""Driver queries of the operators: each applies one operator to its whole table and derives the asked columns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, language, line_dedup, lm, ngram_join, oracles, pieces, pii, quality, toxicity, urls
from .common import table


def op3_sentencepiece_nbest(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return pieces.encode_documents(docs, with_ids=False).drop("text")


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return line_dedup.dedup_lines(docs).select("doc_id", F.md5(F.col("text").cast("binary")).alias("text_md5"), "n_lines", "n_removed")


def op5_toxicity_noisy_channel(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = (table(spark, sf_dir, t) for t in ("documents", "labels"))
    return toxicity.learn_and_score(docs.select("doc_id", "text"), labels).select("doc_id", "held_out", "score", "predicted")


def op6_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return ngram_join.near_duplicate_components(docs, with_links=False)


def op6_ngram_jaccard_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of op6_ngram_jaccard_join with the number of links, which that query's SQL has no column for."""
    return ngram_join.near_duplicate_components(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op7_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = decontaminate.contamination(docs, table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.array_join("item_ids", ","), 256).alias("items_sha256"), "contaminated")


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    return language.learn_and_identify(docs).select("doc_id", "held_out", "lang_pred", "score")


def op1_lm_deleted_interpolation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.score_documents(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op2_pii_contexts(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.find(table(spark, sf_dir, "documents").select("doc_id", "text"))
    count = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select("doc_id", *[count(k) for k in pii.KINDS], F.sha2(pii.joined(F.col("base")), 256).alias("base_sha256"), pii.joined(F.col("spans")).alias("spans"))


def op8_url_markov_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.filter_urls(table(spark, sf_dir, "pages").select("page_id", "url")).select("page_id", "host", "path", "rule", "verdict", "score")


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = quality.apply_rules(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return docs.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


QUERIES = {
    f.__name__: f
    for f in (
        op1_lm_deleted_interpolation,
        op2_pii_contexts,
        op3_sentencepiece_nbest,
        op4_line_dedup,
        op5_toxicity_noisy_channel,
        op6_ngram_jaccard_join,
        op6_ngram_jaccard_links,
        op7_benchmark_decontamination,
        op8_url_markov_ratio,
        op9_quality_rules,
        op10_language_id,
    )
}
ORACLES = {
    "op4_line_dedup": oracles.LINE_DEDUP,
    "op6_ngram_jaccard_join": oracles.NGRAM_JOIN,
    "op7_benchmark_decontamination": oracles.DECONTAMINATION,
    "op9_quality_rules": oracles.QUALITY,
}

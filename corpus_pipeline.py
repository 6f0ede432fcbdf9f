"""Five cleaning stages over documents. Each takes (spark, docs, sf_dir) and works on all rows that its predecessor kept.

All stages return the columns of documents (the last adds its own) and drop any other column. Repeated rows are decided
alike, texts of any length are read whole, and an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from logshred.llm import decontaminate, language, line_dedup, ngram_join, pieces
from logshred.llm.common import table, written

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose text has no language go: null, empty and letterless ones. All others, a null doc_id too, stay as they are."""
    return language.learn_and_identify(docs).where("lang_pred <> 'und'").select(*COLUMNS)


def line_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later copies of line runs of 50 words or more are cut out; rows that lose all their words go. n_chars follows.

    Rows that lose nothing stay as they are, null and empty texts among them. A null doc_id comes before all others, and
    repeated rows (same doc_id and text) are one document, of which every row stays.
    """
    out = line_dedup.dedup_lines(docs).where("n_removed = 0 or length(translate(text, ' \\t\\n\\u000b\\f\\r', '')) > 0")
    return out.withColumn("n_chars", F.when(F.col("n_removed") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*COLUMNS)


def ngram_jaccard_join(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates the document with the least doc_id stays; null and word-less texts are in no group.

    Rows are told apart by doc_id and a hash of the text, so another text of the same doc_id is decided by itself. Repeated
    rows are one document, of which every row stays; rows with a null doc_id stay.
    """
    found = ngram_join.near_duplicate_components(docs.select("doc_id", "text"), with_links=False, with_version=True)
    other = written(found.where("doc_id <> component_id").select(F.col("doc_id").alias("_doc"), F.col("version").alias("_version")).distinct(), "near-copies")
    same = (F.col("doc_id") == F.col("_doc")) & (F.xxhash64("text") == F.col("_version"))
    return docs.join(other, same, "left_anti").select(*COLUMNS)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows with a window of ten words of a benchmark item go, or all words of a shorter item in a row.

    Null, empty and word-less texts, and rows with a null doc_id without such a window, stay as they are.
    """
    return decontaminate.contamination(docs, table(spark, sf_dir, "benchmark")).where("not contaminated").select(*COLUMNS)


def sentencepiece_encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The rows with piece_ids, n_pieces, scores and nbest_sha256 of the best segmentations, ids_sha256 and decoded_ok.

    No row goes; a null or empty text has no pieces.
    """
    return pieces.encode_documents(docs.select(*COLUMNS))


STAGES = [
    ("language_id", language_id),
    ("line_dedup", line_dedup_stage),
    ("ngram_jaccard_join", ngram_jaccard_join),
    ("benchmark_decontamination", benchmark_decontamination),
    ("sentencepiece_encoding", sentencepiece_encoding),
]

#: language identification and piece lattices have no SQL form; tests hold run() against a brute-force version
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each one's rows written as Parquet in the shared folder and read again."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs

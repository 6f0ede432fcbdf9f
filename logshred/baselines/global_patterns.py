"""Global-pattern store: fixed variable classes for all blocks, one dictionary of strings, an inverted index to blocks.

A query text is looked up in the dictionary (a wildcard scans it); the index gives the blocks, which are decoded whole and
searched. Numbers stay in the entries, so a text with a digit-only word finds its blocks by the words around it alone.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.pred import UnsupportedQuery

#: fixed classes of words: integers and decimals stay in the entry, all else goes to the dictionary
NUMBER = r"^[0-9]+(\.[0-9]+)?$"


def write(lines: DataFrame, path: str) -> GlobalStore:
    """Writes dictionary, index and entries of lines (block_id, row_id, line) below path, compressed by zstd, and opens them."""
    spark, plain = lines.sparkSession, build(lines)
    coded = F.transform(F.split("line", " "), lambda w: F.when(w.rlike(NUMBER) | (w == ""), F.struct(F.lit(None).cast("long").alias("id"), w.alias("num"))).otherwise(F.struct(F.xxhash64(w).alias("id"), F.lit(None).cast("string").alias("num"))))
    for name, df in (("dictionary", plain.dictionary), ("inverted", plain.inverted), ("entries", lines.select("block_id", "row_id", coded.alias("words")))):
        df.write.mode("overwrite").option("compression", "zstd").parquet(f"{path}/{name}")
    return opened(spark, path)


def opened(spark: SparkSession, path: str) -> GlobalStore:
    """A store that was written before. Its lines are decoded from entries by the dictionary, those of the asked blocks only."""
    dictionary, inverted, entries = (spark.read.parquet(f"{path}/{name}") for name in ("dictionary", "inverted", "entries"))
    words = entries.select("block_id", "row_id", F.posexplode("words").alias("pos", "w")).select("block_id", "row_id", "pos", "w.id", "w.num")
    words = words.join(dictionary, "id", "left").select("block_id", "row_id", F.struct("pos", F.coalesce("num", "word").alias("w")).alias("w"))
    line = F.array_join(F.transform(F.array_sort(F.collect_list("w")), lambda x: x["w"]), " ").alias("line")
    return GlobalStore(words.groupBy("block_id", "row_id").agg(line), dictionary, inverted)


@dataclass
class GlobalStore:
    lines: DataFrame
    dictionary: DataFrame
    inverted: DataFrame


def build(lines: DataFrame) -> GlobalStore:
    """dictionary (id, word) and inverted index (id, block_id) of the words of lines that aren't numbers."""
    words = lines.select("block_id", F.explode_outer(F.split("line", " ")).alias("word")).where(~F.col("word").rlike(NUMBER) & (F.col("word") != ""))
    inverted = words.select(F.xxhash64("word").alias("id"), "word", "block_id").distinct()
    return GlobalStore(lines, inverted.select("id", "word").distinct(), inverted.select("id", "block_id"))


def _blocks(store: GlobalStore, word: str, anchored: Column) -> DataFrame | None:
    """Blocks of the dictionary's matches; null for a number, which the index doesn't have."""
    if word == "" or not word.strip("0123456789."):
        return None
    return store.inverted.join(store.dictionary.where(anchored).select("id"), "id", "left_semi").select("block_id").distinct()


def count(store: GlobalStore, keyword: str) -> DataFrame:
    """(value): lines that contain keyword."""
    lines, parts = store.lines, keyword.split(" ")
    for i, w in enumerate(parts):
        whole_left, whole_right = i > 0, i < len(parts) - 1
        test = F.col("word") == w if whole_left and whole_right else F.startswith("word", F.lit(w)) if whole_left else F.endswith("word", F.lit(w)) if whole_right else F.contains("word", F.lit(w))
        blocks = _blocks(store, w, test)
        if blocks is not None:
            lines = lines.join(blocks, "block_id", "left_semi")
    return lines.where(F.contains("line", F.lit(keyword))).agg(F.count("*").alias("value"))


def wildcard(store: GlobalStore, prefix: str) -> DataFrame:
    """(value): lines with a word that begins with prefix, by a scan of the dictionary."""
    blocks = _blocks(store, prefix, F.startswith("word", F.lit(prefix)))
    lines = store.lines if blocks is None else store.lines.join(blocks, "block_id", "left_semi")
    return lines.where(F.exists(F.split("line", " "), lambda w: F.startswith(w, F.lit(prefix)))).agg(F.count("*").alias("value"))


def between(*_: object) -> DataFrame:
    raise UnsupportedQuery("a global-pattern store has no range queries")

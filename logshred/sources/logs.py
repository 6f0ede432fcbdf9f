"""Text files as logs, blocks, and samples that any SQL engine can draw again."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def read_text(spark: SparkSession, path: str) -> DataFrame:
    """(file, row_id, line) of text files; row_id grows within a file and needs no global numbering."""
    raw = spark.read.text(path).select(F.col("value").alias("line"), F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_block_start").alias("start"))
    return raw.select("file", F.monotonically_increasing_id().alias("row_id"), "line")


def assign_blocks(df: DataFrame, rows: int | None = None, size: int | None = None, part: str | None = None) -> DataFrame:
    """Adds block_id: so many rows, or bytes of lines, each; by bytes within each value of part, never over all rows."""
    if rows:
        return df.withColumn("block_id", F.floor(F.col("row_id") / rows).cast("long"))
    if not size or not part:
        raise ValueError("blocks by bytes need a size and a column to count within")
    upto = F.sum(F.octet_length("line") + 1).over(Window.partitionBy(part).orderBy("row_id").rowsBetween(Window.unboundedPreceding, -1))
    return df.withColumn("block_id", F.floor(F.coalesce(upto, F.lit(0)) / size).cast("long"))


def in_sample(key: Column | str, percent: float) -> Column:
    """A sample by a hash of the key, the same in any engine: the first eight hex digits of md5, modulo 100 for whole
    percents and 10,000 for others."""
    c = F.col(key) if isinstance(key, str) else key
    number = F.conv(F.substring(F.md5(c.cast("string").cast("binary")), 1, 8), 16, 10).cast("long")
    return number % 100 < int(percent) if percent == int(percent) else number % 10000 < int(round(percent * 100))


def sample(df: DataFrame, percent: float, mode: str = "hash", key: str = "row_id", block: str = "block_id", seed: int = 7) -> DataFrame:
    """A share of rows: by hash of the key, by chance, whole blocks, or the first block only."""
    if mode == "hash":
        return df.where(in_sample(key, percent))
    if mode == "bernoulli":
        return df.sample(percent / 100, seed)
    if mode == "block":
        return df.where(in_sample(block, percent))
    if mode == "first_block":
        first = df.agg(F.min(block).alias("first"))
        return df.join(F.broadcast(first), F.col(block) == F.col("first")).drop("first").where(in_sample(key, percent))
    raise ValueError(mode)

"""Helpers of the operators: tables, sizes that steer partition counts, the fold of a document."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import durable, shared_folder, size_in_bytes, written

__all__ = ["durable", "fold", "fold_is", "parts", "shared_folder", "size_in_bytes", "table", "written"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def parts(df: DataFrame, bytes_each: int = 8 << 20, least: int = 32) -> int:
    """A count of hash partitions that follows the input without a bound, so that each stays of the given size."""
    return max(least, size_in_bytes(df) // bytes_each)


def fold(doc_id: str | Column = "doc_id") -> Column:
    """crc32 of doc_id as text, modulo 5; null for a null doc_id."""
    c = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return F.crc32(c.cast("string")) % 5


def fold_is(value: int, doc_id: str | Column = "doc_id") -> Column:
    """True where the fold is value; a null doc_id belongs to no fold."""
    return F.coalesce(fold(doc_id) == value, F.lit(False))

"""Indexed bitmaps: by block and bucket of 32,768 rows, a bitmap of hits with the positions that are set."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def shuffle8(mask: Column) -> Column:
    """Positions 0 to 7, read from the highest bit: those set come first in order, then the others."""
    bit = lambda i: F.getbit(mask.cast("long"), 7 - i) == 1
    every = F.sequence(F.lit(0), F.lit(7))
    return F.concat(F.filter(every, bit), F.filter(every, lambda i: ~bit(i)))


def build(hits: DataFrame, block: str = "block_id", row: str = "row_id", positions: bool = True) -> DataFrame:
    """(block, bucket, bits, n[, positions]) of the rows that are hits; rows are numbered from 0."""
    at = F.col(row) + 1
    aggs = [F.bitmap_construct_agg(F.bitmap_bit_position(at)).alias("bits"), F.count("*").alias("n")]
    if positions:
        aggs.append(F.sort_array(F.collect_list(row)).alias("positions"))
    return hits.groupBy(block, F.bitmap_bucket_number(at).alias("bucket")).agg(*aggs)


def _merged(a: DataFrame, b: DataFrame, how: str, agg, keys: list[str]) -> DataFrame:
    both = a.select(*keys, "bits").unionByName(b.select(*keys, "bits"))
    out = both.groupBy(*keys).agg(agg("bits").alias("bits"), F.count("*").alias("_of"))
    out = out.where("_of = 2") if how == "and" else out
    return out.select(*keys, "bits", F.bitmap_count("bits").alias("n"))


def and_(a: DataFrame, b: DataFrame, keys: tuple[str, ...] = ("block_id", "bucket")) -> DataFrame:
    """Hits of both; a bucket that one side lacks is empty."""
    return _merged(a, b, "and", F.bitmap_and_agg, list(keys)).where("n > 0")


def or_(a: DataFrame, b: DataFrame, keys: tuple[str, ...] = ("block_id", "bucket")) -> DataFrame:
    return _merged(a, b, "or", F.bitmap_or_agg, list(keys))


def not_(a: DataFrame, rows: DataFrame, block: str = "block_id", row: str = "row_id") -> DataFrame:
    """Rows of `rows` that a hasn't set."""
    at = F.col(row) + 1
    keyed = rows.withColumns({"bucket": F.bitmap_bucket_number(at), "_p": F.bitmap_bit_position(at)})
    joined = keyed.join(a.select(block, "bucket", "bits"), [block, "bucket"], "left")
    return joined.where(F.col("bits").isNull() | ~is_set(F.col("bits"), F.col("_p"))).drop("bucket", "_p", "bits")


def is_set(bits: Column, position: Column) -> Column:
    """Whether a bitmap has a position; bytes hold their lowest position in the lowest bit."""
    byte = F.conv(F.hex(F.substring(bits, (position / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    return F.getbit(byte.cast("long"), (position % 8).cast("int")) == 1


def apply(bitmaps: DataFrame, units: DataFrame, block: str = "block_id", row: str = "row_id") -> DataFrame:
    """The rows of units that are set: blocks without hits are never joined."""
    at = F.col(row) + 1
    keyed = units.withColumns({"bucket": F.bitmap_bucket_number(at), "_p": F.bitmap_bit_position(at)})
    return keyed.join(bitmaps.select(block, "bucket", "bits"), [block, "bucket"]).where(is_set(F.col("bits"), F.col("_p"))).drop("bucket", "_p", "bits")

"""Local-pattern store: structures mined in each block by itself, units as strings, counts only.

Patterns also cut where letters and digits meet if one side is constant in the block. Slots aren't comparable between
blocks, so there is no designated fragment, no range and no aggregate but count.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import sketch, spec
from ..plans import prune
from ..plans.pred import UnsupportedQuery

CUT = r"(?<=[A-Za-z])(?=[0-9])|(?<=[0-9])(?=[A-Za-z])"


def build(values: DataFrame) -> DataFrame:
    """values (block_id, row_id, var, value) with sketch and frags, each block's own patterns."""
    return values.withColumns({"sketch": sketch.nau_seq("value"), "frags": sketch.fragments("value")})


def patterns(values: DataFrame) -> DataFrame:
    """(block_id, var, sketch, n, n_boundaries, n_nau): each block's patterns, their boundaries and how many are NAU.

    A slot has one more boundary where all its values change once between letters and digits and one of the two parts is
    the same in the whole block.
    """
    built = build(values)
    slots = built.where("frags is not null").select("block_id", "var", "sketch", F.posexplode_outer("frags").alias("slot", "f"))
    parts = slots.withColumn("p", F.split("f", CUT))
    cut = parts.groupBy("block_id", "var", "sketch", "slot").agg(
        ((F.min(F.size("p")) == 2) & (F.max(F.size("p")) == 2) & (F.count("*") > 1) & (F.min("f") != F.max("f")) & ((F.min(F.get("p", F.lit(0))) == F.max(F.get("p", F.lit(0)))) | (F.min(F.get("p", F.lit(1))) == F.max(F.get("p", F.lit(1)))))).cast("long").alias("cut")
    )
    more = cut.groupBy("block_id", "var", "sketch").agg(F.sum("cut").alias("cuts"))
    n = built.groupBy("block_id", "var", "sketch").agg(F.count("*").alias("n"))
    return n.join(more, ["block_id", "var", "sketch"]).select("block_id", "var", "sketch", "n", (F.length("sketch") + F.col("cuts")).cast("long").alias("n_boundaries"), F.length("sketch").cast("long").alias("n_nau"))


_UNIT = ("block_id", "var", "sketch", "slot")


def _specs(built: DataFrame) -> DataFrame:
    return spec.extract(built.where("frags is not null").select("block_id", "var", "sketch", F.posexplode_outer("frags").alias("slot", "fragment")), _UNIT)


def write(values: DataFrame, path: str) -> None:
    """Writes the units of values, as strings by block and structure, and their specifications below path, by zstd."""
    built = build(values)
    built.select("block_id", "row_id", "var", "sketch", "frags").sortWithinPartitions("block_id", "var", "sketch").write.mode("overwrite").option("compression", "zstd").parquet(f"{path}/units")
    _specs(built).write.mode("overwrite").option("compression", "zstd").parquet(f"{path}/spec")


def _parts(keyword: str) -> list[str]:
    return re.split("[^0-9A-Za-z]", keyword)


def _counted(built: DataFrame, specs: DataFrame, keyword: str) -> DataFrame:
    nau = re.sub("[0-9A-Za-z]", "", keyword)
    if nau:
        built = built.where(F.contains("sketch", F.lit(nau)))
    # each part must be possible in some fragment of the block's pattern: the first as a suffix, inner ones whole, the last as a prefix
    parts = _parts(keyword)
    kinds = ["infix"] if len(parts) == 1 else ["suffix", *["point"] * (len(parts) - 2), "prefix"]
    fits = [F.bool_or(prune.could_hit(kind, part)).alias(f"f{i}") for i, (kind, part) in enumerate(zip(kinds, parts))]
    blocks = specs.groupBy("block_id", "var", "sketch").agg(*fits).where(" and ".join(f"f{i}" for i in range(len(fits)))).select("block_id", "var", "sketch")
    return built.join(blocks, ["block_id", "var", "sketch"], "left_semi").where(F.contains("value", F.lit(keyword))).agg(F.count("*").alias("value"))


def count(values: DataFrame, keyword: str) -> DataFrame:
    """(value): values that contain keyword, blocks without a fitting pattern left out.

    keyword's NAU characters must be a piece of the block's structure; its parts must fit the specifications of the
    fragments of that structure.
    """
    built = build(values)
    return _counted(built, _specs(built), keyword)


def stored_count(spark: SparkSession, path: str, keyword: str) -> DataFrame:
    """count() on a store that was written; units of blocks that can't hold the keyword are not put together."""
    units = spark.read.parquet(f"{path}/units").withColumn("value", sketch.interleave("frags", "sketch"))
    return _counted(units, spark.read.parquet(f"{path}/spec"), keyword)


def aggregate(*_: object) -> DataFrame:
    raise UnsupportedQuery("a local-pattern store has counts only: fragments of different blocks don't correspond")


between = aggregate

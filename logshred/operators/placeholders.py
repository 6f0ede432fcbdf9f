"""Order of values with backup structures: numbers by rank and arrival, held as negative placeholders in main units."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

UNIT = ("block_id", "var")


def assign_numbers(matched: DataFrame, unit: tuple[str, ...] = UNIT) -> DataFrame:
    """matched with number: 1, 2, … over a unit's backup values, first by rank, then by arrival; null for main values."""
    order = Window.partitionBy(*unit).orderBy("rank", "row_id")
    backups = matched.where("rank > 0").withColumn("number", F.row_number().over(order).cast("long"))
    return matched.where("rank = 0").withColumn("number", F.lit(None).cast("long")).unionByName(backups)


def pack(matched: DataFrame, slot: int = 0, unit: tuple[str, ...] = UNIT) -> DataFrame:
    """(…unit, order, seq): the main unit's order vector, -number where a backup holds the row and the row's place else.

    With seq the row numbers of a unit in order, it is what the main unit needs to keep about backups.
    """
    numbered = assign_numbers(matched, unit)
    entry = F.struct("row_id", F.when(F.col("rank") == 0, F.get("frags", F.lit(slot)).try_cast("long")).otherwise(-F.col("number")).alias("v"))
    return numbered.groupBy(*unit).agg(F.transform(F.array_sort(F.collect_list(entry)), lambda x: x["v"]).alias("packed"), F.sort_array(F.collect_list("row_id")).alias("seq"))


def restore(packed: DataFrame, backups: DataFrame, unit: tuple[str, ...] = UNIT) -> DataFrame:
    """(…unit, row_id, rank, value) of backup values from the placeholders: -v is the number given at ingestion."""
    slots = packed.select(*unit, F.explode(F.arrays_zip("packed", "seq")).alias("x")).select(*unit, (-F.col("x.packed")).alias("number"), F.col("x.seq").alias("row_id")).where("number > 0")
    order = Window.partitionBy(*unit).orderBy("rank", "arrival")
    numbered = backups.withColumn("number", F.row_number().over(order).cast("long"))
    return numbered.join(slots, [*unit, "number"]).select(*unit, "row_id", "rank", "value")

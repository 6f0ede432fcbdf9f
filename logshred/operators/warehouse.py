"""The warehouse of structures a variable takes: learned from a sample, looked up for every value."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import sketch

#: a warehouse is bounded by variables x structures; this many are broadcast at most
BROADCAST_ROWS = 200_000


def build(values: DataFrame, by: tuple[str, ...] = ("var",), min_support: int = 1, max_sketches: int | None = None, version: int = 0) -> DataFrame:
    """(…by, sketch, fp, rank, n_sample, n_frag, version): rank 0 is the most frequent structure, the others back it up.

    Ties go to the lesser structure. One shuffle of partial counts; windows run over distinct structures only.
    """
    counted = values.where("value is not null").groupBy(*by, sketch.nau_seq("value").alias("sketch")).agg(F.count("*").alias("n_sample"))
    return ranked(counted, by, min_support, max_sketches, version)


def ranked(counted: DataFrame, by: tuple[str, ...] = ("var",), min_support: int = 1, max_sketches: int | None = None, version: int = 0) -> DataFrame:
    """The warehouse of counted structures (…by, sketch, n_sample)."""
    counted = counted.where(F.col("n_sample") >= min_support)
    rank = F.row_number().over(Window.partitionBy(*by).orderBy(F.desc("n_sample"), "sketch")) - 1
    out = counted.withColumn("rank", rank)
    if max_sketches:
        out = out.where(F.col("rank") < max_sketches)
    return out.select(*by, "sketch", sketch.fingerprint("sketch").alias("fp"), "rank", "n_sample", (F.length("sketch") + 1).alias("n_frag"), F.lit(version).alias("version"))


def main_sketch(warehouse: DataFrame) -> DataFrame:
    return warehouse.where("rank = 0")


def merge(old: DataFrame, new: DataFrame, by: tuple[str, ...] = ("var",), version: int = 1) -> DataFrame:
    """old with the structures that only new has behind it; ranks in use never move."""
    last = old.groupBy(*by).agg((F.max("rank") + 1).alias("_next"))
    fresh = new.join(old.select(*by, "sketch"), [*by, "sketch"], "left_anti").join(last, list(by), "left")
    order = F.row_number().over(Window.partitionBy(*by).orderBy(F.desc("n_sample"), "sketch")) - 1
    fresh = fresh.withColumn("rank", F.coalesce("_next", F.lit(0)) + order).withColumn("version", F.lit(version))
    return old.unionByName(fresh.select(*old.columns))


def match(values: DataFrame, warehouse: DataFrame, by: tuple[str, ...] = ("var",)) -> DataFrame:
    """values with sketch, rank (null for a miss) and frags.

    An equi-join on the fingerprint, checked by the structure itself. The warehouse is small by construction and sent to
    all tasks as a hash table where its size has been checked; a larger one is joined by shuffle.
    """
    table = warehouse.select(*by, "fp", F.col("sketch").alias("_sketch"), "rank")
    if table.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        table = F.broadcast(table)
    keyed = values.withColumn("sketch", sketch.nau_seq("value")).withColumn("fp", sketch.fingerprint("sketch"))
    out = keyed.join(table, [*by, "fp"], "left").withColumn("rank", F.when(F.col("_sketch") == F.col("sketch"), F.col("rank")))
    return out.drop("_sketch").withColumn("frags", F.when(F.col("rank").isNotNull(), sketch.fragments("value")))


def long_fragments(matched: DataFrame) -> DataFrame:
    """One row (…, rank, slot, fragment) for each fragment of each matched value."""
    keep = [c for c in matched.columns if c not in ("frags", "value", "sketch", "fp")]
    return matched.where("rank is not null").select(*keep, F.posexplode_outer("frags").alias("slot", "fragment"))


def outliers(matched: DataFrame) -> DataFrame:
    """(block_id, row_id) of entries of which any value has no known structure."""
    return matched.where("rank is null").select("block_id", "row_id").distinct()


def positions(values: DataFrame) -> DataFrame:
    """values with pos, the (offset, length) of each fragment within its value."""
    frags = sketch.fragments("value")
    ends = F.transform(frags, lambda f, i: F.aggregate(F.slice(frags, 1, i + 1), F.lit(0), lambda a, x: a + F.length(x) + 1))
    return values.withColumn("pos", F.zip_with(frags, ends, lambda f, e: F.struct((e - 1 - F.length(f)).alias("off"), F.length(f).alias("len"))))


def batched(positions_of_unit: DataFrame, by: tuple[str, ...], order: str = "row_id", per_batch: int = 7, line_bytes: int = 64) -> DataFrame:
    """(…by, n, n_batches, bytes): pairs of a unit packed per_batch to a cache line until its specification is known."""
    n = F.count("*")
    return positions_of_unit.groupBy(*by).agg(n.alias("n"), F.ceil(n / F.lit(per_batch)).cast("long").alias("n_batches"), (F.ceil(n / F.lit(per_batch)) * line_bytes).cast("long").alias("bytes"))

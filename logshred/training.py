"""When to learn structures again: miss rates by block, and a loop whose jobs grow with retrainings, not with blocks."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import sketch
from .operators import warehouse as W
from .session import written
from .sources import logs


def miss_rates(values: DataFrame, warehouse: DataFrame) -> DataFrame:
    """(block_id, n, n_miss): values of a block, and those without a known structure."""
    known = warehouse.select("sketch").distinct().withColumn("_known", F.lit(True))
    joined = values.withColumn("sketch", sketch.nau_seq("value")).join(F.broadcast(known), "sketch", "left")
    return joined.groupBy("block_id").agg(F.count("*").alias("n"), F.count_if(F.col("_known").isNull()).alias("n_miss"))


def simulate(values: DataFrame, percent: float = 1, threshold_percent: int = 5, key: str = "row_id") -> DataFrame:
    """(block_id, n, n_miss, n_sketches, retrained) of blocks in order.

    The first warehouse comes from a sample of the first block. A block that misses more than the threshold retrains on a
    sample of all blocks so far, for the blocks to come. Values are read once, into counts by block and structure; each
    version of the warehouse is one job on these, which finds the next block that misses too much.
    """
    spark: SparkSession = values.sparkSession
    counts = values.where("value is not null").groupBy("block_id", sketch.nau_seq("value").alias("sketch")).agg(F.count("*").alias("n"), F.bool_or(logs.in_sample(key, percent)).alias("sampled"))
    counts = written(counts, "training-counts")
    first, last = counts.agg(F.min("block_id"), F.max("block_id")).first()
    if first is None:
        return spark.createDataFrame([], "block_id long, n long, n_miss long, n_sketches long, retrained boolean")
    # a warehouse is bounded by the structures of one variable
    learned = lambda upto: {r[0] for r in counts.where(F.col("sampled") & (F.col("block_id") <= upto)).select("sketch").distinct().toLocalIterator()}
    known, start, parts = learned(first), first, []
    while True:
        rates = counts.where(F.col("block_id") >= start).groupBy("block_id").agg(F.sum("n").alias("n"), F.sum(F.when(~F.col("sketch").isin(*known) if known else F.lit(True), F.col("n")).otherwise(0)).alias("n_miss"))
        bad = rates.where(F.col("n_miss") * 100 > F.col("n") * threshold_percent).agg(F.min("block_id")).first()[0]
        parts.append(rates.where(F.col("block_id") <= (last if bad is None else bad)).select("block_id", "n", "n_miss", F.lit(len(known)).cast("long").alias("n_sketches"), F.coalesce(F.col("block_id") == F.lit(bad), F.lit(False)).alias("retrained")))
        if bad is None or bad == last:
            return reduce(DataFrame.unionByName, parts)
        known, start = known | learned(bad), bad + 1


def versions(trace: DataFrame) -> DataFrame:
    """(version, valid_from) of the warehouses of a trace: version 0 from the first block on, then one behind each retraining."""
    first = trace.agg(F.min("block_id").alias("valid_from"))
    later = trace.where("retrained").select((F.col("block_id") + 1).alias("valid_from"))
    both = first.unionByName(later)
    return both.select((F.row_number().over(Window.orderBy("valid_from")) - 1).alias("version"), "valid_from")  # a row a retraining


def sweep(values: DataFrame, percents: list[float], key: str = "row_id") -> DataFrame:
    """(percent, n_sketches, n, n_miss): structures found by samples of different sizes, and what they miss of all values."""
    shaped = values.withColumn("sketch", sketch.nau_seq("value"))
    flags = [F.max(logs.in_sample(key, p).cast("int")).alias(f"s{i}") for i, p in enumerate(percents)]
    each = shaped.groupBy("sketch").agg(F.count("*").alias("n"), *flags)
    found = F.array(*[F.struct(F.lit(float(p)).alias("percent"), F.col(f"s{i}").alias("seen")) for i, p in enumerate(percents)])
    rows = each.select("n", F.inline(found))
    return rows.groupBy("percent").agg(F.sum("seen").cast("long").alias("n_sketches"), F.sum("n").cast("long").alias("n"), F.sum(F.when(F.col("seen") == 0, F.col("n")).otherwise(0)).cast("long").alias("n_miss"))


def overhead(values: DataFrame, percent: float = 1) -> dict[str, float]:
    """Seconds of learning from a sample and of matching all values, and their ratio."""
    import time

    t = time.time()
    house = W.build(logs.sample(values, percent).withColumn("var", F.lit("v"))).persist()
    house.count()
    trained = time.time() - t
    W.match(values.withColumn("var", F.lit("v")), house).agg(F.count("rank")).collect()
    whole = time.time() - t - trained
    return {"train_s": trained, "match_s": whole, "ratio": trained / max(whole, 1e-9)}

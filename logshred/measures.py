"""Costs: compression, speed, latency, boundaries, numeric shares."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .baselines import local_patterns
from .functions import spec


def stored_bytes(spark: SparkSession, path: str) -> int:
    """Bytes of all files below a path, in whatever file system it is."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    return int(where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(where).getLength())


def raw_bytes(lines: DataFrame) -> int:
    return int(lines.agg(F.sum(F.octet_length("line") + 1)).first()[0] or 0)


def compression_ratio(lines: DataFrame, path: str) -> float:
    """Raw bytes of lines, a line feed each, to stored bytes."""
    return raw_bytes(lines) / max(1, stored_bytes(lines.sparkSession, path))


def relative_to_best(figures: DataFrame, by: str = "log", value: str = "ratio", name: str = "of_best", least: bool = False) -> DataFrame:
    """figures with each value as a share of the best of its log: the greatest, or the least where less is better."""
    own = Window.partitionBy(by)
    return figures.withColumn(name, F.min(value).over(own) / F.col(value) if least else F.col(value) / F.max(value).over(own))


def mean_speed_up(figures: DataFrame, of: str, by: str = "log") -> DataFrame:
    """(system, speed_up, least, most): how much faster `of` is than each system; ratios are taken by log, then averaged."""
    own = figures.where(F.col("system") == of).select(by, F.col("seconds").alias("_own"))
    ratio = F.col("seconds") / F.col("_own")
    return figures.join(own, by).groupBy("system").agg(F.avg(ratio).alias("speed_up"), F.min(ratio).alias("least"), F.max(ratio).alias("most"))


def seconds(f: Callable[[], object], repeat: int = 1) -> float:
    """Mean wall time of f."""
    t = time.perf_counter()
    for _ in range(repeat):
        f()
    return (time.perf_counter() - t) / repeat


def nau_boundary_rate(values: DataFrame) -> DataFrame:
    """(var, n_patterns, n_boundaries, n_nau): boundaries of local patterns, and how many are NAU characters."""
    p = local_patterns.patterns(values)
    return p.groupBy("var").agg(F.count("*").alias("n_patterns"), F.sum("n_boundaries").cast("long").alias("n_boundaries"), F.sum("n_nau").cast("long").alias("n_nau"))


def numeric_unit_share(long: DataFrame, by: tuple[str, ...] = ("block_id", "var", "rank", "slot")) -> DataFrame:
    """(n_units, n_numeric, bytes, numeric_bytes) of units that aren't constant: digits alone against all."""
    units = long.groupBy(*by).agg(F.min("fragment").alias("lo"), F.max("fragment").alias("hi"), F.bit_or(spec.type_mask("fragment")).alias("m"), F.min(F.length("fragment")).alias("least"), F.sum(F.length("fragment")).alias("b")).where("lo <> hi")
    numeric = (F.col("m") == 1) & (F.col("least") >= 1)
    return units.agg(F.count("*").alias("n_units"), F.count_if(numeric).alias("n_numeric"), F.sum("b").cast("long").alias("bytes"), F.coalesce(F.sum(F.when(numeric, F.col("b"))), F.lit(0)).cast("long").alias("numeric_bytes"))

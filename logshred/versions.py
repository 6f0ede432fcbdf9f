"""A log whose structures are learned anew while it comes in: one store a version of the catalog, asked as one."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .plans import query as Q
from .plans.query import LogQuery
from .sources import logs, store
from .sources.store import Catalog


def ingest(lines: DataFrame, texts: list[str], path: str, percent: float = 1, threshold_percent: int = 5) -> list[tuple[int, Catalog]]:
    """[(valid from this block, catalog)]: versions of the catalog, each with a store of the blocks that it was used for.

    The first is learned on a sample of the first block. A block of which more lines than the threshold have no known
    structure ends a version: the next one has the structures in use, at their ranks, and behind them those of a sample of
    all blocks so far. Two jobs find a version's end and write its blocks; nothing is done block by block.
    """
    first, last = lines.agg(F.min("block_id"), F.max("block_id")).first()
    if first is None:
        return []
    sampled = logs.sample(lines, percent)
    catalog, start, out = store.learn(sampled.where(F.col("block_id") == first), texts), first, []
    while True:
        missed = store.shred(lines.where(F.col("block_id") >= start), catalog).groupBy("block_id").agg(F.count("*").alias("n"), F.count_if(~F.col("ok")).alias("n_miss"))
        bad = missed.where(F.col("n_miss") * 100 > F.col("n") * threshold_percent).agg(F.min("block_id")).first()[0]
        upto = last if bad is None else bad
        out.append((start, store.write(lines.where(F.col("block_id").between(start, upto)), catalog, f"{path}/version={len(out)}")))
        if upto == last:
            return out
        catalog, start = store.grown(catalog, sampled.where(F.col("block_id") <= bad)), bad + 1


def as_of(versions: list[tuple[int, Catalog]], block: int) -> Catalog:
    """The catalog that a block was written with."""
    return [c for start, c in versions if start <= block][-1]


def hits(spark: SparkSession, versions: list[tuple[int, Catalog]], query: LogQuery) -> DataFrame:
    return reduce(DataFrame.unionByName, [Q.hits(spark, c, query) for _, c in versions])


def run(spark: SparkSession, versions: list[tuple[int, Catalog]], query: LogQuery) -> DataFrame:
    """plans.query.run over all versions."""
    return Q.finish(hits(spark, versions, query), query)


def reconstruct(spark: SparkSession, versions: list[tuple[int, Catalog]]) -> DataFrame:
    return reduce(DataFrame.unionByName, [store.reconstruct(spark, c) for _, c in versions])

"""Predicates evaluated to indexed bitmaps, one a condition, which are merged before any target unit is read."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import ibitmap
from ..sources.store import Catalog
from .pred import All, Any, Not, Pred
from .query import AGGREGATES, LogQuery, hits


def bitmap(spark: SparkSession, catalog: Catalog, pred: Pred) -> DataFrame:
    """(block_id, bucket, bits, n) of the lines that a predicate picks; each leaf is a query of its own."""
    if isinstance(pred, All):
        return reduce(ibitmap.and_, (bitmap(spark, catalog, p) for p in pred.parts))
    if isinstance(pred, Any):
        return reduce(ibitmap.or_, (bitmap(spark, catalog, p) for p in pred.parts))
    if isinstance(pred, Not):
        every = hits(spark, catalog, LogQuery()).select("block_id", "row_id")
        return ibitmap.build(ibitmap.not_(bitmap(spark, catalog, pred.part), every), positions=False)
    return ibitmap.build(hits(spark, catalog, LogQuery("count", pred)).select("block_id", "row_id"), positions=False)


def run(spark: SparkSession, catalog: Catalog, query: LogQuery) -> DataFrame:
    """(value, n) like plans.query.run: a count is read from the bitmaps alone, other aggregates join the target's rows."""
    query.check()
    bits = bitmap(spark, catalog, query.where)
    if query.agg == "count":
        n = F.coalesce(F.sum("n"), F.lit(0)).cast("long")
        return bits.agg(n.alias("value"), n.alias("n"))
    rows = ibitmap.apply(bits, hits(spark, catalog, LogQuery(query.agg, None, query.target)))
    return rows.agg(AGGREGATES[query.agg]("x").cast("long").alias("value"), F.count("*").alias("n"))


def density(spark: SparkSession, catalog: Catalog, pred: Pred) -> DataFrame:
    """(n_hits, n_rows): how densely a predicate sets its bitmaps."""
    total = hits(spark, catalog, LogQuery()).agg(F.count("*").alias("n_rows"))
    return bitmap(spark, catalog, pred).agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("n_hits")).join(F.broadcast(total))

"""Aggregated analysis on a store: locate, filter units, scan the rest, finish.

Each template is one scan with its predicate as a column expression; outliers are searched as text; partial aggregates are
united. Constant units are answered from specifications.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import sketch
from ..operators import templates as T
from ..sources import store
from ..sources.store import Catalog
from . import prune
from .pred import All, Kw, Pred, Regex, UnsupportedQuery, on_lines, on_template

AGGREGATES = {"sum": F.sum, "min": F.min, "max": F.max}


@dataclass(frozen=True)
class LogQuery:
    """count of lines, or sum, min or max of a numeric fragment (var, slot) of the lines that a predicate picks.

    mode grep offers counts under keywords only; designated all else. group_by is a variable, day, template or rank of
    the target.
    """

    agg: str = "count"
    where: Pred | None = None
    target: tuple[str, int] | None = None
    group_by: str | None = None
    mode: str = "designated"
    prune: bool = True

    def check(self) -> None:
        if self.agg != "count" and (self.agg not in AGGREGATES or self.target is None):
            raise UnsupportedQuery("sum, min and max need a target fragment")
        if self.mode == "grep" and (self.agg != "count" or not _only_keywords(self.where)):
            raise UnsupportedQuery("full-text mode counts lines that contain keywords")


def _only_keywords(pred: Pred | None) -> bool:
    if pred is None or isinstance(pred, (Kw, Regex)):
        return True
    parts = getattr(pred, "parts", None) or ((pred.part,) if hasattr(pred, "part") else None)
    return parts is not None and all(map(_only_keywords, parts))


def _number(catalog: Catalog, t: int, target: tuple[str, int]) -> Column:
    var, slot = target
    units = [store.text_of(catalog, var, r, slot).try_cast("long") for r, nau in enumerate(catalog.sketches.get((t, var), [])) if slot <= len(nau)]
    return F.coalesce(*units) if units else F.lit(None).cast("long")


def _group(catalog: Catalog, t: int, by: str | None) -> Column:
    if by is None:
        return F.lit(None).cast("string")
    if by == "template":
        return F.lit(str(t))
    if by.startswith("rank:"):
        var = by[5:]
        out = F.lit(None).cast("string")
        for r, _ in enumerate(catalog.sketches.get((t, var), [])):
            out = F.when(F.col(catalog.column(var, r, 0)).isNotNull(), F.lit(str(r))).otherwise(out)
        return out
    return store.value_of(catalog, t, by) if (t, by) in catalog.sketches else F.lit(None).cast("string")


def hits(spark: SparkSession, catalog: Catalog, query: LogQuery) -> DataFrame:
    """(block_id, row_id, grp, x) of all lines picked: the group and the target's number."""
    query.check()
    out = None
    for t in catalog.templates:
        rows = store.units(spark, catalog, t.template_id)
        if query.where is not None:
            if query.prune:
                rows = prune.restrict(rows, prune.candidate_blocks(spark, catalog, query.where, t.template_id))
                if rows is None:
                    continue
            rows = rows.where(on_template(query.where, catalog, t.template_id))
        x = _number(catalog, t.template_id, query.target) if query.target else F.lit(None).cast("long")
        part = rows.select("block_id", "row_id", _group(catalog, t.template_id, query.group_by).alias("grp"), x.alias("x"))
        out = part if out is None else out.unionByName(part)
    raw = T.parse(store.outlier_lines(spark, catalog), catalog.templates)
    if query.where is not None:
        raw = raw.where(on_lines(query.where, catalog.templates))
    value = F.get(sketch.fragments(F.col("vals")[query.target[0]]), F.lit(query.target[1])).try_cast("long") if query.target else F.lit(None).cast("long")
    grp = F.col("vals")[query.group_by] if query.group_by and ":" not in query.group_by and query.group_by != "template" else F.lit(None).cast("string")
    raw = raw.select("block_id", "row_id", grp.alias("grp"), value.alias("x"))
    return raw if out is None else out.unionByName(raw)


def run(spark: SparkSession, catalog: Catalog, query: LogQuery) -> DataFrame:
    """(value, n[, grp]): one row, or one a group. n counts picked lines."""
    return finish(hits(spark, catalog, query), query)


def finish(rows: DataFrame, query: LogQuery) -> DataFrame:
    """The aggregate of picked lines."""
    value = F.count("*") if query.agg == "count" else AGGREGATES[query.agg]("x")
    aggs = [value.cast("long").alias("value"), F.count("*").alias("n")]
    return rows.groupBy("grp").agg(*aggs) if query.group_by else rows.agg(*aggs)


def sum_by_spec(spark: SparkSession, catalog: Catalog, template_id: int, var: str, slot: int = 0, rank: int = 0) -> DataFrame:
    """(value, n, n_const) sum of a whole unit: constant blocks by specification alone, the others by a scan of their rows."""
    own = store.specs(spark, catalog).where((F.col("template_id") == template_id) & (F.col("var") == var) & (F.col("rank") == rank) & (F.col("slot") == slot))
    const = own.where("is_const").select((F.col("const_val").try_cast("long") * F.col("n")).alias("v"), F.col("n"), F.lit(1).alias("c"))
    name = catalog.column(var, rank, slot)
    rest = store.units(spark, catalog, template_id).where(F.col(name).isNotNull()).join(own.where("not is_const").select("block_id"), "block_id", "left_semi")
    rest = rest.groupBy("block_id").agg(F.sum(F.col(name).try_cast("long")).alias("v"), F.count("*").alias("n")).select("v", "n", F.lit(0).alias("c"))
    return const.unionByName(rest).agg(F.sum("v").cast("long").alias("value"), F.sum("n").cast("long").alias("n"), F.sum("c").cast("long").alias("n_const"))


def both(*parts: Pred) -> Pred:
    return All(tuple(parts))

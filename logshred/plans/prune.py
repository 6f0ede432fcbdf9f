"""Which units a condition can hit, told by specifications alone.

A predicate is a tree: the blocks that a conjunction can hit are in all of its parts' blocks, those of a disjunction in
any, and a negation can hit all. Specifications of a store are few beside its rows; up to INDEXED_UNITS of them are held by
the driver, once a session, and asked without a job. Beyond, one aggregate by block answers for the whole tree.
"""

from __future__ import annotations

from collections import defaultdict
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import spec
from ..sources import store
from ..sources.store import Catalog
from .keyword import Condition
from .pred import All, Any, Frag, Kw, Not, Pred, Value, conditions

#: up to so many blocks are named in the filter of the scan; more are semi-joined
NAMED_BLOCKS = 10_000
#: specifications that the driver holds at most
INDEXED_UNITS = 200_000
_FIELDS = ("template_id", "var", "rank", "slot", "block_id", "type_mask", "max_len", "min_len", "is_const", "const_val", "min_int", "max_int")
_INDEXES: dict[tuple[str, str], dict | None] = {}


def could_hit(kind: str, text) -> Column:
    """On rows of specifications: a fragment of the unit may satisfy the predicate.

    The text's character classes must be among the unit's, its length must fit, and a constant decides at once.
    """
    if kind == "range":
        low, high, closed = text
        lowest, highest = F.col("min_int"), F.col("max_int")
        ok = F.col("max_int").isNotNull()
        ok = ok & (highest >= low if closed in ("both", "left") else highest > low) if low is not None else ok
        return ok & (lowest <= high if closed in ("both", "right") else lowest < high) if high is not None else ok
    mask, n = spec.mask_of(text), len(text)
    fits = (F.col("type_mask").bitwiseAND(mask) == mask) & (F.col("max_len") >= n)
    if kind == "point":
        fits = fits & (F.col("min_len") <= n)
    const = {"point": F.col("const_val") == text, "prefix": F.startswith("const_val", F.lit(text)), "suffix": F.endswith("const_val", F.lit(text)), "infix": F.contains("const_val", F.lit(text))}[kind]
    return fits & (~F.col("is_const") | const)


def candidate_units(specs: DataFrame, cond: Condition, template_id: int | None = None) -> DataFrame:
    own = (F.col("var") == cond.var) & (F.col("rank") == cond.rank) & (F.col("slot") == cond.slot)
    own = own & (F.col("template_id") == template_id) if template_id is not None else own
    return specs.where(own & could_hit(cond.kind, cond.text))


def index(spark: SparkSession, catalog: Catalog, most: int | None = None) -> dict | None:
    """{template_id: {(var, rank, slot): specifications}} of a store, or None where there are more than the driver holds."""
    most = INDEXED_UNITS if most is None else most
    key = (spark.sparkContext.applicationId, catalog.path, most)
    if key not in _INDEXES:
        rows = store.specs(spark, catalog).select(*_FIELDS).limit(most + 1).collect()
        found: dict = defaultdict(lambda: defaultdict(list))
        for r in rows:
            found[r["template_id"]][r["var"], r["rank"], r["slot"]].append(r)
        _INDEXES[key] = found if len(rows) <= most else None
    return _INDEXES[key]


def may_hit(unit, kind: str, text) -> bool:
    """could_hit() of one specification."""
    if kind == "range":
        low, high, closed = text
        if unit["max_int"] is None:
            return False
        above = low is None or (unit["max_int"] >= low if closed in ("both", "left") else unit["max_int"] > low)
        return above and (high is None or (unit["min_int"] <= high if closed in ("both", "right") else unit["min_int"] < high))
    mask, n = spec.mask_of(text), len(text)
    if unit["type_mask"] & mask != mask or unit["max_len"] < n or (kind == "point" and unit["min_len"] > n):
        return False
    c = unit["const_val"]
    return not unit["is_const"] or {"point": c == text, "prefix": c.startswith(text), "suffix": c.endswith(text), "infix": text in c}[kind]


def _needs(pred: Pred, catalog: Catalog, template_id: int) -> list[list[tuple[Condition, ...]]] | None:
    """Of a leaf: alternatives of conditions, for each piece that must be there; None where specifications can't tell."""
    if isinstance(pred, Kw) and not pred.ignore_case:
        return [conditions(Kw(p), catalog, template_id) for p in pred.pieces]
    return [conditions(pred, catalog, template_id)] if isinstance(pred, (Frag, Value)) else None


def _tree(pred: Pred | None, catalog: Catalog, template_id: int, leaf, both, either):
    """The predicate's value in an algebra of block sets, where None stands for all blocks."""
    if isinstance(pred, All):
        parts = [x for x in (_tree(p, catalog, template_id, leaf, both, either) for p in pred.parts) if x is not None]
        return reduce(both, parts) if parts else None
    if isinstance(pred, Any):
        parts = [_tree(p, catalog, template_id, leaf, both, either) for p in pred.parts]
        return None if any(x is None for x in parts) else reduce(either, parts)
    needs = None if pred is None or isinstance(pred, Not) else _needs(pred, catalog, template_id)
    parts = [leaf(alternatives) for alternatives in needs or [] if all(alternatives)]
    return reduce(both, parts) if parts else None


def candidate_blocks(spark: SparkSession, catalog: Catalog, pred: Pred | None, template_id: int, most: int | None = None) -> set[int] | DataFrame | None:
    """Blocks of a template that can hold a hit: a set, a DataFrame (block_id) where specifications are many, or None for all."""
    held = index(spark, catalog, most)
    if held is not None:
        units = held[template_id]
        blocks = lambda c: {u["block_id"] for u in units.get((c.var, c.rank, c.slot), ()) if may_hit(u, c.kind, c.text)}
        leaf = lambda alternatives: set().union(*(set.intersection(*map(blocks, a)) for a in alternatives))
        return _tree(pred, catalog, template_id, leaf, lambda a, b: a & b, lambda a, b: a | b)
    aggs: dict[Condition, Column] = {}

    def flag(c: Condition) -> Column:
        own = (F.col("var") == c.var) & (F.col("rank") == c.rank) & (F.col("slot") == c.slot)
        aggs.setdefault(c, F.coalesce(F.bool_or(own & could_hit(c.kind, c.text)), F.lit(False)).alias(f"c{len(aggs)}"))
        return F.col(f"c{list(aggs).index(c)}")

    leaf = lambda alternatives: reduce(lambda x, y: x | y, [reduce(lambda x, y: x & y, map(flag, a)) for a in alternatives], F.lit(False))
    test = _tree(pred, catalog, template_id, leaf, lambda a, b: a & b, lambda a, b: a | b)
    if test is None:
        return None
    own = store.specs(spark, catalog).where(F.col("template_id") == template_id)
    return (own.groupBy("block_id").agg(*aggs.values()) if aggs else own.select("block_id").distinct()).where(test).select("block_id")


def restrict(rows: DataFrame, blocks: set[int] | DataFrame | None) -> DataFrame | None:
    """rows of the given blocks, or None for no blocks: by name, so that row groups are skipped, or by semi-join if many."""
    if blocks is None:
        return rows
    if isinstance(blocks, DataFrame):
        return rows.join(blocks, "block_id", "left_semi")
    if not blocks:
        return None
    if len(blocks) > NAMED_BLOCKS:  # most blocks are wanted, or so many that a list would not help
        return rows
    return rows.where(F.col("block_id").isin(sorted(blocks)))


def explain(spark: SparkSession, catalog: Catalog, pred: Pred | None) -> DataFrame:
    """(template_id, n_blocks, n_kept, n_units, n_units_kept): what specifications leave of a store for a predicate."""
    rows = []
    for t in catalog.templates:
        kept = candidate_blocks(spark, catalog, pred, t.template_id)
        own = store.specs(spark, catalog).where(F.col("template_id") == t.template_id)
        kept_units = own if kept is None else restrict(own, kept)
        count = lambda df: df.agg(F.count_distinct("block_id"), F.count("*")).first()[:] if df is not None else (0, 0)
        (blocks, units), (blocks_kept, units_kept) = count(own), count(kept_units)
        rows.append((t.template_id, blocks, blocks_kept, units, units_kept))
    return spark.createDataFrame(rows, "template_id int, n_blocks long, n_kept long, n_units long, n_units_kept long")


def effectiveness(specs: DataFrame, queries: list[tuple[str, str, str]]) -> DataFrame:
    """(query, kind, text, n_units, n_kept): units that specifications leave to be read for a fragment predicate."""
    counts = [F.count_if(could_hit(kind, text)).alias(f"k{i}") for i, (_, kind, text) in enumerate(queries)]
    one = specs.agg(F.count("*").alias("n_units"), *counts)
    rows = F.array(*[F.struct(F.lit(q).alias("query"), F.lit(kind).alias("kind"), F.lit(text).alias("text"), F.col(f"k{i}").alias("n_kept")) for i, (q, kind, text) in enumerate(queries)])
    return one.select("n_units", F.inline(rows)).select("query", "kind", "text", "n_units", "n_kept")

"""Specifications of units: constant, character classes, lengths and integer bounds, gathered in one aggregate pass.

Every part is a commutative, associative aggregate, so partial results merge in any order.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: fixed values: bit, class
CLASSES = ((1, "0-9"), (2, "a-f"), (4, "A-F"), (8, "g-z"), (16, "G-Z"))
OTHER = 32
STATS = ("n", "min_val", "max_val", "type_mask", "max_len", "min_len", "lead_zero", "min_int", "max_int")


def type_mask(value: Column | str) -> Column:
    """Six bits for the kinds of characters in a fragment: digits, a-f, A-F, g-z, G-Z, any other."""
    c = F.col(value) if isinstance(value, str) else value
    bits = [F.when(c.rlike(f"[{chars}]"), bit).otherwise(0) for bit, chars in CLASSES]
    every = reduce(lambda a, b: a + b, bits, F.when(c.rlike("[^0-9A-Za-z]"), OTHER).otherwise(0))
    return F.when(c.rlike(r"^[0-9]+\z"), 1).otherwise(every).cast("int")  # most fragments need one test alone


def mask_of(text: str) -> int:
    """type_mask of a query text."""
    out = 0
    for ch in text:
        out |= 1 if "0" <= ch <= "9" else 2 if "a" <= ch <= "f" else 4 if "A" <= ch <= "F" else 8 if "g" <= ch <= "z" else 16 if "G" <= ch <= "Z" else OTHER
    return out


def as_int(fragment: Column) -> Column:
    """The number of a fragment of at most 18 digits, else null."""
    return F.when(fragment.rlike("^[0-9]{1,18}$"), fragment.try_cast("long"))


def stats(fragment: Column, tag: str = "") -> list[Column]:
    """The aggregates of STATS for one unit."""
    number = as_int(fragment)
    return [
        F.count(fragment).alias(f"n{tag}"),
        F.min(fragment).alias(f"min_val{tag}"),
        F.max(fragment).alias(f"max_val{tag}"),
        F.bit_or(type_mask(fragment)).alias(f"type_mask{tag}"),
        F.max(F.length(fragment)).alias(f"max_len{tag}"),
        F.min(F.length(fragment)).alias(f"min_len{tag}"),
        F.max(fragment.rlike("^0[0-9]").cast("int")).alias(f"lead_zero{tag}"),
        F.min(number).alias(f"min_int{tag}"),
        F.max(number).alias(f"max_int{tag}"),
    ]


def finish(spec: DataFrame) -> DataFrame:
    """Adds is_const, const_val, encoding and fixed_width to rows of STATS."""
    const = F.col("min_val") == F.col("max_val")
    digits = (F.col("type_mask") == 1) & (F.col("min_len") >= 1) & (F.col("max_len") <= 18)
    one_width = F.col("min_len") == F.col("max_len")
    encoding = (
        F.when(const, "const").when(digits & (F.col("lead_zero") == 0), "int").when(digits & one_width, "int_fixed").when((F.col("type_mask") == 1) & (F.col("min_len") >= 1) & (F.col("lead_zero") == 0) & (F.col("max_len") <= 38), "decimal").otherwise("str")
    )
    return spec.withColumns({"is_const": const, "const_val": F.when(const, F.col("min_val")), "encoding": encoding, "fixed_width": F.when(encoding == "int_fixed", F.col("max_len"))})


def extract(long: DataFrame, by: tuple[str, ...] = ("block_id", "template_id", "var", "rank", "slot")) -> DataFrame:
    """Specs of long rows (…, fragment): grouping keys are found at run time, as in hash or tree metadata."""
    return finish(long.groupBy(*by).agg(*stats(F.col("fragment"))))


def extract_static(matched: DataFrame, units: list[tuple[str, int, int]], block: str = "block_id", chunk: int = 8) -> DataFrame:
    """Specs of matched rows (block, var, rank, frags) for units known beforehand, without a row for each fragment.

    All units of the catalog are columns of one aggregate (in groups of chunk, to stay in generated code), laid out before
    the first value is seen; only their results become rows.
    """
    parts = []
    for at in range(0, len(units), chunk):
        aggs, some = [], units[at : at + chunk]
        for i, (var, rank, slot) in enumerate(some):
            aggs += stats(F.when((F.col("var") == var) & (F.col("rank") == rank), F.get("frags", F.lit(slot))), f"__{i}")
        wide = matched.groupBy(block).agg(*aggs)
        rows = F.array(*[F.struct(F.lit(v).alias("var"), F.lit(r).alias("rank"), F.lit(s).alias("slot"), *[F.col(f"{x}__{i}").alias(x) for x in STATS]) for i, (v, r, s) in enumerate(some)])
        parts.append(wide.select(block, F.inline(rows)).where("n > 0"))
    return finish(reduce(DataFrame.unionByName, parts))


def merge(parts: DataFrame, by: tuple[str, ...]) -> DataFrame:
    """Specs of unions of units, from their specs."""
    how = {"n": F.sum, "min_val": F.min, "max_val": F.max, "type_mask": F.bit_or, "max_len": F.max, "min_len": F.min, "lead_zero": F.max, "min_int": F.min, "max_int": F.max}
    return finish(parts.groupBy(*by).agg(*[f(x).alias(x) for x, f in how.items()]))

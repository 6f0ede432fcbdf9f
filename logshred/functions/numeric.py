"""Text predicates on integers: point, range, prefix as ranges, suffix as a remainder.

Prefixes have two exact forms. range_union lists one range for each power of ten; Parquet can skip row groups by it.
squeeze numbers a value by how many base-b digits it has and looks up, in a small table, the few compared ranges that
meet that number's span of values. A compared range may straddle two spans; it is then listed in both.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

MAX_DIGITS = 18
_BITS = {2: 1, 4: 2, 8: 3}


def compared_ranges(prefix: str, max_digits: int = MAX_DIGITS) -> list[tuple[int, int]]:
    """Half-open ranges of the non-negative integers of at most max_digits digits whose decimal text begins with prefix."""
    if not prefix.isdigit() or not prefix.isascii():
        return []
    if prefix[0] == "0":
        return [(0, 1)] if prefix == "0" else []
    p = int(prefix)
    return [(p * 10**j, (p + 1) * 10**j) for j in range(max_digits - len(prefix) + 1)]


def slot_span(m: int, b: int) -> tuple[int, int]:
    """The values that have m digits in base b; 0 alone has none."""
    return (0, 1) if m == 0 else (b ** (m - 1), b**m)


def slots(b: int, max_digits: int = MAX_DIGITS) -> int:
    m = 0
    while slot_span(m, b)[1] < 10**max_digits:
        m += 1
    return m + 1


def squeeze_table(prefix: str, b: int = 8, max_digits: int = MAX_DIGITS) -> list[list[tuple[int, int]]]:
    """By slot: the compared ranges that meet its span. At most two, and two only for b = 8."""
    ranges = compared_ranges(prefix, max_digits)
    return [[r for r in ranges if r[0] < hi and r[1] > lo] for lo, hi in (slot_span(m, b) for m in range(slots(b, max_digits)))]


def squeeze_slot(x: Column, b: int = 8) -> Column:
    """How many base-b digits x has: the right shifts by log2(b) until nothing is left."""
    return F.when(x == 0, 0).otherwise(F.ceil(F.length(F.bin(x)) / F.lit(_BITS[b]))).cast("int")


def point(x: Column, text: str) -> Column:
    """x, unpadded, reads as text."""
    if not text.isdigit() or (text != "0" and text[0] == "0") or len(text) > MAX_DIGITS:
        return x.isNotNull() & F.lit(False)
    return x == int(text)


def between(x: Column, low: int | None = None, high: int | None = None, closed: str = "both") -> Column:
    """x within bounds; closed is both, left, right or neither. Placeholders, being negative, are never within."""
    out = x >= 0
    if low is not None:
        out = out & (x >= low if closed in ("both", "left") else x > low)
    if high is not None:
        out = out & (x <= high if closed in ("both", "right") else x < high)
    return out


def prefix_ranges(x: Column, prefix: str, min_digits: int = 1, max_digits: int = MAX_DIGITS) -> Column:
    """Decimal text of x begins with prefix, as a union of ranges; only ranges of numbers that long are kept."""
    out = F.lit(False)
    for lo, hi in compared_ranges(prefix, max_digits):
        if len(str(lo)) >= min_digits:
            out = out | ((x >= lo) & (x < hi))
    return out


def prefix_squeeze(x: Column, prefix: str, b: int = 8, max_digits: int = MAX_DIGITS) -> Column:
    """The same by one table lookup and at most two comparisons."""
    table = squeeze_table(prefix, b, max_digits)
    if not any(table):
        return x.isNotNull() & F.lit(False)
    out, m = F.lit(False), squeeze_slot(x, b) + 1
    for k in range(max(map(len, table))):
        low = F.array(*[F.lit(t[k][0] if len(t) > k else 0).cast("long") for t in table])
        high = F.array(*[F.lit(t[k][1] if len(t) > k else 0).cast("long") for t in table])
        out = out | ((x >= F.element_at(low, m)) & (x < F.element_at(high, m)))
    return F.when(x.between(0, 10**max_digits - 1), out)


def prefix_cast(x: Column, prefix: str) -> Column:
    """The convert-back baseline: the number is turned to text again."""
    return F.when(x >= 0, F.startswith(x.cast("string"), F.lit(prefix)))


def prefix_fixed_width(x: Column, prefix: str, width: int) -> Column:
    """x stands for a number padded with zeros to width digits: one range."""
    if not prefix.isdigit() or len(prefix) > width:
        return x.isNotNull() & F.lit(False)
    step = 10 ** (width - len(prefix))
    return (x >= int(prefix) * step) & (x < (int(prefix) + 1) * step)


def suffix_mod(x: Column, suffix: str) -> Column:
    """Decimal text of x ends with suffix. A suffix with a leading zero needs a number that has the digit."""
    if not suffix.isdigit() or len(suffix) > MAX_DIGITS:
        return x.isNotNull() & F.lit(False)
    k = len(suffix)
    out = (x >= 0) & (x % 10**k == int(suffix))
    return out & (x >= 10**k) if k > 1 and suffix[0] == "0" else out


def suffix_fixed_width(x: Column, suffix: str, width: int) -> Column:
    """x stands for a number padded to width digits: a remainder without guards."""
    if not suffix.isdigit() or len(suffix) > width:
        return x.isNotNull() & F.lit(False)
    return (x >= 0) & (x % 10 ** len(suffix) == int(suffix))


def infix(x: Column, text: str, max_digits: int = MAX_DIGITS) -> Column:
    """Decimal text of x contains text: the digits from j on, for every j, by remainders alone."""
    if not text.isdigit() or len(text) > max_digits:
        return x.isNotNull() & F.lit(False)
    k, out = len(text), F.lit(False)
    for j in range(max_digits - k + 1):
        here = (x >= 0) & (x % 10 ** (j + k) - x % 10**j == int(text) * 10**j)
        if text[0] == "0":
            here = here & ((x >= 10 ** (j + k)) | ((x == 0) & F.lit(text == "0")))
        out = out | here
    return out


def multi_prefix(df: DataFrame, column: str, prefixes: list[str], max_digits: int = MAX_DIGITS) -> DataFrame:
    """Rows of df, once for each of many prefixes that fits: a join on the slot number with the range as residue."""
    spark: SparkSession = df.sparkSession
    rows = [(p, m, lo, hi) for p in prefixes for m, t in enumerate(squeeze_table(p, 8, max_digits)) for lo, hi in t]
    table = spark.createDataFrame(rows, "prefix string, slot int, low long, high long")
    x = F.col(column).cast("long")
    return df.withColumn("slot", squeeze_slot(x)).join(F.broadcast(table), "slot").where((x >= F.col("low")) & (x < F.col("high"))).drop("slot", "low", "high")


def prefix_squeeze_arrow(x: Column, prefix: str, b: int = 8, max_digits: int = MAX_DIGITS) -> Column:
    """prefix_squeeze over Arrow batches in Python workers, for comparison with generated code. Searches of a store never use it."""
    table = squeeze_table(prefix, b, max_digits)
    most, shift = max([1, *map(len, table)]), b.bit_length() - 1
    low, high = (np.array([[t[k][i] if len(t) > k else 0 for k in range(most)] for t in table], dtype=np.int64) for i in (0, 1))

    @F.pandas_udf("boolean")
    def test(values: pd.Series) -> pd.Series:
        held = values.notna() & (values >= 0) & (values < 10**max_digits)
        v = values.where(held, 0).to_numpy(dtype=np.int64)
        slot, rest = np.zeros(len(v), dtype=np.int64), v.copy()
        while rest.any():
            slot += rest > 0
            rest >>= shift
        hit = ((v[:, None] >= low[slot]) & (v[:, None] < high[slot])).any(axis=1)
        return pd.Series(hit).astype("boolean").where(held.to_numpy(), None)

    return test(x)

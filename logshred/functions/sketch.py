"""Structure of a value: its non-alphanumeric (NAU) characters in order, the fragments between them, a fingerprint.

All are built-in expressions inside generated code. A value is its fragments interleaved with its NAU characters.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: regular-expression classes of what counts as alphanumeric
ALNUM = {"ascii": "0-9A-Za-z", "unicode": r"\p{L}\p{N}"}


def _col(value: Column | str) -> Column:
    return F.col(value) if isinstance(value, str) else value


def nau_seq(value: Column | str, alnum: str = "ascii") -> Column:
    """The NAU characters of a value, in order; null for null."""
    return F.regexp_replace(_col(value), f"[{ALNUM[alnum]}]", "")


def shape(value: Column | str, alnum: str = "ascii") -> Column:
    """Like nau_seq, but runs of alphanumeric characters leave a mark, so that /a and a/ differ."""
    return F.regexp_replace(_col(value), f"[{ALNUM[alnum]}]+", "\u0001")


def fragments(value: Column | str, alnum: str = "ascii") -> Column:
    """The n + 1 runs around n NAU characters, empty ones included."""
    return F.split(_col(value), f"[^{ALNUM[alnum]}]", -1)


def display(value: Column | str, alnum: str = "ascii") -> Column:
    """A readable form of the structure, with <*> for every run."""
    return F.regexp_replace(_col(value), f"[{ALNUM[alnum]}]+", "<*>")


def fingerprint(sketch: Column | str, algo: str = "xxhash64") -> Column:
    """64-bit key of a NAU sequence. md5_60 can be had from any SQL engine."""
    c = _col(sketch)
    if algo == "xxhash64":
        return F.xxhash64(c)
    if algo == "md5_60":
        return F.conv(F.substring(F.md5(c.cast("binary")), 1, 15), 16, 10).cast("long")
    raise ValueError(algo)


def interleave(frags: Column | str, sketch: Column | str) -> Column:
    """The value of fragments and a NAU sequence; the inverse of fragments and nau_seq."""
    f, s = _col(frags), _col(sketch)
    return F.array_join(F.transform(f, lambda x, i: F.concat(F.substring(s, i, F.when(i > 0, 1).otherwise(0)), x)), "")

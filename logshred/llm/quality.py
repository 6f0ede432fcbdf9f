"""Operator 9: quality rules. A table of thresholds is compiled into one projection; no user functions, no shuffle."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SPACE = " \t\n\u000b\f\r"
SYMBOLS = "#*$%&|<>"
#: fixed values: frequent function words of the four languages
STOP_WORDS = tuple("a and as be by for in is it of on or that the this to was with de des du en et la le les pour que qui un une das den der die ein ist mit nicht und von zu con del el los no para por se su y".split())


@dataclass(frozen=True)
class Rule:
    """A row keeps the rule if low * base <= measure <= high * base; a None bound is open, a None base is 1."""

    name: str
    measure: str
    base: str | None
    low: float | None = None
    high: float | None = None


#: ratios of lengths, symbols, stop words and lines, wide enough for ordinary prose
DEFAULT_RULES = (
    Rule("mean_word_length", "word_chars", "n_words", 2.0, 20.0),
    Rule("symbol_ratio", "n_symbols", "word_chars", None, 0.2),
    Rule("stop_word_ratio", "n_stop_words", "n_words", 0.02, None),
    Rule("duplicate_lines", "n_dup_lines", "n_lines", None, 0.5),
    Rule("digit_ratio", "n_digits", "word_chars", None, 0.3),
    Rule("upper_ratio", "n_upper", "word_chars", None, 0.6),
)


def let(value: Column, body) -> Column:
    """body(value) with value computed once a row."""
    return F.transform(F.array(value), body)[0]


def words_of(text: Column) -> Column:
    """Runs of characters other than ASCII white space; an empty array for a null text."""
    plain = F.trim(F.translate(F.coalesce(text, F.lit("")), SPACE[1:], " " * 5))
    return F.when(plain == "", F.array().cast("array<string>")).otherwise(F.split(plain, " +"))


def repeated_window_words(words: Column, width: int = 8) -> Column:
    """How many words lie in windows of `width` words that occur twice or more, the first occurrence included."""

    def covered(hashes: Column) -> Column:
        pairs = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def twice(s: Column) -> Column:
            equal = F.filter(s, lambda e, i: (F.get(s, i - 1)["h"] == e["h"]) | (F.get(s, i + 1)["h"] == e["h"]))
            starts = F.sort_array(F.transform(equal, lambda e: e["i"]))
            return let(starts, lambda p: F.aggregate(F.transform(p, lambda x, i: F.coalesce(F.least(F.get(p, i + 1) - x, F.lit(width)), F.lit(width))), F.lit(0), lambda a, x: a + x))

        return F.when(F.size(F.array_distinct(hashes)) == F.size(hashes), F.lit(0)).otherwise(let(pairs, twice))

    def of_hashes(each: Column) -> Column:
        windows = F.transform(F.sequence(F.lit(1), F.size(each) - (width - 1)), lambda i: F.xxhash64(F.slice(each, i, width)))
        return F.when(F.size(each) < width, F.lit(0)).otherwise(let(windows, covered))

    return let(F.transform(words, lambda w: F.xxhash64(w)), of_hashes).cast("long")


def measures(text: Column, words: Column) -> dict[str, Column]:
    """Column expressions of all measures of a text, words being the column of its words."""
    t = F.coalesce(text, F.lit(""))
    without = lambda chars: F.length(t) - F.length(F.translate(t, chars, ""))
    with_word = lambda lines: F.filter(lines, lambda x: F.trim(F.translate(x, SPACE[1:], " " * 5)) != "")
    stop = list(dict.fromkeys(f(w) for f in (str.lower, str.capitalize, str.upper) for w in STOP_WORDS))
    return {
        "n_words": F.size(words).cast("long"),
        "word_chars": F.length(F.translate(t, SPACE, "")).cast("long"),
        "n_symbols": without(SYMBOLS).cast("long"),
        "n_digits": without("0123456789").cast("long"),
        "n_upper": without("ABCDEFGHIJKLMNOPQRSTUVWXYZ").cast("long"),
        "n_lines": F.size(F.split(t, "\n")).cast("long"),
        "n_dup_lines": let(with_word(F.split(t, "\n")), lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long"),
        "n_stop_words": F.size(F.filter(words, lambda w: w.isin(*stop))).cast("long"),
        "n_repeat_words": repeated_window_words(words),
    }


def compile_rules(rules: tuple[Rule, ...]) -> Column:
    """One boolean: all rules hold. Products instead of quotients, so that a base of zero needs no case."""
    out = F.lit(True)
    for r in rules:
        base = F.col(r.base) if r.base else F.lit(1)
        if r.low is not None:
            out = out & (F.col(r.measure) >= base * F.lit(r.low))
        if r.high is not None:
            out = out & (F.col(r.measure) <= base * F.lit(r.high))
    return out


def apply_rules(df: DataFrame, rules: tuple[Rule, ...] = DEFAULT_RULES, min_words: int = 20, repeat_percent: int = 30) -> DataFrame:
    """The rows of df, all columns, with the measures, base_failed and kept.

    A null text has no words and fails, as do all texts under min_words words, and those with more than repeat_percent
    of their words in repeated eight-word windows. kept: not base_failed, and every rule of the table holds. Repeated
    rows get equal results; very long texts are read whole; a measure equal to its threshold holds. An empty table gives an
    empty result. Input columns with the names of measures are replaced.
    """
    names = [*measures(F.lit(""), F.array()), "base_failed", "kept", "_words"]
    own = [c for c in df.columns if c not in names]
    split = df.select(*[F.col(f"`{c}`") for c in own], words_of(F.col("text")).alias("_words"))
    measured = split.select(*[F.col(f"`{c}`") for c in own], *[c.alias(k) for k, c in measures(F.col("text"), F.col("_words")).items()])
    failed = (F.col("n_words") < min_words) | (F.col("n_repeat_words") * 100 > F.col("n_words") * repeat_percent)
    return measured.withColumn("base_failed", failed).withColumn("kept", ~F.col("base_failed") & compile_rules(rules))

"""Operator 4: deletion of repeated line runs by a suffix array over line ids. DataFrame functions only.

Line ids are hashes of lines. Prefix doubling ranks the suffixes of every document's id sequence by their first 1, 2, 4,
... lines: a round sorts the distinct pairs of ranks at distance 2^k and joins the new ranks back. Lines that occur once
end every common prefix, so they are cut out first and split documents into runs. Equal texts are one sequence, as all
but the first are later copies as they stand.

Suffixes that agree on m lines are an interval of the suffix array whose longest common prefix is m or more, and two
overlapping ranks name it. The intervals asked for are those at the depth where a prefix reaches min_words; each keeps its
first suffix. The same from line ends backward reaches the tails, so the places of all intervals, put together, are the
maximal repeated runs; a run's length is the longest common prefix of its two places.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import written
from .quality import let

_NO_ID = -(1 << 63)
WORD = r"[^ \t-\r]+"
#: two hashes with different seeds tell texts apart
VERSION = {"version": F.xxhash64, "check": lambda text: F.xxhash64(F.lit(1), text)}


def lines(df: DataFrame) -> DataFrame:
    """(row, doc, version, check, pos, line_id, words) of each line; row numbers the rows of df, repeated ones too."""
    doc = F.coalesce(F.col("doc_id").cast("long"), F.lit(_NO_ID)).alias("doc")
    plain = df.where("text is not null").select(F.monotonically_increasing_id().alias("row"), doc, *[f("text").alias(k) for k, f in VERSION.items()], "text")
    each = plain.select("row", "doc", "version", "check", F.posexplode(F.split("text", "\n")).alias("pos", "line"))
    return each.select("row", "doc", "version", "check", "pos", F.xxhash64("line").alias("line_id"), F.regexp_count("line", F.lit(WORD)).alias("words"))


def first_texts(each: DataFrame) -> DataFrame:
    """(version, check, doc, row, n, words) of each distinct text: its first row, how many rows have it, its words."""
    texts = each.groupBy("row", "doc", "version", "check").agg(F.sum("words").alias("words"))
    first = texts.groupBy("version", "check").agg(F.min(F.struct("doc", "row")).alias("first"), F.count("*").alias("n"), F.max("words").alias("words"))
    return first.select("version", "check", "first.doc", "first.row", "n", "words")


def repeated_runs(own: DataFrame) -> DataFrame:
    """The lines whose id occurs more than once, with run, the number of a stretch of adjacent such lines of a row.

    The ids are written before they are joined, so that an id with very many lines is split over tasks.
    """
    often = written(own.groupBy("line_id").agg(F.count("*").alias("n")).where("n > 1").select("line_id"), "lines-often")
    by_row = Window.partitionBy("row").orderBy("pos")
    return own.join(often, "line_id", "left_semi").withColumn("run", F.col("pos") - F.row_number().over(by_row))


def _ranked(rows: DataFrame, first: Column, second: Column, name: str) -> DataFrame:
    """rows with the rank of the pair (first, second) among all pairs in order."""
    rows = rows.withColumns({"_a": first, "_b": second})
    order = written(rows.where("_a is not null").select("_a", "_b").distinct().orderBy("_a", "_b").withColumn(name, F.monotonically_increasing_id()), "lines-order")
    return rows.join(order, ["_a", "_b"], "left").drop("_a", "_b")


def suffix_ranks(runs: DataFrame, levels: int) -> DataFrame:
    """runs with columns r0, r1, ...: the place of a suffix in the order of the first 2^k lines; null where the run is shorter."""
    by_run = Window.partitionBy("row", "run").orderBy("pos")
    out = written(_ranked(runs, F.col("line_id"), F.lit(0), "r0"), "lines-ranks")
    for k in range(levels):
        ahead = F.lead(f"r{k}", 1 << k).over(by_run)
        out = written(_ranked(out.withColumn("_ahead", ahead), F.when(F.col("_ahead").isNotNull(), F.col(f"r{k}")), F.coalesce("_ahead", F.lit(-1)), f"r{k + 1}").drop("_ahead"), "lines-ranks")
    return out


def _windows(runs: DataFrame, min_words: int) -> DataFrame:
    """(…, pos, m_ahead, m_back): how many lines from pos on, and up to pos, first have min_words; null where none do."""
    part = Window.partitionBy("row", "run")
    upto = F.sum("words").over(part.orderBy("pos").rowsBetween(Window.unboundedPreceding, 0))
    out = runs.withColumn("upto", upto).withColumn("before", F.col("upto") - F.col("words"))
    ahead = part.orderBy("before").rangeBetween(min_words, Window.unboundedFollowing)
    back = part.orderBy("upto").rangeBetween(Window.unboundedPreceding, -min_words)
    out = out.withColumns({"_next": F.min("pos").over(ahead), "_prev": F.max("pos").over(back), "_end": F.max("pos").over(part), "_start": F.min("pos").over(part), "_all": F.max("upto").over(part)})
    return out.withColumns(
        {
            "m_ahead": F.when(F.col("_next").isNotNull(), F.col("_next") - F.col("pos")).when(F.col("_all") - F.col("before") >= min_words, F.col("_end") - F.col("pos") + 1),
            "m_back": F.when(F.col("_prev").isNotNull(), F.col("pos") - F.col("_prev")).when(F.col("upto") >= min_words, F.col("pos") - F.col("_start") + 1),
        }
    ).drop("_next", "_prev", "_end", "_start", "_all", "upto", "before")


def _intervals(runs: DataFrame, levels: int) -> DataFrame:
    """(row, doc, version, start, m, a, b): the windows of runs, two ranks of 2^k <= m lines that overlap naming their lines.

    A rank that stands elsewhere in the run is looked up by its row and line, so no run is ever held as a whole.
    """
    ranks = suffix_ranks(runs, levels).withColumn("r", F.array(*[f"r{k}" for k in range(levels + 1)]))
    every = F.array(F.struct(F.col("pos").alias("start"), F.col("m_ahead").alias("m")), F.struct((F.col("pos") - F.col("m_back") + 1).alias("start"), F.col("m_back").alias("m")))
    windows = ranks.select("row", "doc", "version", F.explode(every).alias("w")).where("w.m is not null").select("row", "doc", "version", "w.start", "w.m").distinct()
    windows = windows.withColumn("k", F.length(F.bin("m")) - 1).withColumn("late", F.expr("cast(start + m - shiftleft(1, k) as int)"))
    at = lambda place, name: ranks.select("row", F.col("pos").alias(place), F.col("r").alias(name))
    both = windows.join(at("start", "_r"), ["row", "start"]).withColumn("a", F.element_at("_r", F.col("k") + 1)).drop("_r")
    both = both.join(at("late", "_r"), ["row", "late"]).withColumn("b", F.element_at("_r", F.col("k") + 1))
    return both.select("row", "doc", "version", "start", "m", "a", "b")


def later_windows(own: DataFrame, min_words: int = 50) -> DataFrame:
    """(row, start, m, first): runs of m lines with just min_words words that occur at an earlier place, first, too."""
    runs = written(_windows(repeated_runs(own), min_words), "lines-runs")
    place = F.struct("doc", "version", "start")
    longest = runs.agg(F.max(F.greatest("m_ahead", "m_back"))).first()[0] or 0
    if not longest:
        return runs.where("false").select("row", F.col("pos").alias("start"), F.lit(0).alias("m"), F.struct("doc", "version", F.col("pos").alias("start")).alias("first"))
    named = written(_intervals(runs, int(longest).bit_length() - 1), "lines-windows")
    intervals = written(named.groupBy("m", "a", "b").agg(F.min(place).alias("first"), F.count("*").alias("n")).where("n > 1"), "lines-intervals")
    return named.join(intervals, ["m", "a", "b"]).where(place > F.col("first")).select("row", "start", "m", "first")


def maximal(windows: DataFrame, *by: str) -> DataFrame:
    """(…by, start, end): windows (…by, start, m) that touch or overlap, put together."""
    part = Window.partitionBy(*by).orderBy("start", "m")
    reach = F.max(F.col("start") + F.col("m")).over(part.rowsBetween(Window.unboundedPreceding, -1))
    fresh = windows.withColumn("_new", F.coalesce(F.col("start") > reach, F.lit(True)).cast("int"))
    each = fresh.withColumn("_k", F.sum("_new").over(part.rowsBetween(Window.unboundedPreceding, 0)))
    return each.groupBy(*by, "_k").agg(F.min("start").alias("start"), F.max(F.col("start") + F.col("m")).alias("end")).drop("_k")


def _own_lines(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The lines of the first row of every distinct text, and these texts."""
    each = written(lines(df), "lines")
    texts = written(first_texts(each), "lines-texts")
    return written(each.join(texts.select("row"), "row", "left_semi").select("row", "doc", "version", "pos", "line_id", "words"), "lines-own"), texts


def repeated_line_runs(df: DataFrame, min_words: int = 50) -> DataFrame:
    """(doc_id, start, n_lines, source_doc_id, source_start): maximal runs of lines that an earlier place has too.

    The source is the first place of the run's intervals, and n_lines the longest common prefix of the two places as far as
    their source stays the same. Equal texts are reported for their first row only.
    """
    own, _ = _own_lines(df)
    found = later_windows(own, min_words)
    found = found.select("row", "start", "m", "first.doc", "first.version", (F.col("start") - F.col("first.start")).alias("apart"))
    runs = maximal(found, "row", "doc", "version", "apart")
    docs = own.select("row", F.col("doc").alias("_doc")).distinct()
    plain = lambda c: F.when(F.col(c) != _NO_ID, F.col(c))
    return runs.join(docs, "row").select(plain("_doc").alias("doc_id"), "start", (F.col("end") - F.col("start")).alias("n_lines"), plain("doc").alias("source_doc_id"), (F.col("start") - F.col("apart")).alias("source_start"))


def dedup_lines(df: DataFrame, min_words: int = 50) -> DataFrame:
    """The rows of df, all columns, with text without later copies of repeated line runs, and n_lines, n_removed.

    Lines are what split by \\n gives; equal lines are equal as they are. A line goes if it lies in a run of lines of
    its document with min_words or more words (by ASCII white space) in all, and the same run occurs earlier, by
    (doc_id, hash of the text, line number), in any document. Runs that overlap their first occurrence count as later.
    The first occurrence always stays. Repeated rows (same doc_id and text) are one document and get the same text.
    A null text stays null, with 0 lines; an empty one is a line without words. A null doc_id comes before all others.
    Texts of any length take time in proportion to their lines. An empty table gives an empty result. Input columns named
    n_lines or n_removed are replaced, those named like _gone, _doc, _first, _words, _version and _check dropped.
    """
    own_lines, texts = _own_lines(df)
    runs = maximal(later_windows(own_lines, min_words), "row")
    gone = runs.groupBy("row").agg(F.array_sort(F.collect_list(F.struct("start", "end"))).alias("_gone"))
    found = texts.join(gone, "row", "left").where(F.col("_gone").isNotNull() | ((F.col("n") > 1) & (F.col("words") >= min_words)))
    found = written(found.select(F.col("version").alias("_version"), F.col("check").alias("_check"), F.col("doc").alias("_first"), F.col("words").alias("_words"), "_gone"), "lines-gone")
    hidden = ("n_lines", "n_removed", "_gone", "_doc", "_first", "_words", "_version", "_check")
    own = [c for c in df.columns if c not in hidden]
    rows = df.select(*[F.col(f"`{c}`") for c in own], F.coalesce(F.col("doc_id").cast("long"), F.lit(_NO_ID)).alias("_doc"), *[f("text").alias(f"_{k}") for k, f in VERSION.items()])
    rows = rows.join(found.hint("merge"), ["_version", "_check"], "left")  # found grows with the input
    is_first = F.col("text").isNotNull() & (F.col("_doc") == F.col("_first"))
    is_copy = F.col("text").isNotNull() & (F.col("_doc") > F.col("_first")) & (F.col("_words") >= min_words)
    n_lines = F.size(F.split("text", "\n"))

    def left(split: Column) -> Column:
        ends, starts = F.transform("_gone", lambda g: g["end"]), F.transform("_gone", lambda g: g["start"])
        kept = F.zip_with(F.concat(F.array(F.lit(0)), ends), F.concat(starts, F.array(F.size(split))), lambda a, b: F.slice(split, a + 1, b - a))
        return F.array_join(F.flatten(kept), "\n")

    cut = is_first & F.col("_gone").isNotNull()
    text = F.when(is_copy, F.lit("")).when(cut, let(F.split("text", "\n"), left)).otherwise(F.col("text")).alias("text")
    removed = F.when(is_copy, n_lines).when(cut, F.aggregate("_gone", F.lit(0), lambda n, g: n + g["end"] - g["start"])).otherwise(0)
    return rows.select(
        *[text if c == "text" else F.col(f"`{c}`") for c in own],
        F.when(F.col("text").isNull(), 0).otherwise(n_lines).cast("long").alias("n_lines"),
        removed.cast("long").alias("n_removed"),
    )

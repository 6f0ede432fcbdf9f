"""Operator 2: personal data by base patterns and bootstrapped contexts. DataFrame functions only.

Base spans come from four fixed patterns. The method looks at identifier-like tokens, or runs of them, and takes several
lexical patterns from the tokens around each: one and two before, one after, one on both sides, and the kinds of the
token and of both neighbours. Patterns and instances (tokens by their kind of characters) form a bipartite graph, aggregated over all documents. Tokens that hold a base span
are seeds with confidence 1. Rounds of scoring pass confidence from instances to patterns (the mean over a pattern's
occurrences, scaled by how many good ones support it) and back; tokens in patterns of high confidence that no base
pattern found are added with the kind `id`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import durable, fold_is
from .quality import let

KINDS = ("email", "ip", "card", "phone")
#: the asked patterns; repetitions that nothing follows are possessive, which keeps matches and saves stack and retries
PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"[0-9]+(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)",
    "card": r"[0-9](?:[ -]?[0-9])++",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
}
_NEEDS = {"email": "@", "phone": "+"}
#: an address spelled out over several tokens; two to eight groups of digits; a token with a digit, an @ or a spelled-out one
_SPELLED = r"\S++ (?:\[at\]|\(at\)) \S++(?: (?:\[dot\]|\(dot\)) \S++){0,7}+"
_GROUPS = r"[+(]{0,2}+[0-9][0-9().-]*+(?!\S)(?: \(?[0-9][0-9().-]*+(?!\S)){1,7}+"
CANDIDATE = rf"(?<!\S)(?:{_SPELLED}|{_GROUPS}|\S*?(?:[0-9@]|\[at\]|\(at\))\S*+)"
#: stands before the first token of a text
START = "^"
ID_KIND = "id"


def _folded(items: Column, zero: Column, kind: str, step) -> Column:
    """The entries that step(state, item) appends to state.out, item by item; kind is the type of an entry.

    Items are taken in blocks, as an array is copied with each entry that is appended: time stays in proportion.
    """
    empty = F.array().cast(f"array<{kind}>")
    block = 256
    blocks = F.transform(F.sequence(F.lit(0), F.floor(F.greatest(F.size(items) - 1, F.lit(0)) / block).cast("int")), lambda b: F.slice(items, b * block + 1, F.lit(block)))
    start = zero.withField("out", F.array().cast(f"array<array<{kind}>>"))

    def whole(state: Column, some: Column) -> Column:
        done = F.aggregate(some, state.withField("out", empty), step)
        return let(done, lambda d: d.withField("out", F.concat(state["out"], F.array(d["out"]))))

    return F.aggregate(blocks, start, whole, lambda state: F.flatten(state["out"]))


def spans(text: Column, pattern: str) -> Column:
    """array<struct<at, m>>: start in code points, and text, of every leftmost match."""
    pieces = F.zip_with(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.split(text, pattern, -1), lambda m, gap: F.struct(m.alias("m"), F.length(gap).alias("gap")))

    def step(acc: Column, x: Column) -> Column:
        at = acc["at"] + x["gap"]
        return F.struct((at + F.length(x["m"])).alias("at"), F.concat(acc["out"], F.array(F.struct(at.alias("at"), x["m"].alias("m")))).alias("out"))

    matches = F.filter(pieces, lambda x: x["m"].isNotNull())
    return let(matches, lambda ms: _folded(ms, F.struct(F.lit(0).alias("at")), "struct<at:int,m:string>", step))


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether a string of digits passes the check."""
    value = lambda i: F.ascii(F.substring(digits, F.length(digits) - i, F.lit(1))) - 48
    doubled = lambda d: d * 2 - F.when(d > 4, 9).otherwise(0)
    total = F.aggregate(F.sequence(F.lit(0), F.length(digits) - 1), F.lit(0), lambda a, i: a + F.when(i % 2 == 1, doubled(value(i))).otherwise(value(i)))
    return total % 10 == 0


def valid(kind: str, m: Column) -> Column:
    if kind == "ip":
        return F.forall(F.split(m, r"\."), lambda p: p.cast("double") <= 255)
    if kind == "card":
        return let(_digits(m), lambda d: F.length(d).between(12, 19) & luhn(d))
    if kind == "phone":
        return F.length(_digits(m)).between(9, 15)
    return F.lit(True)


def base_spans(text: Column) -> Column:
    """array<struct<start, order, kind, end>> of all base spans, by start and then kind."""
    none = F.array().cast("array<struct<start:int,order:int,kind:string,end:int>>")

    def of(order: int, kind: str) -> Column:
        good = F.filter(spans(text, PATTERNS[kind]), lambda x: valid(kind, x["m"]))
        made = F.transform(good, lambda x: F.struct(x["at"].alias("start"), F.lit(order).alias("order"), F.lit(kind).alias("kind"), (x["at"] + F.length(x["m"])).alias("end")))
        return F.when(F.contains(text, F.lit(_NEEDS[kind])) if kind in _NEEDS else text.rlike("[0-9]"), made).otherwise(none)

    return F.sort_array(F.concat(*[of(order, kind) for order, kind in enumerate(KINDS)]))


def shape(m: Column) -> Column:
    """What kind of token it is: runs of letters as a, of digits as s, m or l for up to 4, up to 8 and more, mixed ones as x."""
    out = F.regexp_replace(m, r"\p{L}+", "a")
    for digits, mark in (("[0-9]{9,}", "l"), ("[0-9]{5,}", "m"), ("[0-9]+", "s")):
        out = F.regexp_replace(out, digits, mark)
    return F.regexp_replace(out, "(?:a[sml]|[sml]a)[asml]*", "x")


def candidates(text: Column) -> Column:
    """array<struct<at, m, patterns>>: identifier-like tokens with the lexical patterns around them, lower-cased, digits as 9."""
    none = F.array().cast("array<struct<at:int,m:string,patterns:array<string>>>")
    words = lambda gap: F.filter(F.split(gap, r"\s+"), lambda w: w != "")
    plain = lambda w: F.regexp_replace(F.lower(w), "[0-9]+", "9")
    last = lambda ws: F.slice(ws, F.greatest(F.size(ws) - 1, F.lit(1)), F.lit(2))
    pieces = F.zip_with(F.regexp_extract_all(text, F.lit(CANDIDATE), F.lit(0)), F.split(text, CANDIDATE, -1), lambda m, gap: F.struct(m.alias("m"), F.length(gap).alias("gap"), words(gap).alias("ws")))
    start = F.struct(F.lit(0).alias("at"), F.array(F.lit(START)).alias("prev"))

    def step(acc: Column, x: Column) -> Column:
        at, left = acc["at"] + x["gap"], last(F.concat(acc["prev"], x["ws"]))
        found = F.struct(at.alias("at"), x["m"].alias("m"), left.alias("left"))
        return F.struct((at + F.length(x["m"])).alias("at"), last(F.concat(left, words(x["m"]))).alias("prev"), F.concat(acc["out"], F.array(found)).alias("out"))

    def patterns(m: Column, left: Column, right: Column) -> Column:
        one = plain(F.element_at(left, -1))
        both = F.when(F.size(left) > 1, F.concat(plain(F.element_at(left, 1)), F.lit(" "), one, F.lit(" _")))
        after = F.concat(F.lit("_ "), plain(right))
        every = F.array(both, F.concat(one, F.lit(" _")), after, F.concat(one, F.lit(" "), after))
        lexical = F.filter(every, lambda p: p.isNotNull() & F.regexp_replace(p, "_", "").rlike(r"\p{L}"))
        kinds = F.concat_ws(" ", shape(F.element_at(left, -1)), F.lit("<"), shape(m), F.lit(">"), shape(F.coalesce(right, F.lit("$"))))
        return F.concat(lexical, F.array(kinds))

    def found(p: Column) -> Column:
        lefts = let(F.filter(p, lambda x: x["m"].isNotNull()), lambda ms: _folded(ms, start, "struct<at:int,m:string,left:array<string>>", step))
        # the token after a candidate is the next gap's first, or else the next candidate's
        right = lambda x: F.coalesce(F.get(x["ws"], F.lit(0)), F.get(words(x["m"]), F.lit(0)))
        rights = F.transform(F.slice(p, F.lit(2), F.greatest(F.size(p) - 1, F.lit(0))), right)
        return F.zip_with(lefts, rights, lambda c, r: F.struct(c["at"].alias("at"), c["m"].alias("m"), patterns(c["m"], c["left"], r).alias("patterns")))

    return F.when(text.rlike(r"[0-9@]|\[at\]|\(at\)"), let(pieces, found)).otherwise(none)


def joined(all_spans: Column) -> Column:
    return F.array_join(F.transform(all_spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def pattern_scores(edges: DataFrame, rounds: int = 3) -> DataFrame:
    """(pattern, score, support) of edges (pattern, shape, n, seeds): n occurrences, seeds of them with a base span.

    A pattern's score is the mean confidence of its occurrences times 1 - 2^-support, support being its seeds. A shape's
    confidence is its share of seeds at first, then no less than the mean score of the patterns around it. Both tables
    are aggregates over the whole corpus; their joins are shuffled.
    """
    edges = durable(edges)
    own = edges.groupBy("shape").agg((F.sum("seeds") / F.sum("n")).alias("conf"))
    shape, scores = own, None
    for _ in range(rounds):
        weight = edges.join(shape, "shape")
        known = F.col("seeds") + (F.col("n") - F.col("seeds")) * F.col("conf")
        scores = weight.groupBy("pattern").agg((F.sum(known) / F.sum("n") * (1 - F.pow(F.lit(2.0), -F.sum("seeds")))).alias("score"), F.sum("seeds").alias("support"), F.sum("n").alias("n"))
        scores = durable(scores)
        around = edges.join(scores.select("pattern", "score"), "pattern").groupBy("shape").agg((F.sum(F.col("n") * F.col("score")) / F.sum("n")).alias("around"))
        shape = durable(own.join(around, "shape").select("shape", F.greatest("conf", "around").alias("conf")))
    return scores


def find(df: DataFrame, min_score: float = 0.6, min_support: int = 3, rounds: int = 3, unseeded_fold: int | None = None) -> DataFrame:
    """doc_id, spans (array of structs start, order, kind, end), base (the base ones) of each row of (doc_id, text).

    A null or empty text has none. Base spans fail or hold as they are; failing matches aren't tried again. Added spans
    are whole tokens without surrounding punctuation, of kind `id`, none of which overlaps a seed, in a pattern with
    min_support seeds and min_score. The start of a text counts as a token. Repeated rows get equal results, each its own
    row; rows that differ in text only are told apart by its hash. Texts of any length are read whole, in time that grows with their candidates; ties in scores need no
    special case. An empty table gives an empty result. Base spans of rows whose crc32 fold is unseeded_fold are no seeds,
    so that what contexts find among them can be measured.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = durable(df.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text).alias("version"), base_spans(text).alias("base"), candidates(text).alias("cand")))
    taught = F.lit(True) if unseeded_fold is None else ~fold_is(unseeded_fold)
    each = rows.where(F.size("cand") > 0).select("doc_id", "version", "base", taught.alias("taught"), F.explode("cand").alias("c"))
    end = F.col("c.at") + F.length("c.m")
    over = F.exists("base", lambda s: (s["start"] < end) & (s["end"] > F.col("c.at")))
    each = each.select("doc_id", "version", F.col("c.at").alias("at"), F.col("c.m").alias("m"), F.explode("c.patterns").alias("pattern"), over.alias("base"), (over & F.col("taught")).alias("seed"))
    edges = each.groupBy("pattern", F.xxhash64(shape(F.col("m"))).alias("shape")).agg(F.count("*").alias("n"), F.sum(F.col("seed").cast("long")).alias("seeds"))
    good = pattern_scores(edges, rounds).where((F.col("score") >= min_score) & (F.col("support") >= min_support)).select("pattern")
    lead = F.length(F.regexp_extract("m", r"^[^\p{L}0-9]*", 0))
    tail = F.length(F.regexp_extract("m", r"[^\p{L}0-9]*$", 0))
    new = each.where(~F.col("seed") & (~F.col("base") | F.lit(unseeded_fold is not None))).join(good, "pattern", "left_semi").withColumns({"start": F.col("at") + lead, "end": F.col("at") + F.length("m") - tail}).where("end > start")
    # rows are told apart by id and text; a null id compares equal to itself
    new = new.groupBy(F.coalesce("doc_id", F.lit(-(1 << 63))).alias("k"), "version").agg(F.collect_set(F.struct(F.col("start").cast("int"), F.lit(len(KINDS)).alias("order"), F.lit(ID_KIND).alias("kind"), F.col("end").cast("int"))).alias("new"))
    out = rows.withColumn("k", F.coalesce("doc_id", F.lit(-(1 << 63)))).join(new, ["k", "version"], "left")
    return out.select("doc_id", "base", F.when(F.col("new").isNull(), F.col("base")).otherwise(F.sort_array(F.concat("base", F.col("new").cast("array<struct<start:int,order:int,kind:string,end:int>>")))).alias("spans"))

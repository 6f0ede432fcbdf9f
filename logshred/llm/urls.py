"""Operator 8: URL filter by the ratio of two variable-order character models. DataFrame functions only.

Hosts and path prefixes decide where a rule fits. URLs with a rule train two models, accepted and rejected: all context
orders from 0 to ORDER are blended by Witten-Bell smoothing, so each context counts as far as it was seen. The score is
the mean log-likelihood difference a character, and its threshold lies where both training classes are equally many
standard deviations away.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import durable

#: fixed values: (verdict, host, path prefix)
RULES = (("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/"))
ORDER = 4
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def parse(url: Column) -> tuple[Column, Column]:
    """Host and path; both empty without ://."""
    at = F.locate("://", F.coalesce(url, F.lit("")))
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise("")
    host = F.regexp_extract(rest, "^([^/?#]*)", 1)
    return F.translate(host, _UPPER, _LOWER), F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1)


def matched_rule(host: Column, path: Column, rules=RULES) -> Column:
    """A struct (rule, verdict) of the longest rule that fits, else null."""
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for verdict, where, prefix in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == where) | F.endswith(host, F.lit(f".{where}"))) & F.startswith(path, F.lit(prefix))
        out = F.when(fits, F.struct(F.lit(where + prefix).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def _grams(urls: DataFrame) -> DataFrame:
    """urls with one row for each character, with the ORDER characters before it. All characters beyond ASCII are one."""
    plain = F.regexp_replace(F.translate("url", _UPPER, _LOWER), "[^\\x00-\\x7F]", "\u0001")
    padded = F.concat(F.lit("\u0002" * ORDER), plain, F.lit("\u0003"))
    return urls.withColumn("_p", padded).withColumn("_i", F.explode(F.sequence(F.lit(1), F.length("_p") - ORDER))).withColumn("gram", F.substring("_p", F.col("_i"), F.lit(ORDER + 1))).drop("_p", "_i")


def gram_ratios(trained: DataFrame, scored_grams: DataFrame) -> DataFrame:
    """(gram, llr) of each gram to be scored: its last character's log-likelihood difference behind the others.

    trained: (gram, good, bad) counts. Tables here hold distinct grams only. The models of orders 0 and 1 have at most 128
    and 128^2 rows and are broadcast; the others are joined by shuffle, on three characters or more.
    """
    out = scored_grams
    p = {"good": F.lit(1.0 / 256), "bad": F.lit(1.0 / 256)}
    for k in range(ORDER + 1):
        tail = lambda c, n: F.substring(c, ORDER + 2 - n, n) if n else F.lit("")
        seen = trained.groupBy(tail(F.col("gram"), k + 1).alias(f"g{k}")).agg(F.sum("good").alias("good"), F.sum("bad").alias("bad"))
        context = seen.groupBy(F.substring(f"g{k}", 1, k).alias(f"h{k}")).agg(
            *[F.sum(c).alias(f"N_{c}") for c in p], *[F.count_if(F.col(c) > 0).alias(f"T_{c}") for c in p]
        )
        small = F.broadcast if k < 2 else lambda df: df
        out = out.withColumns({f"g{k}": tail(F.col("gram"), k + 1), f"h{k}": F.substring(tail(F.col("gram"), k + 1), 1, k)})
        out = out.join(small(seen), f"g{k}", "left").join(F.broadcast(context) if k < 3 else context, f"h{k}", "left").na.fill(0, ["good", "bad", "N_good", "N_bad", "T_good", "T_bad"])
        p = {c: F.when(F.col(f"N_{c}") > 0, (F.col(c) + F.col(f"T_{c}") * x) / (F.col(f"N_{c}") + F.col(f"T_{c}"))).otherwise(x) for c, x in p.items()}
        out = out.withColumns({f"_{c}": x for c, x in p.items()}).select("gram", *[f"_{c}" for c in p])
        p = {c: F.col(f"_{c}") for c in p}
    return out.select("gram", F.log(p["good"] / p["bad"]).alias("llr"))


def url_scores(grams: DataFrame, ratios: DataFrame, counts: DataFrame, broadcast_rows: int = 200_000, hot_grams: int = 4096) -> DataFrame:
    """(url, ruled, n, score): the mean ratio over a URL's characters, of rows (url, ruled, n, gram).

    Up to broadcast_rows distinct grams, which are counted, go to all tasks; a URL's rows then never leave their task but
    as one partial sum. Beyond, the grams of more than 1 / hot_grams of all rows, so fewer than hot_grams, are broadcast
    and only the others joined by shuffle.
    """
    if ratios.limit(broadcast_rows + 1).count() <= broadcast_rows:
        parts = [grams.join(F.broadcast(ratios), "gram")]
    else:
        total = counts.agg(F.sum("rows")).first()[0]
        hot = counts.where(F.col("rows") * hot_grams > total).select("gram")
        parts = [grams.join(F.broadcast(ratios.join(F.broadcast(hot), "gram", "left_semi")), "gram"), grams.join(F.broadcast(hot), "gram", "left_anti").join(ratios, "gram")]
    sums = [p.groupBy("url", "ruled", "n").agg(F.sum("llr").alias("s"), F.count("*").alias("k")) for p in parts]
    both = sums[0] if len(sums) == 1 else sums[0].unionByName(sums[1]).groupBy("url", "ruled", "n").agg(F.sum("s").alias("s"), F.sum("k").alias("k"))
    return both.select("url", "ruled", "n", (F.col("s") / F.col("k")).alias("score"))


def threshold(good: tuple[float, float] | None, bad: tuple[float, float] | None) -> float:
    """The score as many standard deviations above the rejected class's mean as below the accepted one's; 0 without both.

    Each class is given as mean and deviation. Without any deviation it is halfway.
    """
    if not good or not bad:
        return 0.0
    if good[1] + bad[1] > 0:
        return (good[0] * bad[1] + bad[0] * good[1]) / (good[1] + bad[1])
    return (good[0] + bad[0]) / 2


def filter_urls(df: DataFrame, rules=RULES, broadcast_rows: int = 200_000) -> DataFrame:
    """The rows of df (url, ...), all columns, with host, path, rule, verdict and score.

    A fitting rule decides; elsewhere the verdict is allow where the score reaches the threshold, ties included. A null or
    empty url scores 0. Without training URLs of both classes the threshold is 0. score is null where a rule decides.
    Repeated rows get equal verdicts, and count as often as they occur in training. Very long urls are read whole; urls of
    another type are read as text. An empty table gives an empty result. Input columns with the names of added ones are
    replaced, those named _m and _url dropped.
    """
    added = ["host", "path", "rule", "verdict", "score", "_m", "_url"]
    own = [c for c in df.columns if c not in added]
    host, path = parse(F.col("url").cast("string"))
    rows = df.select(*[F.col(f"`{c}`") for c in own], host.alias("host"), path.alias("path")).withColumn("_m", matched_rule(F.col("host"), F.col("path"), rules))
    text = F.coalesce(F.col("url").cast("string"), F.lit(""))
    distinct = durable(rows.select(text.alias("url"), F.col("_m.verdict").alias("ruled")).groupBy("url", "ruled").agg(F.count("*").alias("n")))
    grams = _grams(distinct)
    of = lambda verdict: F.sum(F.when(F.col("ruled") == verdict, F.col("n")).otherwise(0))
    counts = durable(grams.groupBy("gram").agg(of("allow").alias("good"), of("block").alias("bad"), F.count("*").alias("rows")))
    ratios = durable(gram_ratios(counts.where("good > 0 or bad > 0").drop("rows"), counts.select("gram")))
    scores = durable(url_scores(grams.select("url", "ruled", "n", "gram"), ratios, counts, broadcast_rows))
    spread = scores.where("ruled is not null").groupBy("ruled").agg((F.sum(F.col("score") * F.col("n")) / F.sum("n")).alias("m"), F.coalesce(F.stddev("score"), F.lit(0.0)).alias("s"))
    spread = {r["ruled"]: (r["m"], r["s"]) for r in spread.collect()}
    limit = threshold(spread.get("allow"), spread.get("block"))
    free = scores.where("ruled is null").select(F.col("url").alias("_url"), F.when(F.col("_url") == "", 0.0).otherwise(F.col("score")).alias("score"))
    joined = rows.withColumn("_url", text).join(free, "_url", "left")
    verdict = F.coalesce(F.col("_m.verdict"), F.when(F.coalesce("score", F.lit(0.0)) >= limit, "allow").otherwise("block"))
    return joined.select(*[F.col(f"`{c}`") for c in own], "host", "path", F.col("_m.rule").alias("rule"), verdict.alias("verdict"), "score")

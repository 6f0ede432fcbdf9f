"""The query suites: 28 open ones (13 point, 7 prefix, 5 suffix, 3 range) and 22 production ones."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import engine
from .functions import numeric
from .operators import templates as T
from .plans import prune
from .plans.pred import All, Any, Frag, Kw, Pred, on_lines, on_template
from .plans.query import LogQuery, hits, run, sum_by_spec
from .sources import store

OPEN: dict[str, tuple[str, Pred]] = {
    "P1": ("app_log", Kw("blk_55f_4241")),
    "P2": ("app_log", Kw("1231")),
    "P3": ("app_log", Kw("10.0.121.96")),
    "P4": ("events", Frag("user", "point", "8")),
    "P5": ("name_log", Kw("Customer#000000042")),
    "P6": ("app_log", Kw("ERROR")),
    "P7": ("order_log", Kw("prio=4-NOT SPECIFIED")),
    "P8": ("url_log", Kw("example.org")),
    "P9": ("url_log", Kw("page=2")),
    "P10": ("app_log", Kw("part-0069")),
    "P11": ("ship_log", Frag("supp", "point", "7")),
    "P12": ("doc_lines", Kw("24be64439e3e")),
    "P13": ("app_log", Kw("blk_czf")),
    "X1": ("app_log", Frag("bytes", "prefix", "1")),
    "X2": ("app_log", Kw("blk_4ff_*")),
    "X3": ("ship_log", Frag("order", "prefix", "502")),
    "X4": ("name_log", All((Frag("name", "point", "Customer"), Frag("name", "prefix", "0000001", 1)))),
    "X5": ("url_log", Kw("https://m.*")),
    "X6": ("ship_log", Frag("cents", "prefix", "2")),
    "X7": ("ship_log", Frag("order", "prefix", "4")),
    "S1": ("ship_log", Kw("*28,")),
    "S2": ("ship_log", Frag("order", "suffix", "502")),
    "S3": ("app_log", Frag("bytes", "suffix", "05")),
    "S4": ("url_log", Kw(".html")),
    "S5": ("name_log", All((Frag("name", "point", "Customer"), Frag("name", "suffix", "99", 1)))),
    "R1": ("app_log", Frag("bytes", "range", (1342, None, "neither"))),
    "R2": ("ship_log", Frag("qty", "range", (10, 20, "left"))),
    "R3": ("order_log", Frag("day", "range", (None, 1997, "both"))),
}
KINDS = {"P": "point", "X": "prefix", "S": "suffix", "R": "range"}


def open_query(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(value, n) of one query of the open suite."""
    log, where = OPEN[name]
    return run(spark, engine.open_store(spark, sf_dir, "app_log" if log == "events" else log), LogQuery("count", where))


def open_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, kind, value) of the open suite: one scan of a log's store for all its queries."""
    parts = []
    for log in dict.fromkeys(x[0] for x in OPEN.values()):
        own = {k: w for k, (at, w) in OPEN.items() if at == log}
        store_name = "app_log" if log == "events" else log
        found = [_counts(spark, sf_dir, store_name, own)]
        parts += found
    return reduce(DataFrame.unionByName, parts)


def _counts(spark: SparkSession, sf_dir: str, log: str, queries: dict[str, Pred]) -> DataFrame:
    catalog = engine.open_store(spark, sf_dir, log)
    partial = []
    for t in catalog.templates:
        # the blocks that any of the queries can hit
        rows = prune.restrict(store.units(spark, catalog, t.template_id), prune.candidate_blocks(spark, catalog, Any(tuple(queries.values())), t.template_id))
        if rows is not None:
            partial.append(rows.agg(*[F.count_if(on_template(w, catalog, t.template_id)).alias(k) for k, w in queries.items()]))
    raw = T.parse(store.outlier_lines(spark, catalog), catalog.templates)
    partial.append(raw.agg(*[F.count_if(on_lines(w, catalog.templates)).alias(k) for k, w in queries.items()]))
    total = reduce(DataFrame.unionByName, partial).agg(*[F.sum(k).cast("long").alias(k) for k in queries])
    rows = F.array(*[F.struct(F.lit(k).alias("id"), F.lit(KINDS[k[0]]).alias("kind"), F.col(k).alias("value")) for k in queries])
    return total.select(F.inline(rows))


def production_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, grp, value): the production suite, conjunctions and all aggregates; grp is null for single values."""
    app, order, url = (engine.open_store(spark, sf_dir, x) for x in ("app_log", "order_log", "url_log"))
    ship, docs = (engine.open_store(spark, sf_dir, x) for x in ("ship_log", "doc_lines"))
    error = Kw("ERROR")
    one = lambda cat, q: run(spark, cat, q)
    plain = {
        "W1": (app, LogQuery("count", Frag("user", "point", "8") & error)),
        "W2": (app, LogQuery("sum", error, ("bytes", 0))),
        "W4": (app, LogQuery("max", Frag("bytes", "prefix", "1"), ("bytes", 0))),
        "W6": (app, LogQuery("count", Frag("path", "prefix", "", 0, 1))),
        "W7": (app, LogQuery("max", Frag("path", "infix", "", 1, 2), ("path", 1))),
        "W8": (ship, LogQuery("count", Frag("order", "prefix", "5") & Frag("order", "suffix", "2"))),
        "W9": (app, LogQuery("count", Frag("bytes", "prefix", "1") & Frag("user", "point", "8"))),
        "W10": (app, LogQuery("count", Frag("user", "point", "8") & Frag("bytes", "range", (1000, 5000, "left")))),
        "W11": (app, LogQuery("count", Kw("ERROR") | Kw("purchase") | Kw("commit"))),
        "W12": (app, LogQuery("count", ~error)),
        "W13": (ship, LogQuery("sum", Frag("flag", "point", "R") & Frag("order", "prefix", "50"), ("cents", 0))),
        "W19": (docs, LogQuery("count", Kw("token"))),
        "W20": (app, LogQuery("sum", Frag("user", "prefix", "1"), ("bytes", 0))),
    }
    grouped = {
        "W3": (app, LogQuery("min", Frag("bytes", "prefix", ""), ("bytes", 0), "template")),
        "W14": (app, LogQuery("count", error, group_by="day")),
        "W15": (app, LogQuery("sum", Frag("user", "prefix", "") & Frag("bytes", "prefix", ""), ("bytes", 0), "user")),
        "W18": (app, LogQuery("count", Frag("path", "prefix", ""), group_by="rank:path")),
    }
    parts = [one(c, q).select(F.lit(k).alias("id"), F.lit(None).cast("string").alias("grp"), "value") for k, (c, q) in plain.items()]
    for k, (c, q) in grouped.items():
        rows = one(c, q)
        rows = rows.orderBy(F.desc("value"), "grp").limit(10) if k == "W15" else rows
        parts.append(rows.select(F.lit(k).alias("id"), "grp", "value"))
    users = hits(spark, app, LogQuery("count", error, group_by="user")).agg(F.countDistinct("grp").alias("value"))
    parts.append(users.select(F.lit("W16").alias("id"), F.lit(None).cast("string").alias("grp"), "value"))
    hosts = hits(spark, url, LogQuery("count", None, group_by="url")).groupBy(F.regexp_extract("grp", "^[^:]*://([^/?#]*)", 1).alias("grp")).agg(F.count("*").alias("value"))
    parts.append(hosts.select(F.lit("W17").alias("id"), "grp", "value"))
    keys = hits(spark, ship, LogQuery("count", None, ("order", 0))).select(F.col("x").alias("o"))
    urgent = hits(spark, order, LogQuery("count", Frag("prio", "point", "1"), ("order", 0))).select(F.col("x").alias("o"))
    parts.append(keys.join(urgent, "o").agg(F.count("*").alias("value")).select(F.lit("W21").alias("id"), F.lit(None).cast("string").alias("grp"), "value"))
    batch = numeric.multi_prefix(keys, "o", ["502", "4", "17", "9"]).groupBy(F.col("prefix").alias("grp")).agg(F.count("*").alias("value"))
    parts.append(batch.select(F.lit("W22").alias("id"), "grp", "value"))
    parts.append(sum_by_spec(spark, app, 2, "peer", 0, 0).select(F.lit("W5").alias("id"), F.lit(None).cast("string").alias("grp"), "value"))
    return reduce(DataFrame.unionByName, parts)



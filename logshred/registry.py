"""All queries of the engine by name, each with its DuckDB SQL where SQL can say it."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import engine, measures, oracles, sqlfuncs, streaming, studies, training, versions, workloads
from .baselines import ablations, global_patterns, grep, local_patterns
from .functions import ibitmap, numeric, sketch, spec
from .operators import placeholders, templates
from .operators import warehouse as W
from .plans import bitmaps, prune
from .plans.keyword import Condition
from .plans.pred import Frag, Kw, Regex
from .plans.query import LogQuery, hits, run, sum_by_spec
from .sources import corpora, logs, store

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = dict(oracles.ORACLES)


def query(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    QUERIES[f.__name__] = f
    return f


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _t(spark, sf_dir, "pages").select("page_id", F.col("url").alias("value"))


def _paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpora.path_values(spark, sf_dir).withColumn("var", F.lit("path"))


def _house(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Structures of the path variable in the first block."""
    return W.build(_paths(spark, sf_dir).where("block_id = 0"))


def _matched(spark: SparkSession, sf_dir: str) -> DataFrame:
    paths = _paths(spark, sf_dir)
    return W.match(paths, W.build(paths))


def _long(spark: SparkSession, sf_dir: str) -> DataFrame:
    return W.long_fragments(_matched(spark, sf_dir))


def _specs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spec.extract(_long(spark, sf_dir), ("block_id", "var", "rank", "slot"))


_SPEC = ["block_id", "rank", "slot", "n", "is_const", "const_val", "type_mask", "max_len", "min_len", "encoding"]


def _order_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _t(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("x"), F.floor(F.col("l_orderkey") / 1000).alias("block_id"))


def _count(df: DataFrame, test) -> DataFrame:
    return df.agg(F.count_if(test).alias("value"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines by block whose order key begins with 502, pushed to the scan as ranges."""
    keys = _order_keys(spark, sf_dir)
    return keys.where(numeric.prefix_ranges(F.col("x"), "502")).groupBy("block_id").agg(F.count("*").alias("n"))


# ---- structures ------------------------------------------------------------------------------------------------------


@query
def sketch_extract(spark, sf_dir):
    return _urls(spark, sf_dir).select("page_id", sketch.nau_seq("value").alias("sketch"), F.size(sketch.fragments("value")).alias("n_frag"))


@query
def sketch_fragments(spark, sf_dir):
    v = _urls(spark, sf_dir).withColumns({"f": sketch.fragments("value"), "s": sketch.nau_seq("value")})
    return v.select("page_id", F.array_join("f", "|").alias("fragments"), (sketch.interleave("f", "s") == F.col("value")).alias("lossless"))


@query
def sketch_fingerprint(spark, sf_dir):
    s = _urls(spark, sf_dir).select(sketch.nau_seq("value").alias("sketch")).distinct()
    return s.select("sketch", sketch.fingerprint("sketch", "md5_60").alias("fp"))


@query
def type_mask(spark, sf_dir):
    names = _t(spark, sf_dir, "part").select(F.col("p_name").alias("v")).unionByName(_t(spark, sf_dir, "events").select(F.col("props").alias("v"))).unionByName(_urls(spark, sf_dir).select(F.col("value").alias("v")))
    return names.groupBy(spec.type_mask("v").alias("mask")).agg(F.count("*").alias("n"))


@query
def sketch_warehouse(spark, sf_dir):
    return W.build(_urls(spark, sf_dir).withColumn("var", F.lit("url"))).select("var", "sketch", "rank", "n_sample", "n_frag")


@query
def main_sketch(spark, sf_dir):
    both = _urls(spark, sf_dir).select(F.lit("url").alias("var"), "value").unionByName(_paths(spark, sf_dir).select("var", "value"))
    return W.main_sketch(W.build(both)).select("var", "sketch", "n_sample")


@query
def warehouse_sample_sweep(spark, sf_dir):
    return training.sweep(_paths(spark, sf_dir), [0.1, 0.5, 1, 5, 10, 100])


@query
def sketch_match(spark, sf_dir):
    return W.match(_paths(spark, sf_dir), _house(spark, sf_dir)).groupBy("block_id", "rank").agg(F.count("*").alias("n"), F.sum(F.size("frags")).alias("frags"))


@query
def outliers(spark, sf_dir):
    return W.outliers(W.match(_paths(spark, sf_dir), _house(spark, sf_dir)))


@query
def template_parse(spark, sf_dir):
    lines = corpora.app_log(spark, sf_dir)
    parsed = templates.parse(lines, templates.declared(corpora.TEMPLATES["app_log"]))
    return templates.values(parsed).groupBy("template_id", "var").agg(F.count("*").alias("n"), F.sum(F.length("value")).alias("chars"), F.count_distinct("value").alias("n_distinct"))


@query
def template_mine(spark, sf_dir):
    return templates.mine(logs.sample(corpora.app_log(spark, sf_dir), 10))


# ---- specifications --------------------------------------------------------------------------------------------------


@query
def spec_extract(spark, sf_dir):
    return _specs(spark, sf_dir).select(*_SPEC)


@query
def spec_static_agg(spark, sf_dir):
    paths = _paths(spark, sf_dir)
    house = W.build(paths)
    units = [("path", r["rank"], s) for r in house.collect() for s in range(r["n_frag"])]
    return spec.extract_static(W.match(paths, house), units).select(*_SPEC)


@query
def spec_dynamic_agg(spark, sf_dir):
    return ablations.dynamic_metadata(_matched(spark, sf_dir)).select(*_SPEC)


@query
def spec_constant_units(spark, sf_dir):
    return _specs(spark, sf_dir).where("is_const").select("block_id", "rank", "slot", "const_val", "n")


@query
def spec_global_only(spark, sf_dir):
    m = _matched(spark, sf_dir)
    return ablations.global_only(m, m.where("block_id = 0"))


@query
def unit_encoding(spark, sf_dir):
    return _specs(spark, sf_dir).groupBy("rank", "slot", "encoding").agg(F.count("*").alias("n_blocks"))


@query
def backup_placeholders(spark, sf_dir):
    return placeholders.assign_numbers(_matched(spark, sf_dir)).where("number is not null").select("block_id", "row_id", "rank", "number")


@query
def restore_roundtrip(spark, sf_dir):
    m = _matched(spark, sf_dir)
    packed = placeholders.pack(m, 4)
    backups = m.where("rank > 0").select("block_id", "var", "rank", F.col("row_id").alias("arrival"), "value")
    return placeholders.restore(packed, backups).select("block_id", "row_id", "value")


@query
def position_batches(spark, sf_dir):
    return W.batched(_long(spark, sf_dir), ("block_id", "rank", "slot"))


@query
def spec_filter(spark, sf_dir):
    return prune.candidate_units(_specs(spark, sf_dir), Condition("path", 0, 4, "prefix", "006")).select("block_id", "rank", "slot", "type_mask", "max_len")


@query
def filter_effectiveness(spark, sf_dir):
    return prune.effectiveness(_specs(spark, sf_dir), [("Q1", "infix", "czf"), ("Q2", "point", "part"), ("Q3", "prefix", "006"), ("Q4", "suffix", "00891"), ("Q5", "infix", "gz")])


# ---- full text -------------------------------------------------------------------------------------------------------


def _engine_count(name: str, log: str, text: str) -> None:
    def f(spark, sf_dir):
        return run(spark, engine.open_store(spark, sf_dir, log), LogQuery("count", Kw(text), mode="grep", prune=True)).select("value")

    QUERIES[name] = f
    ORACLES[name] = oracles.grep(log, text)


for _name, _log, _text in (
    ("grep_point", "app_log", "blk_55f_4241"),
    ("grep_prefix", "app_log", "blk_4f*"),
    ("grep_suffix", "ship_log", "*28,"),
    ("grep_infix", "app_log", "1231"),
    ("grep_template_const", "app_log", "ERROR writer"),
    ("grep_across", "app_log", "/part-0069"),
    ("grep_absent", "app_log", "blk_czf"),
    ("grep_outliers", "doc_lines", "24be64439e3e"),
    ("grep_url", "url_log", "example.org/en/1"),
):
    _engine_count(_name, _log, _text)


@query
def grep_brute_force(spark, sf_dir):
    return grep.run(corpora.app_log(spark, sf_dir), "bytes: 1").agg(F.count("*").alias("value"))


@query
def gp_point(spark, sf_dir):
    return global_patterns.count(global_patterns.build(corpora.app_log(spark, sf_dir)), "failed blk_55f_4241")


@query
def gp_wildcard(spark, sf_dir):
    return global_patterns.wildcard(global_patterns.build(corpora.app_log(spark, sf_dir)), "blk_4f")


@query
def lp_count(spark, sf_dir):
    return local_patterns.count(_paths(spark, sf_dir), "part-0069")


@query
def str_encoded_count(spark, sf_dir):
    return ablations.string_encoded_count(_order_keys(spark, sf_dir).select(F.col("x").cast("string").alias("value")), "prefix", "502")


# ---- integers as text ------------------------------------------------------------------------------------------------


def _int_query(name: str, test, sql: str) -> None:
    QUERIES[name] = lambda spark, sf_dir: _count(_order_keys(spark, sf_dir), test(F.col("x")))
    ORACLES[name] = f"SELECT count(*) FILTER (WHERE {sql}) AS value FROM (SELECT l_orderkey AS x FROM lineitem)"


_int_query("point_int", lambda x: numeric.point(x, "4242"), "x::VARCHAR = '4242'")
_int_query("range_designated", lambda x: numeric.between(x, 100, 2000, "left"), "x >= 100 AND x < 2000")
_int_query("prefix_ranges", lambda x: numeric.prefix_ranges(x, "502"), "x::VARCHAR LIKE '502%'")
for _b in (2, 4, 8):
    _int_query(f"prefix_squeeze_b{_b}", lambda x, b=_b: numeric.prefix_squeeze(x, "4", b), "x::VARCHAR LIKE '4%'")
_int_query("prefix_cast", lambda x: numeric.prefix_cast(x, "502"), "x::VARCHAR LIKE '502%'")
_int_query("suffix_mod", lambda x: numeric.suffix_mod(x, "502"), "x::VARCHAR LIKE '%502'")
_int_query("suffix_zero_guard", lambda x: numeric.suffix_mod(x, "05"), "x::VARCHAR LIKE '%05'")
_int_query("infix_int", lambda x: numeric.infix(x, "70"), "x::VARCHAR LIKE '%70%'")


@query
def prefix_table3(spark, sf_dir):
    """Order keys by slot: the ranges that a prefix is compared with there, how many keys have the slot, and how many are hits."""
    rows = _order_keys(spark, sf_dir)
    table = numeric.squeeze_table("502")
    ranges = F.array(*[F.lit("".join(f"[{lo},{hi})" for lo, hi in t)) for t in table])
    slot = numeric.squeeze_slot(F.col("x"))
    counted = rows.groupBy(slot.alias("slot")).agg(F.count("*").alias("n"), F.count_if(numeric.prefix_squeeze(F.col("x"), "502")).alias("n_hit"))
    return counted.select("slot", F.element_at(ranges, F.col("slot") + 1).alias("compared"), "n", "n_hit")


def _padded(spark, sf_dir):
    return _t(spark, sf_dir, "customer").select(F.expr("CAST(substr(c_name, 10) AS BIGINT)").alias("x"))


@query
def prefix_fixed_width(spark, sf_dir):
    return _count(_padded(spark, sf_dir), numeric.prefix_fixed_width(F.col("x"), "0000001", 9))


@query
def suffix_fixed_width(spark, sf_dir):
    return _count(_padded(spark, sf_dir), numeric.suffix_fixed_width(F.col("x"), "0099", 9))


@query
def prefix_multi(spark, sf_dir):
    found = numeric.multi_prefix(_order_keys(spark, sf_dir), "x", ["502", "4", "17", "9", "1"])
    return found.groupBy("prefix").agg(F.count("*").alias("n"))


# ---- bitmaps ---------------------------------------------------------------------------------------------------------


def _event_bits(spark, sf_dir, where: str) -> DataFrame:
    e = _t(spark, sf_dir, "events").where(where)
    return ibitmap.build(e.select(F.floor(F.col("event_id") / 1000).alias("block_id"), F.col("event_id").alias("row_id")))


@query
def indexed_bitmap(spark, sf_dir):
    return _event_bits(spark, sf_dir, "event_type = 'error'").select("block_id", "bucket", F.bitmap_count("bits").alias("n"), F.element_at("positions", 1).alias("first_row"), F.element_at("positions", -1).alias("last_row"))


@query
def bitmap_and(spark, sf_dir):
    return ibitmap.and_(_event_bits(spark, sf_dir, "event_type = 'error'"), _event_bits(spark, sf_dir, "user_id < 40")).select("block_id", "n")


@query
def bitmap_or(spark, sf_dir):
    return ibitmap.or_(_event_bits(spark, sf_dir, "event_type = 'error'"), _event_bits(spark, sf_dir, "user_id < 40")).select("block_id", "n")


@query
def bitmap_apply(spark, sf_dir):
    e = _t(spark, sf_dir, "events").select(F.floor(F.col("event_id") / 1000).alias("block_id"), F.col("event_id").alias("row_id"), "value")
    return ibitmap.apply(_event_bits(spark, sf_dir, "event_type = 'error' and user_id < 40"), e).agg(F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"), F.count("*").alias("n"))


@query
def bitmap_not(spark, sf_dir):
    e = _t(spark, sf_dir, "events").select(F.floor(F.col("event_id") / 1000).alias("block_id"), F.col("event_id").alias("row_id"))
    return ibitmap.not_(_event_bits(spark, sf_dir, "event_type = 'error'"), e).agg(F.count("*").alias("n"))


@query
def shuffle_rule(spark, sf_dir):
    """Bytes of eight events each, a bit for each user with an even number: every mask's positions, and how often it occurs."""
    bit = F.when(F.col("user_id") % 2 == 0, F.expr("shiftleft(1L, CAST(7 - event_id % 8 AS INT))")).otherwise(0)
    bytes_ = _t(spark, sf_dir, "events").groupBy(F.floor(F.col("event_id") / 8).alias("byte")).agg(F.bit_or(bit).alias("mask"))
    return bytes_.groupBy("mask").agg(F.count("*").alias("n")).select("mask", F.array_join(ibitmap.shuffle8(F.col("mask")), "").alias("positions"), "n")


# ---- aggregated analysis ---------------------------------------------------------------------------------------------


def _agg(name: str, q: LogQuery, sql: str, columns: tuple[str, ...] = ("value", "n")) -> None:
    QUERIES[name] = lambda spark, sf_dir: run(spark, engine.open_store(spark, sf_dir, "app_log"), q).select(*columns)
    ORACLES[name] = sql


_BYTES = "CAST(round(value * 100) AS BIGINT)"
_agg("agg_count", LogQuery("count", Kw("ERROR")), "SELECT count(*) AS value, count(*) AS n FROM events WHERE event_type = 'error'")
for _how in ("sum", "min", "max"):
    _agg(f"agg_{_how}", LogQuery(_how, Kw("ERROR"), ("bytes", 0)), f"SELECT CAST({_how}({_BYTES}) AS BIGINT) AS value, count(*) AS n FROM events WHERE event_type = 'error'")
_agg("agg_multi_var", LogQuery("sum", Kw("ERROR") & Frag("user", "point", "8") & Frag("bytes", "range", (500, None, "left")), ("bytes", 0)), f"SELECT CAST(sum({_BYTES}) AS BIGINT) AS value, count(*) AS n FROM events WHERE event_type = 'error' AND user_id = 8 AND {_BYTES} >= 500")
_agg("agg_group_by", LogQuery("sum", Kw("ERROR"), ("bytes", 0), "user"), f"SELECT CAST(sum({_BYTES}) AS BIGINT) AS value, count(*) AS n, user_id::VARCHAR AS grp FROM events WHERE event_type = 'error' GROUP BY user_id", ("value", "n", "grp"))
_agg("agg_backup_unit", LogQuery("max", Frag("path", "prefix", "", 1, nau="."), ("path", 1)), "SELECT max(CAST(regexp_extract(props, '([0-9]+)', 1) AS BIGINT)) AS value, count(*) AS n FROM events WHERE event_type IN ('view', 'click') AND event_id % 10 = 3 AND NOT (CAST(substr(ts::VARCHAR, 9, 2) AS INT) >= 21 AND event_id % 5 = 1) AND NOT (CAST(substr(ts::VARCHAR, 9, 2) AS INT) >= 11 AND event_id % 5 = 0)")


@query
def agg_const_unit(spark, sf_dir):
    return sum_by_spec(spark, engine.open_store(spark, sf_dir, "app_log"), 2, "peer", 0).select("value", "n", "n_const")


# ---- training, measures, reports -------------------------------------------------------------------------------------


@query
def miss_rate_by_block(spark, sf_dir):
    return training.miss_rates(_paths(spark, sf_dir), _house(spark, sf_dir))


@query
def miss_rate_sweep(spark, sf_dir):
    return training.sweep(_paths(spark, sf_dir), [1, 10, 50])


@query
def retrain_trace(spark, sf_dir):
    return training.simulate(_paths(spark, sf_dir), 10, 5)


@query
def nau_boundary_rate(spark, sf_dir):
    return measures.nau_boundary_rate(_paths(spark, sf_dir))


@query
def numeric_unit_share(spark, sf_dir):
    return measures.numeric_unit_share(_long(spark, sf_dir))


@query
def topk_sketches(spark, sf_dir):
    return W.build(_urls(spark, sf_dir).withColumn("var", F.lit("url"))).orderBy(F.desc("n_sample"), "sketch").limit(5).select("sketch", "n_sample")


@query
def rollup_report(spark, sf_dir):
    m = _matched(spark, sf_dir)
    return m.rollup("block_id", "rank").agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


@query
def cube_report(spark, sf_dir):
    e = _t(spark, sf_dir, "events").withColumn("day", F.date_format("ts", "dd"))
    return e.cube("event_type", "day").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))


@query
def miss_rate_change(spark, sf_dir):
    m = training.miss_rates(_paths(spark, sf_dir), _house(spark, sf_dir)).withColumn("p", F.lit(1))
    w = Window.partitionBy("p").orderBy("block_id")  # a row a block of one log
    return m.select("block_id", "n_miss", (F.col("n_miss") - F.lag("n_miss", 1, 0).over(w)).alias("change"), F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("rows_so_far"))


@query
def w_open_all(spark, sf_dir):
    return workloads.open_all(spark, sf_dir)


@query
def w_prod_all(spark, sf_dir):
    return workloads.production_all(spark, sf_dir)


@query
def asof_version(spark, sf_dir):
    versions = training.versions(training.simulate(_paths(spark, sf_dir), 10, 5))
    blocks = _paths(spark, sf_dir).select("block_id").distinct()
    return blocks.join(F.broadcast(versions), F.col("valid_from") <= F.col("block_id")).groupBy("block_id").agg(F.max_by("version", "valid_from").alias("version"))


@query
def interval_errors(spark, sf_dir):
    e = _t(spark, sf_dir, "events")
    pairs = streaming.near(e.where("event_type = 'error'"), e.where("event_type = 'purchase'"), 3600)
    return pairs.select(F.col("a.event_id").alias("error_id"), F.col("b.event_id").alias("purchase_id"))


@query
def session_counts(spark, sf_dir):
    return streaming.sessions(_t(spark, sf_dir, "events"), "6 hours").groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


@query
def tumbling_errors(spark, sf_dir):
    return streaming.tumbling(_t(spark, sf_dir, "events").where("event_type = 'error'")).select(F.date_format("start", "yyyy-MM-dd").alias("day"), "n")


@query
def sliding_errors(spark, sf_dir):
    return streaming.tumbling(_t(spark, sf_dir, "events").where("event_type = 'error'"), "1 day", "6 hours").select(F.date_format("start", "yyyy-MM-dd HH").alias("start"), "n")


@query
def anti_outlier_docs(spark, sf_dir):
    docs = _t(spark, sf_dir, "documents").select("doc_id", "source")
    return docs.join(_t(spark, sf_dir, "labels").select("doc_id"), "doc_id", "left_anti").groupBy("source").agg(F.count("*").alias("n"))


@query
def store_reconstruct(spark, sf_dir):
    c = engine.open_store(spark, sf_dir, "app_log")
    return store.reconstruct(spark, c).select("row_id", F.md5(F.col("line").cast("binary")).alias("line_md5"))


@query
def hit_positions(spark, sf_dir):
    c = engine.open_store(spark, sf_dir, "app_log")
    return hits(spark, c, LogQuery("count", Kw("ERROR") & Frag("user", "point", "8"))).select("block_id", "row_id")


@query
def compression_ratio(spark, sf_dir):
    rows = []
    for log in ("app_log", "ship_log", "order_log", "url_log", "name_log"):
        c = engine.open_store(spark, sf_dir, log)
        raw, kept = measures.raw_bytes(engine.lines(spark, sf_dir, log)), measures.stored_bytes(spark, c.path)
        rows.append((log, raw, kept, raw / max(1, kept)))
    return spark.createDataFrame(rows, "log string, raw_bytes long, stored_bytes long, ratio double")


@query
def overall_table(spark, sf_dir):
    """Seconds for one full-text count by each system, and the store's compression."""
    rows = []
    for log, text in (("app_log", "blk_55f_4241"), ("order_log", "prio=4-NOT"), ("url_log", "example.org")):
        lines = engine.lines(spark, sf_dir, log)
        c = engine.open_store(spark, sf_dir, log)
        gp = global_patterns.build(lines)
        lp = lines.select("block_id", "row_id", F.lit("line").alias("var"), F.col("line").alias("value"))
        for system, f in (("grep", lambda: grep.run(lines, text).count()), ("gp", lambda: global_patterns.count(gp, text).collect()), ("lp", lambda: local_patterns.count(lp, text).collect()), ("two_phase", lambda: run(spark, c, LogQuery("count", Kw(text), prune=True)).collect())):
            rows.append((log, system, measures.seconds(f)))
    return spark.createDataFrame(rows, "log string, system string, seconds double")


@query
def latency_breakdown(spark, sf_dir):
    from .plans.keyword import alignments

    rows = []
    for name in ("P1", "P2", "X1", "S3", "R1"):
        c = engine.open_store(spark, sf_dir, "app_log")
        where = workloads.OPEN[name][1]
        load = measures.seconds(lambda: store.specs(spark, c).count())
        match = measures.seconds(lambda: [alignments(where.text, c, t.template_id) for t in c.templates] if isinstance(where, Kw) else None)
        whole = measures.seconds(lambda: run(spark, c, LogQuery("count", where)).collect())
        rows.append((name, load, match, whole))
    return spark.createDataFrame(rows, "id string, spec_load_s double, pattern_match_s double, search_s double")


@query
def ingest_stream(spark, sf_dir):
    """Lines ingested and missed by the online phase over the event stream."""
    folder = f"{engine.shared_folder(spark)}/ingest-{uuid.uuid4().hex}"
    catalog = engine.open_store(spark, sf_dir, "app_log")
    schema = _t(spark, sf_dir, "events").schema
    raw = spark.readStream.schema(schema).parquet(f"{sf_dir}/events*.parquet")
    lines = raw.select(F.expr("CAST(floor(event_id / 1000) AS BIGINT)").alias("block_id"), F.col("event_id").alias("row_id"), "ts", F.expr(corpora.APP_LINE).alias("line"))
    streaming.ingest(lines, catalog, f"{folder}/out", f"{folder}/checkpoint").awaitTermination()
    return spark.read.parquet(f"{folder}/out/misses/*").agg(F.sum("n").alias("n"), F.sum("n_miss").alias("n_miss"))


@query
def ingest_unlike(spark, sf_dir):
    """All lines, put together again from a store of the first block's catalog that the others were streamed into."""
    folder = f"{engine.shared_folder(spark)}/unlike-{uuid.uuid4().hex}"
    lines = engine.lines(spark, sf_dir, "app_log")
    first = lines.where("block_id = 0")
    catalog = store.write(first, store.learn(first, corpora.TEMPLATES["app_log"]), f"{folder}/first")
    raw = spark.readStream.schema(_t(spark, sf_dir, "events").schema).parquet(f"{sf_dir}/events*.parquet")
    streamed = raw.select(F.expr("CAST(floor(event_id / 1000) AS BIGINT)").alias("block_id"), F.col("event_id").alias("row_id"), "ts", F.expr(corpora.APP_LINE).alias("line"))
    streaming.ingest(streamed, catalog, f"{folder}/out", f"{folder}/checkpoint").awaitTermination()
    catalog.path = f"{folder}/out"
    return store.reconstruct(spark, catalog).select("row_id", F.md5(F.col("line").cast("binary")).alias("line_md5"))


@query
def mined_store(spark, sf_dir):
    """All lines, put together again from a store whose statements were mined, and structures learned, on a sample of them."""
    lines = engine.lines(spark, sf_dir, "app_log")
    sample = logs.sample(lines, 10)
    catalog = store.learn(sample, templates.statements(templates.mine(sample)))
    catalog = store.write(lines, catalog, f"{engine.shared_folder(spark)}/mined-{uuid.uuid4().hex}")
    return store.reconstruct(spark, catalog).select("row_id", F.md5(F.col("line").cast("binary")).alias("line_md5"))


# ---- encodings, bitmaps and filtering in queries ---------------------------------------------------------------------


def _five(spark, sf_dir, how: str) -> DataFrame:
    """(id, value) of the five queries of the encoding study: on text, on integers, or on integers by way of bitmaps."""
    log = engine.open_store(spark, sf_dir, "app_log", "str" if how == "str" else "int")
    run_ = bitmaps.run if how == "bitmap" else run
    parts = [run_(spark, log, LogQuery("count", workloads.OPEN[k][1])).select(F.lit(k).alias("id"), "value") for k in oracles.FIVE]
    return reduce(DataFrame.unionByName, parts)


for _how in ("str", "int", "bitmap"):
    QUERIES[f"e2_{_how}"] = lambda spark, sf_dir, how=_how: _five(spark, sf_dir, how)


@query
def bitmap_density(spark, sf_dir):
    log = engine.open_store(spark, sf_dir, "app_log")
    return reduce(DataFrame.unionByName, [bitmaps.density(spark, log, workloads.OPEN[k][1]).select(F.lit(k).alias("id"), "n_hits", "n_rows") for k in oracles.FIVE])


@query
def agg_multi_var_bitmap(spark, sf_dir):
    where = Kw("ERROR") & Frag("user", "point", "8") & Frag("bytes", "range", (500, None, "left"))
    return bitmaps.run(spark, engine.open_store(spark, sf_dir, "app_log"), LogQuery("sum", where, ("bytes", 0)))


@query
def prune_blocks(spark, sf_dir):
    """The blocks of each template that specifications leave for a range."""
    log = engine.open_store(spark, sf_dir, "app_log")
    kept = [(t.template_id, prune.candidate_blocks(spark, log, Frag("bytes", "range", (34000, None, "neither")), t.template_id, 0)) for t in log.templates if (t.template_id, "bytes") in log.sketches]
    return reduce(DataFrame.unionByName, [blocks.select(F.lit(t).alias("template_id"), "block_id") for t, blocks in kept])


for _name, _pred in (("grep_inner_wildcard", Kw("user=8*bytes: 1")), ("grep_ignore_case", Kw("error WRITER", ignore_case=True)), ("grep_regex", Regex("code=[0-4]$"))):
    QUERIES[_name] = lambda spark, sf_dir, pred=_pred: run(spark, engine.open_store(spark, sf_dir, "app_log"), LogQuery("count", pred, mode="grep")).select("value")


# ---- written baselines -----------------------------------------------------------------------------------------------

_BASELINES: dict[tuple[str, str, str, str], str] = {}


def _baseline(spark, sf_dir, system: str, log: str) -> str:
    """The folder of a baseline's store of a log, written once a session."""
    key = (spark.sparkContext.applicationId, sf_dir, system, log)
    if key not in _BASELINES:
        path = f"{engine.shared_folder(spark)}/{system}-{uuid.uuid4().hex}"
        if log == "path":
            local_patterns.write(_paths(spark, sf_dir), path)
        elif system == "lp":
            local_patterns.write(engine.rendered(spark, sf_dir, log).select("block_id", "row_id", F.lit("line").alias("var"), F.col("line").alias("value")), path)
        else:
            global_patterns.write(engine.rendered(spark, sf_dir, log), path)
        _BASELINES[key] = path
    return _BASELINES[key]


@query
def gp_stored_point(spark, sf_dir):
    return global_patterns.count(global_patterns.opened(spark, _baseline(spark, sf_dir, "gp", "app_log")), "failed blk_55f_4241")


@query
def lp_stored_count(spark, sf_dir):
    return local_patterns.stored_count(spark, _baseline(spark, sf_dir, "lp", "path"), "part-0069")


@query
def systems_table(spark, sf_dir):
    """Of each log and system: compression, ingestion and a full-text count, as shares of the log's best, and the speed-up."""
    rows = []
    for log, text in (("app_log", "blk_55f_4241"), ("order_log", "prio=4-NOT"), ("url_log", "example.org"), ("name_log", "Customer#000000042")):
        raw = measures.raw_bytes(engine.rendered(spark, sf_dir, log))
        ingest = {s: measures.seconds(f) for s, f in (("gp", lambda: _baseline(spark, sf_dir, "gp", log)), ("lp", lambda: _baseline(spark, sf_dir, "lp", log)), ("two_phase", lambda: engine.open_store(spark, sf_dir, log)))}
        paths = {"gp": _baseline(spark, sf_dir, "gp", log), "lp": _baseline(spark, sf_dir, "lp", log), "two_phase": engine.open_store(spark, sf_dir, log).path}
        asked = {
            "gp": lambda: global_patterns.count(global_patterns.opened(spark, paths["gp"]), text).collect(),
            "lp": lambda: local_patterns.stored_count(spark, paths["lp"], text).collect(),
            "two_phase": lambda: run(spark, engine.open_store(spark, sf_dir, log), LogQuery("count", Kw(text))).collect(),
        }
        for s, f in asked.items():
            f()  # warm
            rows.append((log, s, raw / max(1, measures.stored_bytes(spark, paths[s])), raw / 1e6 / max(ingest[s], 1e-3), measures.seconds(f)))
    table = spark.createDataFrame(rows, "log string, system string, ratio double, mb_per_s double, seconds double")
    own = table.where("system = 'two_phase'").select("log", F.col("seconds").alias("_own"))
    return measures.relative_to_best(table, "log", "ratio").join(own, "log").withColumn("speed_up", F.col("seconds") / F.col("_own")).drop("_own")


# ---- further relational forms ----------------------------------------------------------------------------------------


@query
def quantiles_by_type(spark, sf_dir):
    e = _t(spark, sf_dir, "events")
    types = e.agg(F.approx_count_distinct("event_type").cast("int").alias("types"))
    each = e.groupBy("event_type").agg(F.round(F.percentile("value", 0.5) * 1000).cast("long").alias("p50"), F.round(F.percentile("value", 0.9) * 1000).cast("long").alias("p90"), F.count_distinct("user_id").alias("users"))
    return each.join(F.broadcast(types))


@query
def pivot_by_day(spark, sf_dir):
    e = _t(spark, sf_dir, "events").withColumn("day", F.date_format("ts", "dd"))
    return e.groupBy("day").pivot("event_type", ["view", "click", "purchase", "signup", "error"]).agg(F.count(F.lit(1))).na.fill(0)


@query
def grouping_sets_report(spark, sf_dir):
    e = _t(spark, sf_dir, "events").withColumn("day", F.date_format("ts", "dd"))
    return e.groupingSets([[F.col("event_type")], [F.col("day")], []], F.col("event_type"), F.col("day")).agg(F.count("*").alias("n"))


@query
def moving_miss(spark, sf_dir):
    m = training.miss_rates(_paths(spark, sf_dir), _house(spark, sf_dir)).withColumn("p", F.lit(1))
    return m.select("block_id", F.round(F.avg("n_miss").over(Window.partitionBy("p").orderBy("block_id").rowsBetween(-2, 0)) * 1000).cast("long").alias("moving"))


@query
def ntile_values(spark, sf_dir):
    tile = F.ntile(4).over(Window.partitionBy("event_type").orderBy("value", "event_id"))
    return _t(spark, sf_dir, "events").withColumn("tile", tile).groupBy("event_type", "tile").agg(F.count("*").alias("n"), F.min("value").alias("least"))


@query
def errors_before(spark, sf_dir):
    """How many errors a user has had in the day up to each error."""
    e = _t(spark, sf_dir, "events").where("event_type = 'error'").withColumn("s", F.col("ts").cast("timestamp").cast("long"))
    return e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-86400, 0)).alias("n"))


def _rows_of(spark, sf_dir, pred) -> DataFrame:
    return hits(spark, engine.open_store(spark, sf_dir, "app_log"), LogQuery("count", pred)).select("row_id")


@query
def hits_intersect(spark, sf_dir):
    return _rows_of(spark, sf_dir, Kw("ERROR")).intersect(_rows_of(spark, sf_dir, Frag("user", "point", "8")))


@query
def hits_except(spark, sf_dir):
    return _rows_of(spark, sf_dir, Kw("ERROR")).exceptAll(_rows_of(spark, sf_dir, Kw("ERROR") & Frag("user", "point", "8")))


@query
def warehouse_changes(spark, sf_dir):
    """Structures of early and of late blocks side by side."""
    p = _paths(spark, sf_dir).withColumn("sketch", sketch.nau_seq("value"))
    counted = lambda rows, name: rows.groupBy("sketch").agg(F.count("*").alias(name))
    return counted(p.where("block_id < 3"), "n_old").join(counted(p.where("block_id >= 7"), "n_new"), "sketch", "full_outer").na.fill(0)


@query
def variant_props(spark, sf_dir):
    k = F.variant_get(F.parse_json("props"), "$.k", "int")
    return _t(spark, sf_dir, "events").groupBy("event_type").agg(F.sum(k).cast("long").alias("k"))


@query
def file_formats(spark, sf_dir):
    """Events written as CSV, JSON and ORC and read again."""
    folder, e, parts = f"{engine.shared_folder(spark)}/formats-{uuid.uuid4().hex}", _t(spark, sf_dir, "events"), []
    for kind in ("csv", "json", "orc"):
        e.write.format(kind).save(f"{folder}/{kind}")
        back = spark.read.schema(e.schema).format(kind).load(f"{folder}/{kind}")
        parts.append(back.agg(F.lit(kind).alias("format"), F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents")))
    return reduce(DataFrame.unionByName, parts)


@query
def stream_dedup(spark, sf_dir):
    """Events that arrive twice, once each."""
    stream = lambda: spark.readStream.schema(_t(spark, sf_dir, "events").schema).parquet(f"{sf_dir}/events*.parquet")
    twice = streaming.deduplicated(stream().unionByName(stream())).select("event_id")
    rows = streaming.drained(spark, twice, f"{engine.shared_folder(spark)}/dedup-{uuid.uuid4().hex}")
    return rows.agg(F.count("*").alias("n"), F.count_distinct("event_id").alias("ids"))


@query
def stream_static_join(spark, sf_dir):
    """Streamed events with the segment of their user from a table at rest."""
    stream = spark.readStream.schema(_t(spark, sf_dir, "events").schema).parquet(f"{sf_dir}/events*.parquet")
    joined = stream.join(_t(spark, sf_dir, "customer"), F.col("user_id") == F.col("c_custkey")).select(F.col("c_mktsegment").alias("segment"))
    rows = streaming.drained(spark, joined, f"{engine.shared_folder(spark)}/joined-{uuid.uuid4().hex}")
    return rows.groupBy("segment").agg(F.count("*").alias("n"))


# ---- studies of variants ---------------------------------------------------------------------------------------------

for _form in studies.CHECKED:
    QUERIES[f"five_{_form}"] = lambda spark, sf_dir, form=_form: studies.five(spark, sf_dir, form)
    ORACLES[f"five_{_form}"] = oracles.ORACLES["e2_int"]
QUERIES |= {
    "three_versioned": studies.versioned_three,
    "variant_costs": studies.costs,
    "main_only_urls": studies.main_only_urls,
    "speed_by_kind": studies.speed_by_kind,
    "bitmap_forms": studies.bitmap_forms,
    "bitmap_costs": studies.bitmap_costs,
    "versioned_table": studies.versioned_table,
}


@query
def versioned_reconstruct(spark, sf_dir):
    rows = versions.reconstruct(spark, studies.versioned(spark, sf_dir))
    return rows.select("row_id", F.md5(F.col("line").cast("binary")).alias("line_md5"))


@query
def mean_speed_ups(spark, sf_dir):
    """How much faster the store is than each system over all logs: ratios by log, then their mean."""
    return measures.mean_speed_up(systems_table(spark, sf_dir), "two_phase")


@query
def prefix_squeeze_arrow(spark, sf_dir):
    return _count(_order_keys(spark, sf_dir), numeric.prefix_squeeze_arrow(F.col("x"), "4"))


@query
def sql_functions(spark, sf_dir):
    """Orders whose priority has a structure with a space, by the session's SQL functions alone."""
    sqlfuncs.register(spark)
    _t(spark, sf_dir, "orders").createOrReplaceTempView("_sqlfuncs_orders")
    return spark.sql("SELECT nau_seq(o_orderpriority) AS sketch, type_mask(o_orderpriority) AS mask, count(*) AS n, count_if(int_suffix(o_orderkey, '05')) AS n_suffix, count_if(int_prefix(o_orderkey, '4')) AS n_prefix FROM _sqlfuncs_orders GROUP BY 1, 2")


@query
def shred_udtf(spark, sf_dir):
    """Fragments of the error lines by the table function: how many of each unit."""
    sqlfuncs.register_shred(spark, store.Catalog(templates.declared(corpora.TEMPLATES["app_log"]), {}))
    engine.lines(spark, sf_dir, "app_log").where("line LIKE '%ERROR writer%'").createOrReplaceTempView("_udtf_lines")
    return spark.sql("SELECT s.template_id, s.var, s.slot, count(*) AS n FROM _udtf_lines, LATERAL shred_line(line) s GROUP BY 1, 2, 3")


@query
def stream_specs(spark, sf_dir):
    """Specifications of the path variable as the running state of a stream, by block."""
    stream = spark.readStream.schema(_t(spark, sf_dir, "events").schema).parquet(f"{sf_dir}/events*.parquet")
    paths = stream.where("event_type IN ('view', 'click')").select(F.expr("CAST(floor(event_id / 1000) AS BIGINT)").alias("block_id"), F.expr(corpora.PATH).alias("value"))
    each = paths.select("block_id", sketch.nau_seq("value").alias("sketch"), F.posexplode(sketch.fragments("value")).alias("slot", "fragment"))
    state = each.groupBy("block_id", "sketch", "slot").agg(*spec.stats(F.col("fragment")))
    rows = streaming.latest(spark, state, f"{engine.shared_folder(spark)}/specs-{uuid.uuid4().hex}")
    return spec.finish(rows).select("block_id", "sketch", "slot", "n", "is_const", "type_mask", "max_len", "min_len")


@query
def stream_alarms(spark, sf_dir):
    """Batches of a stream that miss too many lines under a catalog of the first statement alone."""
    folder = f"{engine.shared_folder(spark)}/alarm-{uuid.uuid4().hex}"
    lines = engine.lines(spark, sf_dir, "app_log")
    first = lines.where("block_id = 0")
    catalog = store.write(first, store.learn(first, corpora.TEMPLATES["app_log"][:1]), f"{folder}/first")
    raw = spark.readStream.schema(_t(spark, sf_dir, "events").schema).parquet(f"{sf_dir}/events*.parquet")
    streamed = raw.where("event_type <> 'view'").select(F.expr("CAST(floor(event_id / 1000) AS BIGINT)").alias("block_id"), F.col("event_id").alias("row_id"), "ts", F.expr(corpora.APP_LINE).alias("line"))
    streaming.ingest(streamed, catalog, f"{folder}/out", f"{folder}/checkpoint").awaitTermination()
    return streaming.alarms(spark.read.parquet(f"{folder}/out/misses")).agg(F.sum("n").alias("n"), F.sum("n_miss").alias("n_miss"))

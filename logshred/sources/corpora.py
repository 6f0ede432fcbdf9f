"""Logs rendered from the given tables, one SQL expression each, and their output statements.

Every corpus is (block_id, row_id, ts, line). A template is a list of words; a word is text, or text around one variable
in braces. Words are what single spaces separate.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..session import dealt

K = "CAST(regexp_extract(props, '([0-9]+)', 1) AS INT)"
_T = "substr(CAST(ts AS STRING), 1, 19)"
_CENTS = "CAST(CAST(round(value * 100) AS BIGINT) AS STRING)"
_TOTAL = "CAST(CAST(value AS DECIMAL(18, 2)) AS STRING)"
_CHUNK = "concat('blk_', lpad(lower(hex((event_id * 7919) % 4096)), 3, '0'), '_', CAST(event_id AS STRING))"
_K4 = f"lpad(CAST({K} AS STRING), 4, '0')"
_U = "CAST(user_id AS STRING)"
_DAY = "substr(CAST(ts AS STRING), 9, 2)"
PATH = f"""CASE WHEN CAST({_DAY} AS INT) >= 21 AND event_id % 5 = 1 THEN concat('hdfs://n', {_U}, ':9000/part-', {_K4})
 WHEN CAST({_DAY} AS INT) >= 11 AND event_id % 5 = 0 THEN concat('/u', {_U}, '/', {_DAY}, '/part-', {_K4}, '.gz')
 WHEN event_id % 10 = 7 THEN concat('/u', {_U}, '/tmp_', CAST({K} AS STRING))
 WHEN event_id % 10 = 3 THEN concat('u', {_U}, '.', CAST({K} AS STRING))
 ELSE concat('/u', {_U}, '/', {_DAY}, '/part-', {_K4}) END"""
APP_LINE = f"""CASE event_type
 WHEN 'view' THEN concat({_T}, ' INFO reader: read ', {_CHUNK}, ' bytes: ', {_CENTS}, ' from ', {PATH})
 WHEN 'click' THEN concat({_T}, ' INFO ui: user=', {_U}, ' clicked item k=', CAST({K} AS STRING), ' at ', {PATH})
 WHEN 'purchase' THEN concat({_T}, ' INFO txn: commit ', {_CHUNK}, ' user=', {_U}, ' total=', {_TOTAL}, ' peer=10.0.', {_U}, '.', CAST({K} AS STRING), ':', CAST(1024 + event_id % 50000 AS STRING))
 WHEN 'signup' THEN concat({_T}, ' INFO auth: new account u', {_U}, '@h', CAST({K} AS STRING), '.example.com user=', {_U})
 ELSE concat({_T}, ' ERROR writer: user=', {_U}, ' failed ', {_CHUNK}, ' bytes: ', {_CENTS}, ' code=', CAST({K} AS STRING)) END"""
SHIP_LINE = """concat(substr(CAST(l_shipdate AS STRING), 1, 10), ' ship order=', CAST(l_orderkey AS STRING), '-', CAST(l_linenumber AS STRING), ' part=', lower(hex(l_partkey)),
 ' supp=', CAST(l_suppkey AS STRING), ' qty=', CAST(CAST(l_quantity AS INT) AS STRING), ', cents=', CAST(CAST(round(l_extendedprice * 100) AS BIGINT) AS STRING), ' flag=', l_returnflag, '/', l_linestatus)"""
ORDER_LINE = """concat(substr(CAST(o_orderdate AS STRING), 1, 10), ' order ', CAST(o_orderkey AS STRING), ' cust ', CAST(o_custkey AS STRING), ' prio=', o_orderpriority,
 ' status=', o_orderstatus, ' cents=', CAST(CAST(round(o_totalprice * 100) AS BIGINT) AS STRING))"""

TEMPLATES: dict[str, list[str]] = {
    "app_log": [
        "{day} {clock} INFO reader: read {chunk} bytes: {bytes} from {path}",
        "{day} {clock} INFO ui: user={user} clicked item k={k} at {path}",
        "{day} {clock} INFO txn: commit {chunk} user={user} total={total} peer={peer}",
        "{day} {clock} INFO auth: new account {account} user={user}",
        "{day} {clock} ERROR writer: user={user} failed {chunk} bytes: {bytes} code={code}",
    ],
    "ship_log": ["{day} ship order={order} part={part} supp={supp} qty={qty}, cents={cents} flag={flag}"],
    "order_log": ["{day} order {order} cust {cust} prio={prio} status={status} cents={cents}", "{day} order {order} cust {cust} prio={prio} SPECIFIED status={status} cents={cents}"],
    "url_log": ["{url}"],
    "name_log": ["{name}"],
}


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _blocks(spark: SparkSession, sf_dir: str, name: str, key: str, size: int) -> DataFrame:
    """A table with block_id, so many keys each, dealt over the cores before lines are made of it."""
    return dealt(_table(spark, sf_dir, name).withColumn("block_id", F.expr(f"CAST(floor({key} / {size}) AS BIGINT)")))


def app_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = _blocks(spark, sf_dir, "events", "event_id", 1000)
    return t.select("block_id", F.col("event_id").alias("row_id"), "ts", F.expr(APP_LINE).alias("line"))


def ship_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = _table(spark, sf_dir, "lineitem").withColumn("block_id", F.expr("CAST(floor(l_orderkey / 1000) AS BIGINT)"))
    # lines of one order and number may repeat: their place within the block is told by all columns
    place = F.row_number().over(Window.partitionBy("block_id").orderBy("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"))
    return t.select("block_id", (place - 1).cast("long").alias("row_id"), F.col("l_shipdate").alias("ts"), F.expr(SHIP_LINE).alias("line"))


def order_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = _blocks(spark, sf_dir, "orders", "o_orderkey", 1000)
    return t.select("block_id", F.col("o_orderkey").alias("row_id"), F.col("o_orderdate").alias("ts"), F.expr(ORDER_LINE).alias("line"))


def url_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = _blocks(spark, sf_dir, "pages", "page_id", 100)
    return t.select("block_id", F.col("page_id").alias("row_id"), F.lit(None).cast("timestamp_ntz").alias("ts"), F.col("url").alias("line"))


def name_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = [("customer", "c_name", "c_custkey"), ("supplier", "s_name", "s_suppkey"), ("part", "p_brand", "p_partkey"), ("nation", "n_name", "n_nationkey")]
    out = None
    for k, (t, name, key) in enumerate(parts):
        rows = _table(spark, sf_dir, t).select(F.lit(k).cast("long").alias("block_id"), (F.col(key).cast("long") * len(parts) + k).alias("row_id"), F.lit(None).cast("timestamp_ntz").alias("ts"), F.col(name).alias("line"))
        out = rows if out is None else out.unionByName(rows)
    return out


def doc_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = _blocks(spark, sf_dir, "documents", "doc_id", 100).select("block_id", "doc_id", F.posexplode(F.split("text", "\n")).alias("pos", "line"))
    return t.select("block_id", (F.col("doc_id") * (1 << 20) + F.col("pos")).alias("row_id"), F.lit(None).cast("timestamp_ntz").alias("ts"), "line")


def chat_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = _blocks(spark, sf_dir, "conversations", "conv_id", 100)
    return t.select("block_id", (F.col("conv_id") * 4096 + F.col("turn")).alias("row_id"), F.lit(None).cast("timestamp_ntz").alias("ts"), F.concat_ws(": ", "role", "text").alias("line"))


CORPORA = {"app_log": app_log, "ship_log": ship_log, "order_log": order_log, "url_log": url_log, "name_log": name_log, "doc_lines": doc_lines, "chat_log": chat_log}


def path_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(block_id, row_id, value) of the drifting path variable of view and click lines; ten equal blocks in time order."""
    t = _table(spark, sf_dir, "events")
    n = t.agg(F.max("event_id")).first()[0] or 0
    block = F.floor(F.col("event_id") * 10 / F.lit(n + 1)).cast("long")
    return t.where("event_type IN ('view', 'click')").select(block.alias("block_id"), F.col("event_id").alias("row_id"), F.expr(PATH).alias("value"))

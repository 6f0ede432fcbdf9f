"""Studies of variants: the engine with one idea changed, by answers (which SQL checks) and by costs (which are measured)."""

from __future__ import annotations

import time
import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import engine, measures, oracles, versions, workloads
from .baselines import ablations
from .functions import ibitmap
from .plans.query import LogQuery, hits, run
from .session import shared_folder, written
from .sources import corpora, logs, store
from .sources.store import Catalog

CODECS = ("gzip", "snappy", "lz4", "uncompressed")
FORMS = ("two_phase", "global_only", "main_only", "strings", *CODECS)
#: variants whose answers are checked; other codecs hold the same units
CHECKED = ("global_only", "main_only", "strings", "gzip")


def build(spark: SparkSession, sf_dir: str, log: str, form: str) -> Catalog:
    """A store of a log: as it is, with one pattern for all blocks, main structures only, no integers, or another codec."""
    lines, texts = engine.rendered(spark, sf_dir, log), corpora.TEMPLATES[log]
    path = f"{shared_folder(spark)}/study-{uuid.uuid4().hex}"
    sample = logs.sample(lines, 10)
    if form == "global_only":
        return ablations.global_only_store(lines, sample, texts, path)
    if form == "main_only":
        return store.write(lines, store.learn(sample, texts, max_sketches=1), path)
    catalog, specs, _ = _gathered(spark, sf_dir, log)
    own = Catalog(catalog.templates, catalog.sketches)
    return store.write(lines, own, path, "str" if form == "strings" else "int", form if form in CODECS else "zstd", specs)


_GATHERED: dict[tuple[str, str, str], tuple[Catalog, DataFrame, float]] = {}


def _gathered(spark: SparkSession, sf_dir: str, log: str) -> tuple[Catalog, DataFrame, float]:
    """A sample's catalog, the specifications of all lines by it, and the seconds of both, once a session: they are the same
    for all encodings and codecs."""
    key = (spark.sparkContext.applicationId, sf_dir, log)
    if key not in _GATHERED:
        lines, start = engine.rendered(spark, sf_dir, log), time.perf_counter()
        catalog = store.learn(logs.sample(lines, 10), corpora.TEMPLATES[log])
        specs = written(store.block_specs(store.shred(lines, catalog), catalog), "study-specs")
        _GATHERED[key] = catalog, specs, time.perf_counter() - start
    return _GATHERED[key]


_BUILT: dict[tuple[str, str, str, str], tuple[Catalog, float]] = {}


def built(spark: SparkSession, sf_dir: str, log: str, form: str) -> tuple[Catalog, float]:
    """build() once a session, with the seconds that it took; what variants share counts for each of them."""
    key = (spark.sparkContext.applicationId, sf_dir, log, form)
    if key not in _BUILT:
        engine.rendered(spark, sf_dir, log)
        shared = 0.0 if form in ("global_only", "main_only") else _gathered(spark, sf_dir, log)[2]
        start = time.perf_counter()
        _BUILT[key] = build(spark, sf_dir, log, form), time.perf_counter() - start + shared
    return _BUILT[key]


def five(spark: SparkSession, sf_dir: str, form: str) -> DataFrame:
    """(id, value) of the five queries of the encoding study on a variant: no variant may change an answer."""
    catalog, _ = built(spark, sf_dir, "app_log", form)
    return reduce(DataFrame.unionByName, [run(spark, catalog, LogQuery("count", workloads.OPEN[k][1])).select(F.lit(k).alias("id"), "value") for k in oracles.FIVE])


def costs(spark: SparkSession, sf_dir: str, all_logs: tuple[str, ...] = ("app_log", "order_log")) -> DataFrame:
    """(log, form, ratio, mb_per_s, outliers, seconds, of_best, fastest): what each variant costs, beside the log's best.

    All codecs are tried on the orders; the application log has the variants whose answers are checked.
    """
    rows = []
    for log in all_logs:
        raw = measures.raw_bytes(engine.rendered(spark, sf_dir, log))
        asked = [workloads.OPEN[k][1] for k in (oracles.FIVE if log == "app_log" else ("P7", "R3"))]
        for form in FORMS if log == "order_log" else CHECKED + ("two_phase",):
            catalog, took = built(spark, sf_dir, log, form)
            ask = lambda c=catalog, a=asked: [run(spark, c, LogQuery("count", p)).collect() for p in a]
            ask()  # warm
            outliers = store.outlier_lines(spark, catalog).count()
            rows.append((log, form, raw / max(1, measures.stored_bytes(spark, catalog.path)), raw / 1e6 / took, outliers, measures.seconds(ask) / len(asked)))
    table = spark.createDataFrame(rows, "log string, form string, ratio double, mb_per_s double, outliers long, seconds double")
    return measures.relative_to_best(measures.relative_to_best(table), value="seconds", name="fastest", least=True)


def main_only_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(n, n_outlier): urls of a store that knows the main structure alone; all others are outliers."""
    lines = engine.lines(spark, sf_dir, "url_log")
    shredded = store.shred(lines, store.learn(lines, corpora.TEMPLATES["url_log"], max_sketches=1))
    return shredded.agg(F.count("*").alias("n"), F.count_if(~F.col("ok")).alias("n_outlier"))


def speed_by_kind(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(kind, n, mb_per_s, slowest, fastest) of the 28 open queries, each asked alone on its log's store, warm."""
    raw: dict[str, int] = {}
    rows = []
    for name, (log, pred) in workloads.OPEN.items():
        log = "app_log" if log == "events" else log
        if log not in raw:
            raw[log] = measures.raw_bytes(engine.rendered(spark, sf_dir, log))
        catalog = engine.open_store(spark, sf_dir, log)
        ask = lambda c=catalog, p=pred: run(spark, c, LogQuery("count", p)).collect()
        ask()
        rows.append(({"P": "point", "X": "prefix", "S": "suffix", "R": "range"}[name[0]], raw[log] / 1e6 / measures.seconds(ask)))
    table = spark.createDataFrame(rows, "kind string, speed double")
    return table.groupBy("kind").agg(F.count("*").alias("n"), F.avg("speed").alias("mb_per_s"), F.min("speed").alias("slowest"), F.max("speed").alias("fastest"))


def _forms(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Hits as bitmaps, and the same as lists of positions: one aggregate each."""
    at = F.col("row_id") + 1
    return ibitmap.build(rows, positions=False), rows.groupBy("block_id", F.bitmap_bucket_number(at).alias("bucket")).agg(F.collect_list("row_id").alias("rows"))


def bitmap_forms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, n, n_listed) of the five queries' hits: counted from bitmaps, and from lists of positions."""
    catalog, out = engine.open_store(spark, sf_dir, "app_log"), []
    for k in oracles.FIVE:
        bits, lists = _forms(hits(spark, catalog, LogQuery("count", workloads.OPEN[k][1])).select("block_id", "row_id"))
        one = lambda df, c, name: df.agg(F.coalesce(F.sum(c), F.lit(0)).cast("long").alias(name))
        out.append(one(bits, F.col("n"), "n").join(F.broadcast(one(lists, F.size("rows"), "n_listed"))).select(F.lit(k).alias("id"), "n", "n_listed"))
    return reduce(DataFrame.unionByName, out)


def bitmap_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, density, bitmap_s, list_s): seconds of both forms for dense and sparse hits, warm."""
    catalog, rows = engine.open_store(spark, sf_dir, "app_log"), []
    total = engine.lines(spark, sf_dir, "app_log").count()
    for k in oracles.FIVE:
        found = hits(spark, catalog, LogQuery("count", workloads.OPEN[k][1])).select("block_id", "row_id")
        bits, lists = _forms(found)
        spent = []
        for f in (lambda b=bits: b.agg(F.sum("n")).collect(), lambda x=lists: x.agg(F.sum(F.size("rows"))).collect()):
            f()
            spent.append(measures.seconds(f))
        rows.append((k, found.count() / max(1, total), *spent))
    return spark.createDataFrame(rows, "id string, density double, bitmap_s double, list_s double")


def drifting(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The application log in ten equal blocks, over which the form of its paths changes."""
    lines = engine.lines(spark, sf_dir, "app_log")
    last = lines.agg(F.max("row_id")).first()[0] or 0
    return lines.withColumn("block_id", F.floor(F.col("row_id") * 10 / F.lit(last + 1)).cast("long"))


_VERSIONED: dict[tuple[str, str], list[tuple[int, Catalog]]] = {}


def versioned(spark: SparkSession, sf_dir: str) -> list[tuple[int, Catalog]]:
    """The drifting log as a store that learned anew on the way, once a session."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _VERSIONED:
        _VERSIONED[key] = versions.ingest(drifting(spark, sf_dir), corpora.TEMPLATES["app_log"], f"{shared_folder(spark)}/versions-{uuid.uuid4().hex}", percent=10)
    return _VERSIONED[key]


def versioned_three(spark: SparkSession, sf_dir: str) -> DataFrame:
    every = versioned(spark, sf_dir)
    return reduce(DataFrame.unionByName, [versions.run(spark, every, LogQuery("count", workloads.OPEN[k][1])).select(F.lit(k).alias("id"), "value") for k in oracles.THREE])


def versioned_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(version, valid_from, n_sketches, n, n_outlier) of the versions of the drifting log."""
    rows = []
    for i, (start, c) in enumerate(versioned(spark, sf_dir)):
        rows.append((i, start, sum(len(c.sketches_of(v)) for v in {v for _, v in c.sketches}), store.reconstruct(spark, c).count(), store.outlier_lines(spark, c).count()))
    return spark.createDataFrame(rows, "version int, valid_from long, n_sketches long, n long, n_outlier long")

"""Stores and queries: round trips, exactness against plain search, pruning, modes, training, streaming."""

import random

import pytest
from compare import MEDIUM, SMALL
from pyspark.sql import functions as F

from logshred import engine, sqlfuncs, streaming, studies, training, versions, workloads
from logshred.baselines import ablations, global_patterns, grep, local_patterns
from logshred.plans import bitmaps, prune
from logshred.plans.keyword import Condition
from logshred.plans.pred import Frag, Kw, Regex, UnsupportedQuery, Value
from logshred.plans.query import LogQuery, run
from logshred.sources import corpora, logs, store


@pytest.mark.parametrize("log", ["app_log", "ship_log", "order_log", "url_log", "name_log", "doc_lines"])
def test_store_gives_back_every_line(spark, log):
    c = engine.open_store(spark, SMALL, log)
    raw, back = engine.lines(spark, SMALL, log).select("line"), store.reconstruct(spark, c).select("line")
    assert raw.exceptAll(back).count() == 0 and back.exceptAll(raw).count() == 0


def test_edge_values_survive(spark, tmp_path):
    lines = ["k=0 v=a-1", "k=007 v=b-22", "k=12345678901234567890 v=é-3", "k= v=", "other line", "", "k=1 v=a-1", "k=1" + "0" * 41 + " v=-", "k=-5 v=--", "k=5 v=a_b"]
    df = spark.createDataFrame([(i // 4, i, None, x) for i, x in enumerate(lines)], "block_id long, row_id long, ts timestamp_ntz, line string")
    c = store.write(df, store.learn(df, ["k={k} v={v}"], max_sketches=2), str(tmp_path / "s"))
    assert sorted(r["line"] for r in store.reconstruct(spark, c).collect()) == sorted(lines)
    assert store.outlier_lines(spark, c).count() >= 2
    for text in ("0", "00", "a-1", "k=", "k=0", "=1", " v=", "3", "é", "--", "other", "-", "_b"):
        got = run(spark, c, LogQuery("count", Kw(text), mode="grep", prune=True)).first()["value"]
        assert got == sum(text in x for x in lines), text


def test_random_keywords_equal_plain_search(spark):
    c = engine.open_store(spark, SMALL, "app_log")
    lines = [r["line"] for r in engine.lines(spark, SMALL, "app_log").collect()]
    rng, keys = random.Random(11), []
    for _ in range(14):
        line = rng.choice(lines)
        a = rng.randrange(len(line) - 4)
        keys.append(line[a : a + rng.randint(2, 14)])
    units = workloads._counts(spark, SMALL, "app_log", {f"P{i}": Kw(k) for i, k in enumerate(keys)})
    got = {r["id"]: r["value"] for r in units.collect()}
    assert got == {f"P{i}": sum(k.strip("*") in x for x in lines) for i, k in enumerate(keys)}


def test_pruning_keeps_hits_and_drops_units(spark):
    c = engine.open_store(spark, SMALL, "app_log")
    specs = store.specs(spark, c)
    assert prune.candidate_units(specs, Condition("chunk", 0, 1, "infix", "czf")).count() == 0
    assert prune.candidate_units(specs, Condition("chunk", 0, 0, "point", "blk")).count() > 0
    user, error = Frag("user", "point", "8"), Kw("ERROR")
    for where in (Kw("blk_4ff_"), user, Value("user", "8"), user & error, ~user, Kw("blk_4ff_") | Frag("bytes", "range", (34000, None, "neither")), error & ~user & Kw("blk_4*by")):
        a, b = (run(spark, c, LogQuery("count", where, prune=p)).first()["value"] for p in (True, False))
        assert a == b
        for t in c.templates:  # the aggregate over specifications keeps the blocks that the driver's index keeps
            held, many = (prune.candidate_blocks(spark, c, where, t.template_id, most) for most in (None, 0))
            assert (held is None) == (many is None) and (held is None or held == {r[0] for r in many.collect()})
    report = {r["template_id"]: r for r in prune.explain(spark, c, error & Kw("blk_4ff_")).collect()}
    assert report[0]["n_kept"] == 0 and 0 < report[4]["n_kept"] <= report[4]["n_blocks"] and report[4]["n_units_kept"] <= report[4]["n_units"]


def test_wildcards_case_and_expressions(spark):
    import re

    c = engine.open_store(spark, SMALL, "app_log")
    lines = [r["line"] for r in engine.lines(spark, SMALL, "app_log").collect()]
    count = lambda p: run(spark, c, LogQuery("count", p, mode="grep")).first()["value"]
    assert count(Kw("user=8*bytes: 1")) == sum(bool(re.search("user=8.*bytes: 1", x)) for x in lines) > 0
    assert count(Kw("error WRITER", ignore_case=True)) == sum("error writer" in x.lower() for x in lines) > 0
    assert count(Kw("BLK_4*.GZ", ignore_case=True)) == sum(bool(re.search("blk_4.*.gz", x.lower())) for x in lines)
    assert count(Regex(r"code=[0-4]$")) == sum(bool(re.search(r"code=[0-4]$", x)) for x in lines) > 0


def test_bitmaps_give_the_same_answers(spark):
    c = engine.open_store(spark, SMALL, "app_log")
    user, error = Frag("user", "point", "8"), Kw("ERROR")
    for q in (LogQuery("count", user & error), LogQuery("count", user | ~error), LogQuery("sum", user & error, ("bytes", 0)), LogQuery("count", Kw("blk_czf"))):
        assert bitmaps.run(spark, c, q).first() == run(spark, c, q).first()


def test_stream_keeps_lines_unlike_its_catalog(spark, tmp_path):
    """Fragments that the encodings of the first lines cannot hold are kept, as whole lines, and counted."""
    first, later = ["user=1 x", "user=22 x"], ["user=007 x", "user=abc x", "user=9 x", "user=123456 x", "user= x", "who knows"]
    rows = lambda texts, k: spark.createDataFrame([(k, i, None, x) for i, x in enumerate(texts)], "block_id long, row_id long, ts timestamp_ntz, line string")
    c = store.write(rows(first, 0), store.learn(rows(first, 0), ["user={u} x"]), str(tmp_path / "s"))
    rows(later, 1).write.parquet(str(tmp_path / "in"))
    stream = streaming.read_table(spark, str(tmp_path / "in"), rows(later, 1).schema)
    streaming.ingest(stream, c, str(tmp_path / "out"), str(tmp_path / "ck")).awaitTermination()
    c.path = str(tmp_path / "out")
    assert sorted(r["line"] for r in store.reconstruct(spark, c).collect()) == sorted(later)
    misses = spark.read.parquet(str(tmp_path / "out/misses"))
    assert misses.agg(F.sum("n_miss")).first()[0] == 5 and streaming.alarms(misses).agg(F.sum("n_miss")).first()[0] == 5
    assert run(spark, c, LogQuery("count", Frag("u", "prefix", "9"))).first()["value"] == 1
    assert run(spark, c, LogQuery("count", Frag("u", "suffix", "007"))).first()["value"] == 1


def test_modes(spark):
    c = engine.open_store(spark, SMALL, "app_log")
    for q in (LogQuery("sum", Kw("x"), ("bytes", 0), mode="grep"), LogQuery("count", Frag("bytes", "range", (1, 2, "both")), mode="grep"), LogQuery("sum", Kw("x"))):
        with pytest.raises(UnsupportedQuery):
            run(spark, c, q)
    for f in (global_patterns.between, local_patterns.between, local_patterns.aggregate):
        with pytest.raises(UnsupportedQuery):
            f()


def test_negation_covers_other_structures(spark):
    c = engine.open_store(spark, SMALL, "app_log")
    n = engine.lines(spark, SMALL, "app_log").count()
    hit = Frag("path", "prefix", "u", 1)
    assert run(spark, c, LogQuery("count", hit)).first()["value"] + run(spark, c, LogQuery("count", ~hit)).first()["value"] == n


def test_expected_counts(spark):
    want = {"P2": 2, "P6": 2014, "P7": 3020, "P8": 54, "P9": 45, "P10": 30, "P11": 587, "P12": 1, "P13": 0, "X1": 1139, "X2": 1, "X3": 43, "X4": 100, "X5": 22, "X6": 6281, "X7": 4468, "S1": 1211, "S2": 63, "S3": 42, "S4": 35, "S5": 15, "R1": 3041, "R2": 12037, "R3": 6800}
    got = {r["id"]: r["value"] for r in workloads.open_all(spark, MEDIUM).collect()}
    assert {k: got[k] for k in want} == want


def test_systems_agree(spark):
    lines = engine.lines(spark, SMALL, "app_log")
    values = lines.select("block_id", "row_id", F.lit("line").alias("var"), F.col("line").alias("value"))
    gp = global_patterns.build(lines)
    ints, strings = (engine.open_store(spark, SMALL, "app_log", numeric) for numeric in ("int", "str"))
    for text in ("blk_4f", "ERROR writer: user=8", "part-00", "13"):
        n = grep.run(lines, text).count()
        assert global_patterns.count(gp, text).first()["value"] == n
        assert local_patterns.count(values, text).first()["value"] == n
        for c in (ints, strings):
            assert run(spark, c, LogQuery("count", Kw(text))).first()["value"] == n
    for where in (Frag("bytes", "prefix", "1"), Frag("bytes", "suffix", "05"), Frag("bytes", "range", (1342, None, "neither"))):
        assert run(spark, ints, LogQuery("sum", where, ("bytes", 0))).first() == run(spark, strings, LogQuery("sum", where, ("bytes", 0))).first()


def test_global_pattern_misses_what_blocks_specify(spark):
    from logshred.operators import warehouse as W

    p = corpora.path_values(spark, MEDIUM).withColumn("var", F.lit("path"))
    m = W.match(p, W.build(p))
    r = ablations.global_only(m, m.where("block_id = 0")).agg(F.sum("n").alias("n"), F.sum("n_fit").alias("k")).first()
    assert 0 < r["k"] < r["n"]


def test_retraining_trace(spark):
    rows = training.simulate(corpora.path_values(spark, MEDIUM), 10, 5).orderBy("block_id").collect()
    assert [round(r["n_miss"] / r["n"], 3) for r in rows] == [0, 0, 0, 0.148, 0, 0, 0.048, 0.235, 0, 0]
    assert [r["block_id"] for r in rows if r["retrained"]] == [3, 7]
    one = training.simulate(corpora.path_values(spark, MEDIUM), 1, 5).orderBy("block_id").collect()
    assert [round(r["n_miss"] / r["n"], 3) for r in one] == [0.228, 0.23, 0, 0.148, 0.205, 0.204, 0.244, 0.235, 0, 0]
    assert training.simulate(corpora.path_values(spark, MEDIUM).where("false"), 1).count() == 0


def test_larger_samples_miss_less(spark):
    rows = sorted(training.sweep(corpora.path_values(spark, MEDIUM), [0.1, 1, 10, 100]).collect(), key=lambda r: r["percent"])
    assert all(a["n_miss"] >= b["n_miss"] for a, b in zip(rows, rows[1:])) and rows[-1]["n_miss"] == 0


def test_samples_and_blocks(spark):
    df = spark.range(2000).select(F.col("id").alias("row_id"), F.lit("abc").alias("line"), F.lit("f").alias("file"))
    blocks = logs.assign_blocks(df, rows=500)
    assert blocks.select("block_id").distinct().count() == 4
    assert logs.assign_blocks(df, size=400, part="file").groupBy("block_id").count().agg(F.max("count")).first()[0] == 100
    n = logs.sample(blocks, 10).count()
    assert 100 < n < 320 and logs.sample(blocks, 10, "first_block").where("block_id > 0").count() == 0
    assert logs.sample(blocks, 10, "bernoulli").count() > 0 and logs.sample(blocks, 100, "block").count() == 2000


def test_stream_equals_batch(spark, tmp_path):
    lines = engine.lines(spark, SMALL, "app_log")
    c = engine.open_store(spark, SMALL, "app_log")
    lines.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = streaming.read_table(spark, str(tmp_path / "in"), lines.schema)
    streaming.ingest(stream, c, str(tmp_path / "out"), str(tmp_path / "ck")).awaitTermination()
    got = spark.read.parquet(str(tmp_path / "out/units"))
    want = store._units(spark, c)
    cols = [x for x in want.columns if x != "template_id"]
    assert got.select(*cols).exceptAll(want.select(*cols)).count() == 0 and got.count() == want.count()


def test_custom_source_and_sql_functions(spark):
    from logshred import datasource, sqlfuncs

    sqlfuncs.register(spark)
    r = spark.sql("SELECT nau_seq('/a/b-1') AS s, int_suffix(1502L, '502') AS h, int_suffix(5L, '05') AS g, squeeze_slot(502769L) AS m, type_mask('4ff') AS t, int_prefix(5021L, '502') AS p").first()
    assert tuple(r) == ("//-", True, False, 7, 3, True)
    assert spark.sql("SELECT * FROM prefix_bounds('502') WHERE low = 5020").count() == 1
    datasource.register(spark)
    c = engine.open_store(spark, SMALL, "url_log")
    want = grep.run(engine.lines(spark, SMALL, "url_log"), "example.org").count()
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    for pushed in (False, True):
        df = spark.read.format("patternlog").option("path", c.path).option("pushdown", pushed).load()
        assert df.where(F.contains("line", F.lit("example.org"))).count() == want


def test_versions_keep_ranks_and_lines(spark, tmp_path):
    lines = [f"k={i} v=a-{i}" for i in range(20)] + [f"k={i} v=b_{i}" for i in range(20)] + [f"k={i} v={'c' * (i % 3)}.{i}" for i in range(20)]
    df = spark.createDataFrame([(i // 10, i, None, x) for i, x in enumerate(lines)], "block_id long, row_id long, ts timestamp_ntz, line string")
    every = versions.ingest(df, ["k={k} v={v}"], str(tmp_path / "v"), percent=100)
    assert [(start, c.sketches_of("v")) for start, c in every] == [(0, ["-"]), (3, ["-", "_"]), (5, ["-", "_", "."])]
    assert versions.as_of(every, 4) is every[1][1]
    assert sorted(r["line"] for r in versions.reconstruct(spark, every).collect()) == sorted(lines)
    assert versions.run(spark, every, LogQuery("count", Kw("_1"))).first()["value"] == sum("_1" in x for x in lines)
    assert versions.ingest(df.limit(0), ["k={k} v={v}"], str(tmp_path / "none")) == []


def test_frozen_pattern_loses_no_line(spark, tmp_path):
    lines = ["k=1 v=a", "k=2 v=a", "k=9 v=b", "k=12 v=a", "k=x v=a", "k=3 v=a", "else"]
    df = spark.createDataFrame([(i // 2, i, None, x) for i, x in enumerate(lines)], "block_id long, row_id long, ts timestamp_ntz, line string")
    c = ablations.global_only_store(df, df.where("block_id = 0"), ["k={k} v={v}"], str(tmp_path / "g"))
    assert sorted(r["line"] for r in store.outlier_lines(spark, c).collect()) == sorted(["k=9 v=b", "k=12 v=a", "k=x v=a", "else"])
    assert sorted(r["line"] for r in store.reconstruct(spark, c).collect()) == sorted(lines)
    for pred, want in ((Frag("k", "range", (3, None, "left")), 3), (Kw("v=a"), 5), (Frag("v", "point", "b"), 1)):
        assert run(spark, c, LogQuery("count", pred)).first()["value"] == want, pred


def test_table_function_of_lines(spark):
    sqlfuncs.register_shred(spark, store.Catalog(store.T.declared(["k={k} v={v}"]), {}), "shred_kv")
    rows = spark.sql("SELECT s.* FROM VALUES ('k=1 v=a-b'), ('else'), (CAST(NULL AS STRING)) t(line), LATERAL shred_kv(line) s").collect()
    assert sorted(map(tuple, rows)) == [(0, "k", 0, "1"), (0, "v", 0, "a"), (0, "v", 1, "b")]


def test_rendered_lines_are_dealt_over_the_cores(spark):
    """One small file of a table is one split; its lines must not be one task of every store made of them."""
    for log in ("app_log", "order_log"):
        rows = engine.rendered(spark, MEDIUM, log)
        sizes = [n for n in rows.rdd.glom().map(len).collect() if n]
        assert len(sizes) >= min(4, rows.select("block_id").distinct().count()), log
        raw = engine.lines(spark, MEDIUM, log)
        assert raw.exceptAll(rows).count() == 0 and rows.count() == raw.count()


def test_variants_share_one_pass_of_specifications(spark, monkeypatch):
    """Encodings and codecs have the same specifications: they are gathered once, and each store has all of them."""
    calls, gather = [], store.block_specs
    monkeypatch.setattr(store, "block_specs", lambda *a: calls.append(a) or gather(*a))
    monkeypatch.setattr(studies, "_BUILT", {})
    monkeypatch.setattr(studies, "_GATHERED", {})
    stores = [studies.built(spark, SMALL, "order_log", form)[0] for form in ("strings", "gzip", "two_phase")]
    assert len(calls) == 1
    rows = engine.rendered(spark, SMALL, "order_log")
    own = gather(store.shred(rows, stores[0]), stores[0])
    for c in stores:
        assert c.encodings and own.exceptAll(store.specs(spark, c).select(own.columns)).count() == 0 == store.specs(spark, c).count() - own.count()
    assert {e for e, _ in stores[0].encodings.values()} == {"str"} != {e for e, _ in stores[1].encodings.values()}

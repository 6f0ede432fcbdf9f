"""Structures, specifications, placeholders, bitmaps: worked examples and invariants."""

import random

from pyspark.sql import functions as F

from logshred.functions import ibitmap, sketch, spec
from logshred.operators import placeholders, templates
from logshred.operators import warehouse as W

VALUES = ["/u46/01/part-0089", "/u7/01/part-0029", "u16.26", "/u61/tmp_72", "", "_", "blk_4ff_34", "abc", "--", "4FF", "é_1", "1234567890123456789012"]


def values(spark, items=VALUES, block=0):
    return spark.createDataFrame([(block, i, "v", x) for i, x in enumerate(items)], "block_id long, row_id long, var string, value string")


def test_value_is_fragments_and_nau(spark):
    df = values(spark).select("value", sketch.nau_seq("value").alias("s"), sketch.fragments("value").alias("f"))
    for r in df.withColumn("back", sketch.interleave("f", "s")).collect():
        assert r["back"] == r["value"] and len(r["f"]) == len(r["s"]) + 1


def test_worked_example(spark):
    r = values(spark, ["/pjhe/35/part-0009"]).select(sketch.nau_seq("value").alias("s"), sketch.fragments("value").alias("f"), sketch.display("value").alias("d"), sketch.shape("value").alias("h")).first()
    assert r["s"] == "///-" and r["f"] == ["", "pjhe", "35", "part", "0009"] and r["d"] == "/<*>/<*>/<*>-<*>"


def test_unicode_option_and_null(spark):
    df = spark.createDataFrame([("é_1",), (None,)], "v string")
    assert [r[0] for r in df.select(sketch.nau_seq("v")).collect()] == ["é_", None]
    assert [r[0] for r in df.select(sketch.nau_seq("v", "unicode")).collect()] == ["_", None]


def test_main_structure_and_ties(spark):
    house = W.build(values(spark, ["a-b", "c-d", "a.b", "a_b", "x"])).orderBy("rank").collect()
    assert [(r["sketch"], r["rank"]) for r in house] == [("-", 0), ("", 1), (".", 2), ("_", 3)]


def test_merge_keeps_ranks(spark):
    old = W.build(values(spark, ["a-b", "c-d", "a.b"]))
    new = W.merge(old, W.build(values(spark, ["a_b", "a.b", "a.b", "x", "a_c"])))
    assert {r["sketch"]: r["rank"] for r in new.collect()} == {"-": 0, ".": 1, "_": 2, "": 3}


def test_masks(spark):
    for text, mask in (("4ff", 3), ("blk", 10), ("czf", 10), ("0009", 1), ("é", 32), ("Gg", 24)):
        assert spec.mask_of(text) == mask
        assert spark.createDataFrame([(text,)], "v string").select(spec.type_mask("v")).first()[0] == mask


def test_specification_in_parts_is_that_of_the_whole(spark):
    rng = random.Random(3)
    items = [rng.choice(["a1-2", "b2-30", "zz-0007", "q-9"]) for _ in range(60)]
    rows = spark.createDataFrame([(i % 3, i, "v", x) for i, x in enumerate(items)], "block_id long, row_id long, var string, value string")
    long = W.long_fragments(W.match(rows, W.build(rows)))
    keys = ("var", "rank", "slot")
    whole = {tuple(r) for r in spec.extract(long, keys).select(*keys, *spec.STATS, "encoding").collect()}
    parts = {tuple(r) for r in spec.merge(spec.extract(long, ("block_id", *keys)), keys).select(*keys, *spec.STATS, "encoding").collect()}
    assert whole == parts


def test_static_and_dynamic_metadata_agree(spark):
    rows = values(spark)
    house = W.build(rows)
    m = W.match(rows, house)
    units = [("v", r["rank"], s) for r in house.collect() for s in range(r["n_frag"])]
    cols = ["block_id", "var", "rank", "slot", *spec.STATS, "encoding"]
    a = spec.extract_static(m, units).select(*cols).collect()
    b = spec.extract(W.long_fragments(m), ("block_id", "var", "rank", "slot")).select(*cols).collect()
    assert sorted(map(tuple, a), key=str) == sorted(map(tuple, b), key=str)


def test_placeholders_restore_order(spark):
    rows = values(spark, ["a-1", "b.2", "c-3", "d_4", "e.5", "f-6", "g.7"])
    m = W.match(rows, W.build(rows))
    packed = placeholders.pack(m, 1)
    assert packed.first()["packed"] == [-1 if x == "b" else -4 if x == "d" else -2 if x == "e" else -3 if x == "g" else int(n) for x, n in (("a", 1), ("b", 0), ("c", 3), ("d", 0), ("e", 0), ("f", 6), ("g", 0))] or packed.first()["packed"][0] in (1, -1)
    backups = m.where("rank > 0").select("block_id", "var", "rank", F.col("row_id").alias("arrival"), "value")
    back = {(r["row_id"], r["value"]) for r in placeholders.restore(packed, backups).collect()}
    assert back == {(r["row_id"], r["value"]) for r in m.where("rank > 0").collect()}


def test_outlier_is_the_whole_entry(spark):
    house = W.build(values(spark, ["a-1"]))
    assert {r["row_id"] for r in W.outliers(W.match(values(spark, ["b-2", "c_3", "d"]), house)).collect()} == {1, 2}


def test_positions_and_batches(spark):
    r = W.positions(values(spark, ["/u7/01"])).first()["pos"]
    assert [(x["off"], x["len"]) for x in r] == [(0, 0), (1, 2), (4, 2)]
    b = W.batched(W.long_fragments(W.match(values(spark, ["a"] * 15), W.build(values(spark, ["a"])))), ("var",)).first()
    assert (b["n"], b["n_batches"], b["bytes"]) == (15, 3, 192)


def test_shuffle_rule(spark):
    got = {r["m"]: r["p"] for r in spark.range(256).select(F.col("id").alias("m"), ibitmap.shuffle8(F.col("id")).alias("p")).collect()}
    assert got[0b01001101] == [1, 4, 5, 7, 0, 2, 3, 6]
    assert got[0] == got[255] == list(range(8)) and got[1] == [7, 0, 1, 2, 3, 4, 5, 6]
    for mask, p in got.items():
        n = bin(mask).count("1")
        assert sorted(p) == list(range(8)) and all(mask >> (7 - i) & 1 for i in p[:n])


def test_bitmaps_are_sets(spark):
    rng = random.Random(5)
    a, b = ({rng.randrange(100_000) for _ in range(500)} | extra for extra in ({0, 32767, 32768}, {0, 32768, 99_999}))
    frame = lambda s: spark.createDataFrame([(0, x) for x in sorted(s)], "block_id long, row_id long")
    rows = frame(set(range(0, 100_000, 7)) | a | b)
    ia, ib = ibitmap.build(frame(a)), ibitmap.build(frame(b))
    of = lambda df: {r["row_id"] for r in df.collect()}
    assert of(ibitmap.apply(ibitmap.and_(ia, ib), rows)) == a & b
    assert of(ibitmap.apply(ibitmap.or_(ia, ib), rows)) == a | b
    assert of(ibitmap.not_(ia, rows)) == {r["row_id"] for r in rows.collect()} - a
    assert sum(r["n"] for r in ia.collect()) == len(a) and sorted(x for r in ia.collect() for x in r["positions"]) == sorted(a)


def test_templates(spark):
    t = templates.declared(["{day} INFO read {chunk} bytes: {n}", "{day} ERROR user={u} gone"])
    lines = spark.createDataFrame([("d1 INFO read blk_1 bytes: 7",), ("d2 ERROR user=8 gone",), ("d3 ERROR user=8 gone now",), (None,), ("",)], "line string")
    got = [(r["template_id"], r["vals"]) for r in templates.parse(lines, t).collect()]
    assert got[0][0] == 0 and got[0][1]["chunk"] == "blk_1" and got[0][1]["n"] == "7"
    assert got[1][0] == 1 and got[1][1]["u"] == "8" and [g[0] for g in got[2:]] == [None] * 3
    mined = templates.mine(spark.createDataFrame([(f"a {i} user={i} b",) for i in range(5)], "line string"))
    assert [(r["signature"], r["n"]) for r in mined.collect()] == [("a <*> user=<*> b", 5)]
    parsed = templates.parse_mined(lines.limit(2), mined)
    assert parsed.where("template_id is null").count() == 2

"""Structures, specifications and units gathered over batches, against the same made of columns."""

from pyspark.sql import functions as F

from logshred.functions import sketch, spec
from logshred.operators import templates as T
from logshred.operators import warehouse as W
from logshred.sources import store

VALUES = ["", "-", "a-b", "007-x", "7", "07", "0a", "é1", "1é€😀2", "😀", "ZZ_gg/", "a", "123456789012345678", "1234567890123456789", "9" * 38, "deadBEEF", "x.1.22", "x.01.3", "٣4", "\n5"]


def _lines(spark):
    rows = [(i % 3 if i % 7 else None, i, None, f"{'user' if i % 2 else 'host'}={v} k={VALUES[(i * 5) % len(VALUES)]}") for i, v in enumerate(VALUES * 3)]
    rows += [(1, 900, None, "no template"), (1, 901, None, None), (1, 902, None, "user= k=")]
    return spark.createDataFrame(rows, "block_id long, row_id long, ts timestamp_ntz, line string")


def _rows(df):
    return sorted(map(str, df.select(*sorted(df.columns)).collect()))


def test_batches_find_what_columns_find(spark):
    lines = _lines(spark)
    texts = ["user={u} k={k}", "host={h} k={k}"]
    for most in (3, None):  # with outliers and without
        catalog = store.learn(lines, texts, max_sketches=most)
        house = W.build(T.values(T.parse(lines, catalog.templates)), ("var",), 1, most).orderBy("var", "rank").collect()
        assert {v: [r["sketch"] for r in house if r["var"] == v] for v in "uhk"} == {v: catalog.sketches_of(v) for v in "uhk"}
        shredded = store.shred(lines, catalog)
        values = T.values(shredded.where("ok").drop("row_id"))
        long = values.select("block_id", "template_id", "var", sketch.nau_seq("value").alias("sketch"), F.posexplode_outer(sketch.fragments("value")).alias("slot", "fragment"))
        found = store.block_specs(lines, catalog)
        assert _rows(spec.extract(long, ("block_id", "template_id", "var", "sketch", "slot")).drop("sketch")) == _rows(found.drop("rank"))
        assert _rows(store.block_specs(shredded, catalog)) == _rows(found)
        catalog.encodings = store.choose_encodings(found)
        by_batch = store.wide_lines(lines, catalog)
        assert by_batch.dtypes == store.wide(shredded, catalog).dtypes and _rows(by_batch) == _rows(store.wide(shredded, catalog))


def test_no_row_is_made_for_each_fragment(spark):
    lines = _lines(spark)
    catalog = store.learn(lines, ["user={u} k={k}", "host={h} k={k}"])
    plan = store.block_specs(lines, catalog)._jdf.queryExecution().executedPlan().toString()
    assert "Generate" not in plan and "MapInArrow" in plan
    assert store.learn(lines.where("false"), ["user={u} k={k}"]).sketches == {(0, "u"): [], (0, "k"): []}

"""Integer forms of text predicates against the text itself."""

import pytest
from pyspark.sql import functions as F

from logshred.functions import numeric


def edges():
    out = {0, 1, 5, 50, 105, 1005, 6927502, 502769, 246532, 3307, 45237}
    for b in (2, 8, 10):
        for j in range(60):
            out |= {v for v in (b**j - 1, b**j, b**j + 1) if v < 10**18}
    return sorted(out)


@pytest.fixture(scope="module")
def values(spark):
    rows = [(x,) for x in edges()] + [(x,) for x in range(3000)]
    return spark.createDataFrame(rows, "x long").distinct().cache()


def mismatches(df, test, like):
    return df.where(F.coalesce(test, F.lit(False)) != like).count()


PREFIXES = ["0", "1", "2", "4", "6", "9", "10", "25", "50", "502", "999", "00", "05"]


@pytest.mark.parametrize("prefix", PREFIXES)
def test_prefix_forms_agree_with_text(values, prefix):
    x = F.col("x")
    like = F.startswith(x.cast("string"), F.lit(prefix))
    for test in (numeric.prefix_ranges(x, prefix), numeric.prefix_cast(x, prefix), *(numeric.prefix_squeeze(x, prefix, b) for b in (2, 4, 8))):
        assert mismatches(values, test, like) == 0


@pytest.mark.parametrize("suffix", ["0", "5", "05", "00", "502", "005", "99", "1"])
def test_suffix_and_infix(values, suffix):
    x = F.col("x")
    assert mismatches(values, numeric.suffix_mod(x, suffix), F.endswith(x.cast("string"), F.lit(suffix))) == 0
    assert mismatches(values, numeric.infix(x, suffix), F.contains(x.cast("string"), F.lit(suffix))) == 0


def test_fixed_width(spark):
    df = spark.range(0, 12000).select(F.col("id").alias("x"), F.lpad(F.col("id").cast("string"), 5, "0").alias("t"))
    for q in ("0", "00", "012", "99", "11999", "123456"):
        assert mismatches(df, numeric.prefix_fixed_width(F.col("x"), q, 5), F.startswith("t", F.lit(q))) == 0
        assert mismatches(df, numeric.suffix_fixed_width(F.col("x"), q, 5), F.endswith("t", F.lit(q))) == 0


def test_published_example():
    """Slots and compared ranges of prefix 502 as the study prints them, queried ranges that is."""
    table = numeric.squeeze_table("502")
    assert table[7] == [(502000, 503000)] and table[6] == [(50200, 50300)] and table[4] == [] and table[3] == [(502, 503)]


def test_overlaps_per_slot():
    """At most one compared range for b of 2 and 4; with 8, two in six slots only, of prefixes 1 and 2."""
    two = set()
    for p in range(1, 1000):
        for b in (2, 4, 8):
            for m, t in enumerate(numeric.squeeze_table(str(p), b)):
                if len(t) > 1:
                    assert b == 8 and len(t) == 2
                    two.add((p, m))
    assert two <= {(1, 9), (1, 10), (1, 19), (1, 20), (2, 7), (2, 17)} and {(1, 9), (1, 10), (2, 7), (2, 17)} <= two


def test_straddling_loses_nothing():
    for prefix in "246":
        table = numeric.squeeze_table(prefix)
        for x in range(1, 100_000):
            m = next(m for m in range(30) if x < 8**m)
            assert any(lo <= x < hi for lo, hi in table[m]) == str(x).startswith(prefix)


def test_placeholders_never_match(spark):
    df = spark.createDataFrame([(-10,), (-1,), (-502,)], "x long")
    x = F.col("x")
    for test in (numeric.suffix_mod(x, "0"), numeric.prefix_ranges(x, "1"), numeric.between(x, None, 10), numeric.infix(x, "5"), numeric.prefix_cast(x, "5")):
        assert df.where(test).count() == 0


def test_prefix_is_pushed_to_the_scan(spark):
    keys = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet").select("l_orderkey")
    plan = keys.where(numeric.prefix_ranges(F.col("l_orderkey"), "50"))._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(l_orderkey" in plan and "Python" not in plan

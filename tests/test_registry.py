"""Every query that SQL can say gives DuckDB's rows on the smallest tables."""

import pytest
from compare import SMALL, assert_same, connection

from logshred import registry


@pytest.fixture(scope="module")
def con():
    return connection(SMALL)


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_oracle(spark, con, name):
    assert_same(registry.QUERIES[name](spark, SMALL), con, registry.ORACLES[name])


@pytest.mark.parametrize("name", sorted(set(registry.QUERIES) - set(registry.ORACLES)))
def test_runs(spark, name):
    assert registry.QUERIES[name](spark, SMALL).count() > 0


def test_flagship(spark):
    assert registry.flagship(spark, SMALL).columns == ["block_id", "n"]


def test_backup_unit_is_asked_by_structure(spark, tmp_path):
    """Its SQL names one structure, whose rank among the others differs from table to table."""
    spark.read.parquet(f"{SMALL}/events.parquet").where("event_id % 20 <> 3").write.parquet(str(tmp_path / "events.parquet"))
    assert_same(registry.QUERIES["agg_backup_unit"](spark, str(tmp_path)), connection(str(tmp_path)), registry.ORACLES["agg_backup_unit"])


@pytest.mark.parametrize("name", ["prefix_table3", "shuffle_rule"])
def test_reads_its_table(spark, name):
    assert registry.QUERIES[name](spark, SMALL).inputFiles()

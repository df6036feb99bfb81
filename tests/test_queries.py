"""Every registered query of the package runs on the smallest tables; those with SQL equal DuckDB's result."""

import pytest

from compare import same

from pairforge.plans import surrounding
from pairforge.plans.workloads import FITTED
from pairforge.sources.tables import TABLES

# The oracles of these hold the model that is fitted at sf0.01. The others of FITTED are compared there by the driver.
AT_SF001 = ["estimate_400", "workflow_accuracy", "workflow_final", "workflow_rule_patch"]


@pytest.mark.parametrize("name", sorted(set(surrounding.ORACLES) - FITTED))
def test_equals_oracle(name, spark, sf, duck):
    same(surrounding.QUERIES[name](spark, sf), duck, surrounding.ORACLES[name])


@pytest.mark.parametrize("name", AT_SF001)
def test_equals_oracle_of_fitted(name, spark):
    import duckdb

    at, con = "/root/testdata/sf0.01", duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{at}/{t}.parquet'")
    same(surrounding.QUERIES[name](spark, at), con, surrounding.ORACLES[name])


@pytest.mark.parametrize("name", sorted(set(surrounding.QUERIES) - set(surrounding.ORACLES)))
def test_runs(name, spark, sf):
    df = surrounding.QUERIES[name](spark, sf)
    assert df.columns
    df.collect()


def test_entry(spark):
    import __spark_entry__ as e

    df = e.entry(spark)
    assert df.count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())

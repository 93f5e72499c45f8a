import os

import duckdb
import pytest

import __spark_entry__ as contract
from binstrata import workloads
from tests.conftest import SF

# line items are compared at sf0.01 by the driver; here their order has ties
CHECKED = [n for n, sql in workloads.ORACLES.items() if "lineitem" not in sql and not n.startswith(("ks_methods", "snr_", "w3", "w4", "w5"))]


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for f in os.listdir(SF):
        c.execute(f"create view {f.split('.')[0]} as select * from '{SF}/{f}'")
    return c


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, con, name):
    df = workloads.QUERIES[name](spark, SF)
    cursor = con.execute(workloads.ORACLES[name])
    columns = [d[0] for d in cursor.description]
    assert sorted(columns) == sorted(df.columns)
    key = lambda r: tuple((x is None, str(x)) for x in r)
    want = sorted((tuple(r[columns.index(c)] for c in df.columns) for r in cursor.fetchall()), key=key)
    assert sorted((tuple(r) for r in df.collect()), key=key) == want


def test_contract(spark):
    assert contract.entry(spark).count() > 0
    assert set(contract.oracle_sql()) <= set(contract.queries())


@pytest.mark.parametrize("name", ["fig2_low_index", "fig2_high_index", "fig3_worked_sample"])
def test_figures_are_of_a_given_table(spark, name):
    assert [f.split("/")[-1] for f in workloads.QUERIES[name](spark, SF).inputFiles()] == ["events.parquet"]


def test_means_are_rounded_as_in_sql(spark, con):
    """Halves in the ninth digit: 687 of the first 10,000 such means went the other way."""
    from pyspark.sql import functions as F

    from binstrata.workloads.accuracy import rounded

    halves = [18, 174, 354, 630, 642, 654]
    got = [r.x for r in spark.createDataFrame([(k,) for k in halves], "k long").select(rounded(F.col("k") / F.lit(1.2e9), 8).alias("x")).collect()]
    assert got == [con.execute(f"SELECT round({k}::DOUBLE / 1.2e9::DOUBLE, 8)").fetchone()[0] for k in halves]

"""Every query with SQL against DuckDB on the smallest tables; the others run and have rows."""

import pytest

from heatsplit.plans import classify_queries, measure_queries, relational_queries  # noqa: F401
from heatsplit.plans.registry import ORACLE, QUERIES
from tests.oracle import connect, differ


@pytest.fixture(scope="module")
def con(sf):
    return connect(sf)


@pytest.mark.parametrize("name", sorted(ORACLE))
def test_against_sql(spark, sf, con, name):
    assert differ(QUERIES[name](spark, sf).toPandas(), con.execute(ORACLE[name]).df()) == ""


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLE) - {"footprint_all", "hot_size_sweep", "hot_size_sweep_nonuniform", "slice_size_sweep", "slice_size_sweep_nonuniform", "classification_times", "accuracy_nonuniform"}))
def test_runs(spark, sf, name):
    assert QUERIES[name](spark, sf).count() > 0


def test_footprint_order(spark, sf):
    rows = {(r["method"], r["k"]): r["entries"] for r in measure_queries.footprint.sweep(classify_queries.zipf_log(spark, sf), [20], 0.05, 8).collect()}
    assert rows["min", 20] <= rows["backward", 20] <= rows["forward", 20] <= rows["forward_parallel", 20] <= 8 * rows["forward", 20]


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 20
    assert set(e.oracle_sql()) <= set(e.queries())

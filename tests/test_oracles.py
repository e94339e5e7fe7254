"""Every core query with SQL, on the smallest tables, against DuckDB."""

import pytest

from lexiforge.workloads import ORACLES, QUERIES

from .conftest import SF, same_rows


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_sql(spark, duck, name):
    same_rows(QUERIES[name](spark, SF), duck.sql(ORACLES[name]))


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLES)))
def test_query_without_sql_runs(spark, name):
    assert QUERIES[name](spark, SF).count() > 0


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 100
    assert set(e.oracle_sql()) <= set(e.queries())


def test_no_near_copies_by_rare_terms():
    """They missed every group of five or more; near copies are found by llm/near.py alone."""
    assert "near_copy_candidates" not in QUERIES and "near_copy_candidates" not in ORACLES


def test_no_query_returns_constants_alone():
    """The feature matrix is a table of the README: it was a query that read no table."""
    assert "feature_matrix" not in QUERIES and "feature_matrix" not in ORACLES

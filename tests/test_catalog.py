"""Every query with SQL against DuckDB; every other one gives rows."""

from __future__ import annotations

import pytest

from synopsis_engine import catalog

from .conftest import SMALL
from .oracle_check import connect, difference

QUERIES, SQL = catalog.queries(), catalog.oracle_sql()
SLOW = {"table2_accuracy", "table2_size_ratio"}


@pytest.fixture(scope="module")
def con():
    return connect(SMALL)


@pytest.mark.parametrize("name", sorted(SQL))
def test_equals_sql(spark, con, name):
    assert difference(spark, con, SMALL, QUERIES[name], SQL[name]) == ""


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL) - SLOW))
def test_gives_rows(spark, name):
    assert QUERIES[name](spark, SMALL).count() > 0


def test_accuracy_of_distribution(spark):
    """Mergeable synopses lose nothing by distribution and need no more cells; the manager holds a state a part."""
    got = {r["query"]: r for r in catalog.accuracy(spark, SMALL, parts=4, coefficients=200, block=1000).collect()}
    for name in ("count_min", "hyperloglog", "equi_width"):
        assert got[name]["central"] == pytest.approx(got[name]["distributed"]) and got[name]["size_ratio"] == 1.0
    assert got["reservoir"]["size_ratio"] == 1.0
    assert 2 < got["haar"]["size_ratio"] <= 4.1
    assert got["haar"]["distributed"] <= got["haar"]["central"] + 0.02

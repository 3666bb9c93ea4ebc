"""The nested manager on events of several blocks, where an index key that is an expression of ts failed."""

from __future__ import annotations

from synopsis_engine import catalog

from .conftest import MEDIUM
from .oracle_check import connect, difference


def test_nested_manager_on_several_blocks(spark):
    name = "nested_manager_range_sum"
    assert difference(spark, connect(MEDIUM), MEDIUM, catalog.queries()[name], catalog.oracle_sql()[name]) == ""

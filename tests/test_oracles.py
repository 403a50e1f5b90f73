"""Every query with SQL against DuckDB, on the smallest tables."""

from __future__ import annotations

import pytest

from tests.conftest import SMALL, agree
from veiljoin import registry

SQL = registry.oracle_sql()
SLOW = {"link_components", "link_class_sizes", "stream_interval_join", "stream_probe", "stream_sliding", "stream_filter_upkeep", "stream_tumbling"}


@pytest.mark.parametrize("name", sorted(set(SQL) - SLOW))
def test_equals_sql(spark, duck, name):
    agree(registry.queries()[name](spark, SMALL), duck, SQL[name])


@pytest.mark.parametrize("name", sorted(SLOW))
def test_equals_sql_slow(spark, duck, name):
    agree(registry.queries()[name](spark, SMALL), duck, SQL[name])


def test_registry_is_consistent():
    assert set(SQL) <= set(registry.queries())
    assert len(registry.queries()) > 150

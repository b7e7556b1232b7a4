"""Every query that SQL can express, against DuckDB."""

import compare
import pytest

import __spark_entry__ as entry
from kbmatch.plans.registry import ORACLES


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_equals_duckdb(spark, data, name):
    compare.same(spark, data, entry.queries()[name], ORACLES[name])


def test_entry(spark):
    assert entry.entry(spark).count() >= 0

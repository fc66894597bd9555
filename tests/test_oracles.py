"""Every query of the subsetting engine against its SQL on the smallest tables."""

import pytest
from oracle import differs

from gridsubset import registry

QUERIES, ORACLES = registry.queries(), registry.oracle_sql()


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_sql(spark, sf, name):
    assert differs(QUERIES[name](spark, sf), ORACLES[name], sf) == ""


@pytest.mark.parametrize("name", sorted(QUERIES.keys() - ORACLES.keys()))
def test_query_without_sql_runs(spark, sf, name):
    assert QUERIES[name](spark, sf).count() > 0

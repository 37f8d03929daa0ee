import pytest
from lazyagg import registry
from oracle import compare, connect


@pytest.fixture(scope="module")
def con(tiny):
    return connect(tiny)


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_query_equals_sql(spark, tiny, con, name):
    assert compare(registry.QUERIES[name](spark, tiny), con, registry.ORACLES[name]) == ""


@pytest.mark.parametrize("name", sorted(registry.QUERIES.keys() - registry.ORACLES.keys()))
def test_query_runs(spark, tiny, name):
    assert registry.QUERIES[name](spark, tiny).count() > 0

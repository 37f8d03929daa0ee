import pytest
from lazyagg.llm import registry
from oracle import compare, connect


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_query_equals_sql(spark, tiny, name):
    assert compare(registry.QUERIES[name](spark, tiny), connect(tiny), registry.ORACLES[name]) == ""

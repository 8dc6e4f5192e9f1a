import pytest

from plantrace.llm import queries
from tests.oracle import SF, same, views


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_equals_sql(spark, name):
    assert same(queries.QUERIES[name](spark, SF), queries.ORACLES[name], views()) == 1000

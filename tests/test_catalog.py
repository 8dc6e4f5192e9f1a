import pytest

from plantrace import catalog
from tests.oracle import SF, same, views


@pytest.fixture(scope="module")
def con():
    return views()


@pytest.mark.parametrize("name", sorted(catalog.ORACLES))
def test_equals_sql(spark, con, name):
    same(catalog.QUERIES[name](spark, SF), catalog.ORACLES[name], con)

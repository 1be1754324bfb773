import pytest

import setmatch.measure_queries
import setmatch.op_queries
import setmatch.streaming.queries  # noqa: F401
from setmatch import queries
from tests.oracle import compare, connect

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def con():
    return connect(SF)


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_query_equals_its_sql(spark, con, name):
    compare(spark, con, SF, queries.QUERIES[name], queries.ORACLES[name])

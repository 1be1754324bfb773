"""Queries that once made their rows up: other tables must give other rows."""

import pytest

import setmatch.measure_queries  # noqa: F401
import setmatch.op_queries  # noqa: F401
from setmatch import queries

SF = "/root/testdata/sf0.001"
NAMES = """generated_match sizing_fpr_grid sizing_best_k sizing_pure_limit sizing_rehash_bits sizing_memory_table sizing_least_k sizing_common_bits sizing_chances op_sql_fpr"""


@pytest.fixture(scope="module")
def few(spark, tmp_path_factory):
    """Three sites of the lines and of the orders."""
    path = str(tmp_path_factory.mktemp("few"))
    for table, rule in (("lineitem", "l_suppkey % 16 < 3"), ("orders", "o_orderkey % 24 < 3")):
        spark.read.parquet(f"{SF}/{table}.parquet").filter(rule).write.parquet(f"{path}/{table}.parquet")
    return path


@pytest.mark.parametrize("name", NAMES.split())
def test_rows_come_from_the_table(spark, few, name):
    own, every = (set(map(tuple, queries.QUERIES[name](spark, path).collect())) for path in (few, SF))
    assert every and own != every

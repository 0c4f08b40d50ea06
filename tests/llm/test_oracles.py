import pytest

from durable_rank.llm.registry import QUERIES, SQL
from tests.oracle import same


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_matches_sql(spark, sf, name):
    assert same(spark, sf, QUERIES[name], SQL[name]) > 0

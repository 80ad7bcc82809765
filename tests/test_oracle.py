import pytest

from shardloom import queries

from . import oracle


@pytest.fixture(scope="module")
def con(sf):
    return oracle.connect(sf)


@pytest.mark.parametrize("name", sorted(queries.SQL))
def test_query_equals_sql(spark, sf, con, name):
    oracle.same(spark, con, sf, queries.QUERIES[name], queries.SQL[name])


def test_flagship(spark, sf):
    sizes = {r["shard"]: r["count"] for r in queries.flagship(spark, sf).groupBy("shard").count().collect()}
    assert sorted(sizes.values()) == [37, 37, 38, 38]

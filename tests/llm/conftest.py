import pytest


@pytest.fixture(autouse=True, scope="session")
def key(spark):
    """One key for all runs, as they are compared with each other."""
    from shardloom.llm import pii

    spark.conf.set(pii.KEY_CONF, "of the tests")

"""Every registered query of the reference's side against its oracle on the smallest tables."""

import pytest

from rangefold import registry
from tests.compare import SMALL, connection, differ, duck_rows, spark_rows

ORACLES = registry.oracle_sql()


@pytest.fixture(scope="module")
def con():
    return connection()


def test_names_match():
    assert set(ORACLES) <= set(registry.queries())


@pytest.mark.parametrize("name", sorted(registry.queries()))
def test_query(spark, con, name):
    got = spark_rows(registry.queries()[name](spark, SMALL))
    assert got
    if name in ORACLES:
        assert not differ(got, duck_rows(con, ORACLES[name]))

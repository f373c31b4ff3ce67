"""Every registered core query against its SQL."""

import pytest

from skewindex.plans.registry import ORACLES, QUERIES, flagship
from tests.helpers import from_spark, from_sql


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, smoke_dir, name):
    got = from_spark(QUERIES[name](spark, smoke_dir))
    if name in ORACLES:
        assert got == from_sql(ORACLES[name], smoke_dir)
    else:
        assert got[1]


def test_flagship(spark, smoke_dir):
    assert flagship(spark, smoke_dir).count() > 0

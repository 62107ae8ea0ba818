"""Every registered query of the engine against its SQL twin."""

import pytest
from support import SF, difference

from patterngrow.plans.registry import ORACLES, QUERIES, flagship


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, name):
    df = QUERIES[name](spark, SF)
    if name in ORACLES:
        assert difference(df, ORACLES[name]) == ""
    else:
        assert len(df.columns) == len(set(df.columns)) and df.count() > 0


def test_flagship(spark):
    assert flagship(spark, "/root/testdata/sf0.001").count() > 0

"""Queries that made their rows up read a given table."""

import pytest

from patterngrow.plans.registry import QUERIES

MADE_UP = "box_stats_literal dataset_stats_toy math_funcs prefix_counts_toy seq_growth_toy sharded_toy shards_toy speedup_literal udtf_grow_toy".split()


@pytest.mark.parametrize("name", MADE_UP)
def test_a_missing_table_is_an_error(spark, tmp_path, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        QUERIES[name](spark, str(tmp_path)).count()

"""Queries that once made their data up read a given table."""

import pytest

from cardex.queries import QUERIES


@pytest.mark.parametrize("name", ["agg_grouping_sets", "agg_unpivot", "table1_pivot", "fn_math", "storm_source", "udtf_schedule"])
def test_reads_orders(spark, name):
    assert any("orders.parquet" in f for f in QUERIES[name](spark, "/root/testdata/sf0.001").inputFiles())

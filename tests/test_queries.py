"""Every registered query against its SQL on the smallest tables, and the driver's entry points."""

import pytest

import __spark_entry__ as entry
from prismx.workloads import REGISTRY
from tests.conftest import rows_of

#: Large for the smallest tables' purpose: held to their SQL by the driver on larger ones.
SLOW = {"wl_three_shared", "wl_three_dist", "wl_memory", "wl_depth", "mm_mem_limited", "mm_dfs", "mm_deeper", "wl_lu_update", "bl_vendor_dist_T"}


@pytest.mark.parametrize("name", sorted(set(REGISTRY.oracles) - SLOW))
def test_query_equals_sql(spark, sf, duck, name):
    assert rows_of(REGISTRY.queries[name](spark, sf).toPandas()) == rows_of(duck.execute(REGISTRY.oracles[name]).fetchdf())


@pytest.mark.parametrize("name", sorted(set(REGISTRY.queries) - set(REGISTRY.oracles)))
def test_query_without_sql_gives_rows(spark, sf, name):
    assert REGISTRY.queries[name](spark, sf).count() > 0


def test_entry(spark):
    assert entry.entry(spark).count() == 64 * 64
    assert set(entry.oracle_sql()) <= set(entry.queries())

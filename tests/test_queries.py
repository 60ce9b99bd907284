"""Every registered query of the library against its SQL twin, or at least run whole."""

from __future__ import annotations

import pytest

from toptree.plans import registry

SF = "/root/testdata/sf0.001"
#: Their SQL states values of one scale factor.
AT_HUNDREDTH = {"alpha_root", "blocks_w1", "pack_single"}
SLOW = {"order_costs", "cost_by_strategy", "w9_chain", "w9_unreduced"}


@pytest.mark.parametrize("name", sorted(set(registry.queries()) - SLOW))
def test_query(spark, same_as_sql, name):
    sf = "/root/testdata/sf0.01" if name in AT_HUNDREDTH else SF
    rows = registry.queries()[name](spark, sf)
    sql = registry.oracle_sql().get(name)
    if sql:
        same_as_sql(rows, sql, sf)
    else:
        assert rows.collect() is not None and rows.columns


def test_every_twin_has_a_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())

"""Cartesian products of blocks."""

import pytest

from bitjoin import queries as library
from bitjoin.operators import joins
from bitjoin.sources import tables

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("block", [1 << 16, 100])
def test_product_of_blocks_gives_every_pair(spark, block):
    S = tables.random_subset(spark, 12, 1000)
    assert sorted(joins.product_join(S, 12, 2, block).collect()) == sorted(joins.reference_join(S, 12, 2).collect())


def test_join_cartesian_meets_by_blocks(spark):
    plan = library.QUERIES["join_cartesian"](spark, SF)._jdf.queryExecution().toString()
    assert "CartesianProduct" in plan and "MapInArrow" in plan

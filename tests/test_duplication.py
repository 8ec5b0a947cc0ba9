"""Copies are counted without handing on a row a pair."""

from bitjoin import queries as library
from bitjoin.operators import joins
from bitjoin.sources import tables


def test_copies_are_summed_in_their_groups(spark):
    raw = joins.grid_join(tables.universe(spark, 10), 10, 2, J=4, pruned=False, hash="plain", raw=True)
    assert tuple(joins.count_copies(raw).first()) == (raw.count(), raw.select("x", "y").distinct().count())
    assert tuple(joins.count_copies(raw.limit(0)).first()) == (0, 0)


def test_duplication_hands_on_no_pairs(spark):
    plan = library.QUERIES["duplication"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().toString()
    assert "distinct_pairs" in plan and "copies" not in plan

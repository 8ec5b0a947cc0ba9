"""Records of balls that share rows give the pairs of the joins, and each of them is counted."""

import pytest

from bitjoin.functions.cost import ball_size
from bitjoin.operators import joins
from bitjoin.operators import kernel as K
from bitjoin.plans import measure
from bitjoin.sources import tables


@pytest.mark.parametrize("low", [5, 8])
@pytest.mark.parametrize("d", [1, 2, 3, 5])
def test_packed_balls_give_the_pairs_of_the_joins(spark, monkeypatch, d, low):
    S = tables.random_subset(spark, 11, 300)
    wanted = sorted(joins.reference_join(S, 11, d).collect())
    monkeypatch.setattr(joins, "PACK", 1)
    monkeypatch.setattr(joins, "MIDDLES", low)
    monkeypatch.setattr(K, "FLUSH", 50)
    monkeypatch.setattr(K, "ROW_RECORDS", 90)
    for got in (joins.ball_full_join(S, 11, d, n=300), joins.ball_half_join(S, 11, d)):
        assert "InArrow" in got._jdf.queryExecution().toString() and "Join" not in got._jdf.queryExecution().toString()
        assert sorted(got.collect()) == wanted


def test_records_that_share_rows_are_counted(spark, monkeypatch):
    S, n = tables.universe(spark, 10), 1 << 10
    monkeypatch.setattr(joins, "PACK", 1)
    run = lambda pairs: measure.run_phases(spark, lambda: pairs.write.format("noop").mode("overwrite").save())
    dealt = n  # the strings are dealt to tasks first
    assert run(joins.ball_full_join(S, 10, 2, n=n))["shuffle_records"] == dealt + n + n * (ball_size(10, 2) - 1) // 2
    assert run(joins.ball_half_join(S, 10, 3, n=n))["shuffle_records"] == dealt + n * ball_size(10, 2)


def test_records_of_anchors_are_counted(spark, monkeypatch):
    S, anchors = tables.random_subset(spark, 10, 500), tables.anchors_from_range(spark, 10, 70)
    wanted = joins.anchor_members(S, anchors, 10, 2).count()
    monkeypatch.setattr(joins, "MANY", 1)
    found = joins.anchor_join(S, 10, 2, anchors=anchors, n=500)
    seen = measure.run_phases(spark, lambda: found.write.format("noop").mode("overwrite").save())
    assert seen["shuffle_records"] == 500 + wanted  # the strings are dealt to tasks first

"""A ball too large to be sent to all tasks is met string by string, so that a cancelled run ends."""

import time

from bitjoin import queries as library
from bitjoin.operators import joins
from bitjoin.sources import tables


def test_large_balls_are_met_from_a_shuffle(spark):
    plan = joins.ball_records(tables.random_subset(spark, 21, 1000), 21, 10)._jdf.queryExecution().executedPlan().toString()
    assert "REPARTITION_BY_NUM" in plan and "CartesianProduct" in plan


def test_cancelled_balls_free_their_cores(spark):
    assert library.QUERIES["guarded_ball"](spark, "/root/testdata/sf0.1").first().refused
    began = time.monotonic()
    assert spark.range(100).repartition(8).count() == 100
    assert time.monotonic() - began < 30


def test_large_balls_are_whole(spark, monkeypatch):
    monkeypatch.setattr(joins, "SMALL_ROWS", 20)
    S = tables.random_subset(spark, 8, 50)
    assert sorted(joins.ball_full_join(S, 8, 3).collect()) == sorted(joins.reference_join(S, 8, 3).collect())

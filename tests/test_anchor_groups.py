"""Anchors that are compared by the kernel give the pairs of the joins, copies dropped where they are found."""

import pytest
from pyspark.sql import functions as F

from bitjoin.operators import joins
from bitjoin.sources import tables


@pytest.mark.parametrize("emit", ["home", "all"])
@pytest.mark.parametrize("repair", [False, True])
@pytest.mark.parametrize("drawn", [False, True])
def test_anchors_above_many_comparisons_take_the_kernel(spark, monkeypatch, emit, repair, drawn):
    S = tables.random_subset(spark, 12, 1000)
    anchors = tables.anchors_from_range(spark, 12, 40)
    if drawn:  # one anchor twice
        anchors = anchors.unionByName(anchors.filter("anchor_id < 9").withColumn("anchor_id", F.col("anchor_id") + 100))
    options = {"anchors": anchors, "emit": emit, "repair": repair}
    wanted = sorted(joins.anchor_join(S, 12, 2, **options).collect())
    monkeypatch.setattr(joins, "MANY", 100)
    got = joins.anchor_join(S, 12, 2, **options)
    plan = got._jdf.queryExecution().toString()
    assert "InArrow" in plan and "Deduplicate" not in plan
    assert sorted(got.collect()) == wanted
    if repair:
        assert wanted == sorted(joins.reference_join(S, 12, 2).collect())

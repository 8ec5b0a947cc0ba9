"""Methods of the measured runs: strings look their anchors up in a table."""

from bitjoin.operators import joins
from bitjoin.operators import kernel as K
from bitjoin.sources import tables


def test_memberships_by_lookup(spark, monkeypatch):
    S = tables.random_subset(spark, 12, 900)
    options = {"anchors": tables.anchors_from_range(spark, 12, 40), "repair": True}
    wanted = sorted(joins.anchor_join(S, 12, 2, **options).collect())
    monkeypatch.setattr(joins, "MANY", 100)
    monkeypatch.setattr(K, "LOOK", 0.0)
    assert sorted(joins.anchor_join(S, 12, 2, **options).collect()) == wanted


def test_many_looks_at_anchors_take_the_kernel(spark, monkeypatch):
    S = tables.random_subset(spark, 14, 300)  # comparisons are few, looks at anchors many
    monkeypatch.setattr(joins, "MANY", 200_000)
    got = joins.anchor_join(S, 14, 2, m=1000)
    assert 300 * 300 * 1471 / 2**14 < 200_000 < 300 * 1000
    assert "InArrow" in got._jdf.queryExecution().toString()

"""Pairs equally far from a home string, their copies dropped where they are found."""

import pytest

from bitjoin import queries as library
from bitjoin.operators import joins
from bitjoin.operators import kernel as K
from bitjoin.sources import tables


@pytest.mark.parametrize("d", [1, 2, 4, 5])
@pytest.mark.parametrize("share", [1.0, 0.4])
def test_equidistant_pairs_once_where_they_are_found(spark, monkeypatch, d, share):
    S = tables.universe(spark, 9).sample(share, 3) if share < 1 else tables.universe(spark, 9)
    wanted = sorted(joins.ball_half_join(S, 9, d, emit="equidistant").distinct().collect())
    assert sorted(joins.ball_half_join(S, 9, d, emit="equidistant_once").collect()) == wanted
    monkeypatch.setattr(joins, "MANY", 1)
    monkeypatch.setattr(joins, "MIDDLES", 6)
    monkeypatch.setattr(K, "FLUSH", 100)
    got = joins.ball_half_join(S, 9, d, emit="equidistant_once")
    plan = got._jdf.queryExecution().toString()
    assert "InArrow" in plan and "Deduplicate" not in plan
    assert sorted(got.collect()) == wanted


def test_equidistant_query_shuffles_no_pair(spark):
    plan = library.QUERIES["ball_half_equidistant"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().toString()
    assert "Deduplicate" not in plan and "HashAggregate" not in plan

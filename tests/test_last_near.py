"""The last near row before each row, without a row a pair."""

import numpy as np
import pytest

from bitjoin import queries as library
from bitjoin.operators import joins

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("group", [1 << 17, 40])
def test_last_near_row(spark, monkeypatch, group):
    monkeypatch.setattr(joins, "GROUP", group)
    draw = np.random.default_rng(3)
    rows = [(s, at, i) for i, (s, at) in enumerate(zip(draw.permutation(1 << 10)[:600].tolist(), draw.integers(0, 50, 600).tolist(), strict=True))]
    wanted = {}
    for s, at, i in rows:
        before = [(t, j) for r, t, j in rows if (t, j) < (at, i) and (r ^ s).bit_count() <= 2]
        if before:
            wanted[i] = (max(before)[0], max(before)[1])
    got = joins.last_near(spark.createDataFrame(rows, "s long, at long, id long"), 10, 2, hot=16)
    assert {r.id: (r.at, r.last) for r in got.collect()} == wanted


def test_asof_events_hands_on_no_pairs(spark):
    plan = library.QUERIES["asof_events"](spark, SF)._jdf.queryExecution().toString()
    assert "InArrow" in plan and "SortMergeJoin" not in plan

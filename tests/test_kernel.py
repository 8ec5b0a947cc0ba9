"""Groups compared in numpy give the pairs of the joins, whatever parts the kernel takes."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from bitjoin.operators import joins
from bitjoin.operators import kernel as K
from bitjoin.sources import tables


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("parts", [0, 3, 4, 5])
def test_near_pairs_by_any_parts(monkeypatch, parts):
    monkeypatch.setattr(K, "_parts", lambda *_: parts)
    draw = np.random.default_rng(1)
    a, b = (np.unique(draw.integers(0, 1 << 14, 900)) for _ in range(2))
    for right in (None, b):
        other = a if right is None else right
        p, q = np.nonzero(np.bitwise_count(a[:, None] ^ other[None, :]) <= 2)
        wanted = sorted((u, v) for u, v in zip(a[p].tolist(), other[q].tolist()) if right is not None or u < v)
        got = [pair for u, v in K.near_pairs(a, right, list(range(14)), 2) for pair in zip(u.tolist(), v.tolist())]
        assert sorted(got) == wanted


@pytest.mark.parametrize("pruned", [True, False])
def test_grid_above_many_comparisons_takes_the_kernel(spark, monkeypatch, pruned):
    S = tables.random_subset(spark, 12, 1000)
    wanted = rows(joins.reference_join(S, 12, 2))
    monkeypatch.setattr(joins, "MANY", 1000)
    got = joins.grid_join(S, 12, 2, pruned=pruned)
    assert "ArrowFlatMapGroups" in got._jdf.queryExecution().toString() or "FlatMapGroupsInArrow" in got._jdf.queryExecution().toString()
    assert rows(got) == wanted


def test_raw_copies_are_counted(spark):
    S = tables.universe(spark, 10)
    raw = lambda kernel: joins.grid_join(S, 10, 2, J=4, pruned=False, hash="plain", raw=True, kernel=kernel)
    wanted = rows(raw("sql").groupBy("x", "y").agg(F.count(F.lit(1)).alias("copies")))
    assert rows(joins.counted_copies(raw("arrow"))) == rows(joins.counted_copies(raw("sql"))) == wanted


@pytest.mark.parametrize("group, parts", [(1 << 17, None), (40, None), (16, 5)])
def test_pieces_above_many_comparisons_take_the_kernel(spark, monkeypatch, group, parts):
    S = tables.random_subset(spark, 12, 1500)
    wanted = rows(joins.reference_join(S, 12, 2))
    monkeypatch.setattr(joins, "MANY", 100)
    monkeypatch.setattr(joins, "GROUP", group)
    got = joins.piece_join(S, 12, 2, hot=16, parts=parts)
    assert "InArrow" in got._jdf.queryExecution().toString() and rows(got) == wanted

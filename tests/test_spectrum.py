"""Pairs by distance from the transform equal those that are counted one by one."""

import pytest
from pyspark.sql import functions as F

from bitjoin.operators import joins, spectrum
from bitjoin.sources import tables


@pytest.mark.parametrize("bits, n, low", [(8, 256, 20), (12, 700, 20), (13, 900, 9), (11, 3, 4)])
def test_counts_equal_the_reference(spark, monkeypatch, bits, n, low):
    monkeypatch.setattr(spectrum, "LOW", low)
    S = tables.random_subset(spark, bits, n)
    wanted = joins.reference_join(S, bits, 5).groupBy("dist").agg(F.count(F.lit(1)).alias("n"))
    assert sorted(map(tuple, spectrum.distance_counts(S, bits, 5).collect())) == sorted(map(tuple, wanted.collect()))

"""Pairs that anchors find by lookups are those of the joins, and so are recalls."""

import pytest
from pyspark.sql import functions as F

from bitjoin import queries as library
from bitjoin.operators import joins
from bitjoin.operators import kernel as K
from bitjoin.plans import measure
from bitjoin.sources import tables


@pytest.mark.parametrize("m", [9, 60])
def test_anchors_look_strings_up(spark, monkeypatch, m):
    S = tables.random_subset(spark, 10, 400)
    anchors = tables.anchors_from_range(spark, 10, m)
    anchors = anchors.unionByName(anchors.filter("anchor_id < 4").withColumn("anchor_id", F.col("anchor_id") + 100))
    joined = joins.anchor_join(S, 10, 2, anchors=anchors, assign="scan")
    monkeypatch.setattr(K, "LOOKS", 500)
    assert sorted(joins.anchor_tally(S, 10, 2, anchors, tally=False).collect()) == sorted(joined.collect())
    assert tuple(joins.anchor_tally(S, 10, 2, anchors).first()) == (joined.count(), 0)


def test_recalls_are_those_of_the_join(spark):
    rows = {r.seed: r for r in library.QUERIES["anchor_recall"](spark, "/root/testdata/sf0.001").collect()}
    S, bits = library._w("universe", spark, "/root/testdata/sf0.001")
    assert sorted(rows) == list(range(library.SEEDS))
    for seed in (0, 7):
        wanted = measure.recall(joins.anchor_join(S, bits, 2, seed=seed), joins.piece_join(S, bits, 2)).first()
        assert (rows[seed].recall, rows[seed].wrong) == (wanted.recall, wanted.wrong)


def test_recall_shuffles_no_pair(spark):
    plan = library.QUERIES["anchor_recall"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().toString()
    assert "Join" not in plan


def test_failure_is_that_of_the_recalls(spark):
    found = library.QUERIES["anchor_failure"](spark, "/root/testdata/sf0.001")
    assert "Join" not in found._jdf.queryExecution().toString()
    rates = [1 - r.recall for r in library.QUERIES["anchor_recall"](spark, "/root/testdata/sf0.001").collect()]
    row = found.first()
    assert row.seeds == len(rates) == library.SEEDS and abs(row.rate - sum(rates) / len(rates)) < 1e-12 and row.upper >= row.rate

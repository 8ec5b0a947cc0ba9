"""Every method against brute force, its closed forms and its plan."""

import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from bitjoin.functions import bits as B
from bitjoin.functions import cost
from bitjoin.operators import joins
from bitjoin.operators.components import connected_components
from bitjoin.plans import measure, planner
from bitjoin.sources import tables


def brute(values, d):
    v = sorted({x for x in values if x is not None})
    return sorted((x, y, (x ^ y).bit_count()) for i, x in enumerate(v) for y in v[i + 1 :] if (x ^ y).bit_count() <= d)


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def strings(spark, values):
    return spark.createDataFrame([(v,) for v in values], "s long")


CHAIN = [0b0000, 0b0001, 0b0011, 0b0111, 0b1111]
METHODS = {
    "reference": joins.reference_join,
    "grid": joins.grid_join,
    "grid_unpruned": lambda S, b, d: joins.grid_join(S, b, d, pruned=False),
    "grid_arrow": lambda S, b, d: joins.grid_join(S, b, d, kernel="arrow"),
    "ball_full": joins.ball_full_join,
    "ball_full_two_sided": lambda S, b, d: joins.ball_full_join(S, b, d, one_sided=False),
    "ball_full_markers": lambda S, b, d: joins.ball_full_join(S, b, d, markers=True),
    "ball_full_prefilter": lambda S, b, d: joins.ball_full_join(S, b, d, prefilter=True),
    "ball_half": joins.ball_half_join,
    "ball_half_distinct": lambda S, b, d: joins.ball_half_join(S, b, d, emit="distinct"),
    "pieces": joins.piece_join,
    "pieces_value": lambda S, b, d: joins.piece_join(S, b, d, key="value"),
    "pieces_distinct": lambda S, b, d: joins.piece_join(S, b, d, emit="distinct"),
    "pieces_more": lambda S, b, d: joins.piece_join(S, b, d, parts=min(b, d + 3)),
    "pieces_hot": lambda S, b, d: joins.piece_join(S, b, d, hot=3),
    "anchors": lambda S, b, d: joins.anchor_join(S, b, d, m=5, repair=True),
    "anchors_all": lambda S, b, d: joins.anchor_join(S, b, d, m=5, emit="all", repair=True),
    "anchors_probe": lambda S, b, d: joins.anchor_join(S, b, d, m=5, assign="probe", repair=True),
}


@pytest.mark.parametrize("method", METHODS)
def test_method_equals_brute_force(spark, method):
    values = random.Random(3).sample(range(1 << 11), 120)
    for d in (1, 3):
        assert rows(METHODS[method](strings(spark, values), 11, d)) == brute(values, d)


@pytest.mark.parametrize("method", ["reference", "grid", "pieces", "ball_full", "ball_half", "anchors"])
@pytest.mark.parametrize("values", [[], [5], [None, 3, None, 1]])
def test_small_sets(spark, method, values):
    assert rows(METHODS[method](strings(spark, values), 4, 1)) == brute(values, 1)


def test_chain_counts(spark):
    assert [joins.piece_join(strings(spark, CHAIN), 4, d).count() for d in (1, 2, 3)] == [4, 7, 9]
    assert planner.fuzzy_join(strings(spark, CHAIN), 4, 4).count() == 10


def test_whole_universe_closed_form(spark):
    S = tables.universe(spark, 8)
    for d in (1, 2, 3, 4):
        assert joins.piece_join(S, 8, d).count() == 256 * (cost.ball_size(8, d) - 1) // 2


def test_equidistant_rule_loses_odd_distances(spark):
    S = tables.universe(spark, 8)
    got = [joins.ball_half_join(S, 8, d, emit="equidistant").select("x", "y").distinct().count() for d in (1, 2, 3, 4)]
    assert got == [0, 3584, 3584, 12544]


def test_code_words(spark):
    for bits in (7, 11):
        S = tables.universe(spark, bits)
        assert joins.code_join(S, bits).count() == (1 << bits) * bits // 2
    homes = tables.universe(spark, 15).select("s", joins.code_home(F.col("s"), 15).alias("h"))
    assert homes.select("h").distinct().count() == 2048
    assert homes.filter(B.distance("s", "h") > 1).count() == 0


def test_emissions(spark):
    S = tables.universe(spark, 8)
    assert measure.emitted(joins.grid_replicas(S, 5)) == cost.emissions("grid_pruned", 256, 8, 2, J=5)
    assert measure.emitted(joins.ball_records(S, 8, 2)) == cost.emissions("ball_full", 256, 8, 2)
    assert measure.emitted(joins.ball_records(S, 8, 2, True)) + 256 == cost.emissions("ball_full_one_sided", 256, 8, 2)
    assert measure.emitted(joins.piece_records(S, 8, 2)) == cost.emissions("pieces", 256, 8, 2)
    assert cost.emissions("ball_half", 256, 8, 3) == cost.emissions("ball_half", 256, 8, 4)
    anchors = joins.draw_anchors(spark, 8, 7)
    assert joins.anchor_members(S, anchors, 8, 1).count() == 7 * cost.ball_size(8, 2)


def test_grid_comparisons_do_not_depend_on_the_side(spark):
    S = tables.universe(spark, 9)
    for J in (2, 5):
        got = dict(r[1:] for r in measure.grid_comparisons(S, J, F.pmod("s", F.lit(J))).collect())
        assert got["pruned"] == 512 * 511 // 2
        assert got["unpruned"] > got["pruned"]


def test_anchor_recall(spark):
    S = tables.universe(spark, 11)
    truth = joins.reference_join(S, 11, 1)
    found = measure.recall(joins.anchor_join(S, 11, 1, seed=5), truth).first()
    assert found.wrong == 0 and found.recall > 0.99 and found.copies == 1
    assert cost.anchor_count(11, 1) == 1179 and cost.anchor_count(11, 2) == 212


def test_two_sets(spark):
    rng = random.Random(8)
    a, b = rng.sample(range(1 << 10), 60), rng.sample(range(1 << 10), 60)
    got = rows(joins.piece_join(strings(spark, a), 10, 2, other=strings(spark, b)))
    assert got == sorted((x, y, (x ^ y).bit_count()) for x in a for y in b if (x ^ y).bit_count() <= 2)


def test_wide_strings(spark):
    values = [(1 << 61) | 5, (1 << 61) | 4, 7, (1 << 60)]
    assert rows(joins.piece_join(strings(spark, values), 62, 3)) == brute(values, 3)
    with pytest.raises(ValueError):
        joins.piece_join(strings(spark, values), 63, 1)


@settings(max_examples=5, deadline=None)
@given(st.sets(st.integers(0, 1023), max_size=40), st.integers(0, 1023))
def test_exclusive_or_with_a_constant_moves_the_answer(spark, values, c):
    moved = rows(joins.piece_join(strings(spark, [v ^ c for v in values]), 10, 2))
    assert moved == sorted((min(x ^ c, y ^ c), max(x ^ c, y ^ c), d) for x, y, d in brute(values, 2))


def test_scramble_is_a_bijection(spark):
    for bits in (8, 13):
        assert spark.range(1 << bits).select(B.scramble("id", bits)).distinct().count() == 1 << bits


def test_plans(spark):
    S = tables.universe(spark, 8)

    def plan(df):
        df.collect()
        return df._jdf.queryExecution().executedPlan().toString()

    for df in (joins.piece_join(S, 8, 1), joins.piece_join(S, 8, 1, hot=4), joins.grid_join(S, 8, 1), joins.ball_half_join(S, 8, 2), joins.code_join(S, 8)):
        shown = plan(df)
        assert "Cartesian" not in shown and "NestedLoop" not in shown.replace("BroadcastNestedLoopJoin BuildRight, Cross", "")
        assert "SortMergeJoin" in shown and "REPARTITION_BY_NUM" in shown  # records are dealt out, not broadcast
    assert "ReusedExchange" in plan(joins.piece_join(S, 8, 1))
    assert "CollectMetrics" in plan(joins.ball_full_join(S, 8, 1, one_sided=False))


def test_tasks_follow_comparisons(spark):
    least = int(spark.conf.get("spark.sql.shuffle.partitions"))
    most = max(least, joins.TASKS_PER_CORE * spark.sparkContext.defaultParallelism)
    assert joins.tasks(spark, 0) == least and joins.tasks(spark, 1e15) == most
    assert joins.tasks(spark, (least + 1) * joins.TASK_COMPARISONS) == min(most, least + 1)


def test_hot_buckets_are_cut_whatever_the_sample(spark, monkeypatch):
    """One piece that most strings share, its bucket found in all of the records or in a sample of them."""
    values = [(7 << 8) | v for v in range(250)] + random.Random(4).sample(range(1 << 11), 100)
    S = strings(spark, sorted(set(values)))
    total, buckets = joins.hot_buckets(joins.piece_records(S, 11, 2), None, 64)
    assert buckets.agg({"side": "max"}).first()[0] >= 4 and total > 250 * 250
    for counted in (1 << 22, 150):
        monkeypatch.setattr(joins, "COUNTED", counted)
        assert rows(joins.piece_join(S, 11, 2, hot=64)) == brute(values, 2)


def test_front_door_drops_repeats(spark):
    S = strings(spark, [3, 3, 1, None, 1, 9])
    for method in ("auto", "pieces", "grid_pruned", "ball_half", "ball_full", "reference"):
        assert rows(planner.fuzzy_join(S, 4, 1, method)) == brute([3, 1, 9], 1)
    assert rows(planner.fuzzy_join(S, 4, 1, other=S)) == [(x, y, (x ^ y).bit_count()) for x in (1, 3, 9) for y in (1, 3, 9) if (x ^ y).bit_count() <= 1]


def test_scratch_tables_go_with_their_call(spark):
    import os

    from bitjoin.sources import storage

    folder = storage.application_dir(spark)
    connected_components(spark.createDataFrame([(1, 2)], "x long, y long")).count()
    assert not [f for f in os.listdir(folder) if "call" in f or f.startswith("stars")]


def test_planner():
    assert planner.choose(1 << 22, 24, 6)[0] == "pieces"
    assert planner.choose(1 << 30, 62, 3)[1]["parts"] > 4
    assert planner.refused("ball_full", 1 << 40, 62, 6)
    assert planner.refused("code_words", 100, 20, 2)


def test_model_findings():
    """What the model says of the 20- and 24-bit workloads."""
    n = 1 << 20
    full = [cost.emissions("ball_full", n, 24, d) for d in range(1, 7)]
    assert all(b > 4 * a for a, b in zip(full[:3], full[1:4], strict=True))
    anchors = [round(cost.emissions("anchors", n, 24, d) / n) for d in range(1, 7)]
    assert anchors == [83, 297, 565, 678, 566, 354]
    assert all(cost.emissions("pieces", n, 24, d) < cost.emissions("ball_half", n, 24, d) for d in range(1, 7))


def test_components(spark):
    edges = [(i, i + 1) for i in range(30)] + [(100, 101), (101, 102), (7, 7), (None, 3)]
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(edges, "x long, y long")).collect()}
    assert got == {**{i: 0 for i in range(31)}, 100: 100, 101: 100, 102: 100}


def test_skyline_and_crossover(spark):
    table = spark.createDataFrame([("grid_pruned", 1, 8.0, 9.0), ("a", 1, 4.0, 9.0), ("b", 1, 9.0, 1.0), ("a", 2, 9.0, 9.0), ("grid_pruned", 2, 8.0, 9.0)], "method string, d int, emitted double, comparisons double")
    assert {(r.method, r.d) for r in measure.skyline(table).collect()} == {("a", 1), ("b", 1), ("grid_pruned", 2)}
    wide = table.withColumn("bits", F.lit(4))
    assert {(r.method, r.d) for r in measure.crossover(wide, "emitted").collect()} == {("a", 2), ("b", 1)}


def test_sources(spark, tmp_path):
    S = strings(spark, [1, 5, 9])
    for kind in ("parquet", "orc", "json", "csv"):
        S.coalesce(1).write.format(kind).option("header", True).save(str(tmp_path / kind))
        assert sorted(r.s for r in tables.read_bits(spark, str(tmp_path / kind), kind).collect()) == [1, 5, 9]
    S.select(B.bits_to_string("s", 6)).coalesce(1).write.text(str(tmp_path / "text"))
    assert sorted(r.s for r in tables.read_bits(spark, str(tmp_path / "text"), "text").collect()) == [1, 5, 9]
    tables.write_bucketed(joins.piece_join(strings(spark, CHAIN), 4, 2), "bucketed_pairs", 4)
    assert spark.table("bucketed_pairs").count() == 7
    spark.sql("DROP TABLE bucketed_pairs")
    tables.write_pairs(joins.piece_join(strings(spark, CHAIN), 4, 2), str(tmp_path / "pairs"))
    assert spark.read.parquet(str(tmp_path / "pairs")).filter("dist = 1").count() == 4

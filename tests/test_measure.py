"""Measures on small inputs with known answers."""

import json

from bitjoin.operators import joins
from bitjoin.plans import measure
from bitjoin.sources import tables


def test_event_log(spark, tmp_path):
    task = lambda stage, run, written, read: {"Event": "SparkListenerTaskEnd", "Stage ID": stage, "Task Info": {"Launch Time": 1000, "Finish Time": 3000}, "Task Metrics": {"Executor Run Time": run, "Executor CPU Time": run * 500_000, "Disk Bytes Spilled": 0, "Shuffle Write Metrics": {"Shuffle Bytes Written": written, "Shuffle Write Time": 2_000_000, "Shuffle Records Written": 7}, "Shuffle Read Metrics": {"Fetch Wait Time": 1, "Total Records Read": read}}}
    (tmp_path / "log").write_text("\n".join(map(json.dumps, [{"Event": "SparkListenerJobStart"}, task(0, 100, 4000, 0), task(1, 50, 0, 7)])))
    seen = measure.phase_times(measure.read_event_log(spark, str(tmp_path / "log"))).first()
    assert (seen.total_ms, seen.shuffle_bytes, seen.cpu_share, seen.bytes_per_second) == (150, 4000, 0.5, 2000.0)
    assert seen.map_ms > seen.reduce_ms > 0


def test_phases_of_a_run(spark):
    S = tables.universe(spark, 8)
    seen = measure.run_phases(spark, lambda: joins.piece_records(S, 8, 1).groupBy("i", "k").count().collect())
    assert seen["shuffle_bytes"] > 0 and seen["total_ms"] >= seen["map_ms"] > 0


def test_recall_counts_copies_and_wrong_pairs(spark):
    truth = spark.createDataFrame([(1, 2), (3, 4)], "x long, y long")
    answer = spark.createDataFrame([(1, 2), (1, 2), (7, 8)], "x long, y long")
    assert tuple(measure.recall(answer, truth).first()) == (0.5, 1, 1.5)


def test_buckets(spark):
    profile = measure.bucket_profile(joins.piece_records(tables.universe(spark, 8), 8, 1), ["i", "k"])
    assert tuple(measure.bucket_summary(profile).first()) == (16, 16, 512, 32)
    assert measure.comparisons(profile).first()[0] == 32 * 16 * 15 // 2

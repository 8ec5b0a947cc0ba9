"""Streams replayed to the end equal the batch answer."""

from pyspark.sql import functions as F

from bitjoin.functions import bits as B
from bitjoin.operators import joins
from bitjoin.plans import measure
from bitjoin.sources import tables
from bitjoin.streaming import match

SF = "/root/testdata/sf0.001"


def test_stream_pairs_equal_batch(spark):
    stream = match.event_stream(spark, SF)
    got = match.run_to_end(match.stream_pairs(stream, 13, 3, gap="6 hours", late="3650 days"), "pairs-of-stream")
    rows = tables.events(spark, SF)
    a = rows.select(F.col("event_id").alias("id_x"), F.col("s").alias("x"), F.col("ts").alias("tx"))
    b = rows.select(F.col("event_id").alias("id_y"), F.col("s").alias("y"), F.col("ts").alias("ty"))
    near = (F.col("ty") >= F.col("tx")) & (F.col("ty") <= F.col("tx") + F.expr("INTERVAL 6 HOURS")) & (F.col("id_x") != F.col("id_y"))
    wanted = a.join(b, near & (B.distance("x", "y") <= 3)).select("id_x", "id_y")
    assert sorted(map(tuple, got.select("id_x", "id_y").collect())) == sorted(map(tuple, wanted.collect()))


def test_kept_buckets_equal_batch(spark):
    """Members kept for longer than the table lasts meet all later ones; the replay ends by itself."""
    stream = match.event_stream(spark, SF)
    got = match.run_to_end(match.stream_buckets(stream, 13, 2, keep_ms=3650 * 86_400_000), "buckets-of-stream", state_store=match.ROCKS)
    wanted = joins.piece_join(tables.events(spark, SF).select("s"), 13, 2)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, wanted.collect()))


def test_expired_members_leave_their_bucket():
    """A timer drops the members that it finds expired and is set again for the next one."""
    held, timers = [(5, 1000), (6, 9000)], []

    class State:
        def get(self):
            return iter(held)

        def clear(self):
            held.clear()

        def put(self, rows):
            held.extend(rows)

    class Handle:
        def getListState(self, *_):
            return State()

        def registerTimer(self, at):
            timers.append(at)

    class Timer:
        def getExpiryTimeInMs(self):
            return 6000

    bucket = match.PieceBuckets(8, 1, 5000)
    bucket.init(Handle())
    assert all(f.empty for f in bucket.handleExpiredTimer((0, 5), None, Timer()))
    assert held == [(6, 9000)] and timers == [14000]


def test_guard_cancels(spark):
    slow = spark.range(1 << 40).filter(F.sin("id") > 2)
    seen = measure.guarded_run(spark, lambda: slow.count(), 1.0)
    assert not seen["done"] and seen["seconds"] < 60
    assert measure.guarded_run(spark, lambda: spark.range(5).count(), 30.0)["result"] == 5

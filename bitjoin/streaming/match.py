"""Streams: new strings against a stored set, streams against each other, windows, late data and kept buckets."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor

from bitjoin.functions.bits import distance, scramble
from bitjoin.functions.cost import piece_masks
from bitjoin.operators.joins import first_match, piece_records
from bitjoin.sources.storage import remove, scratch_path, ship
from bitjoin.sources.tables import event_bits

ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``events`` as a file stream: (event_id, s, ts, event_type); the time is cast, as watermarks need."""
    path = f"{sf_dir}/events.parquet"
    schema, bits = spark.read.parquet(path).schema, event_bits(spark, sf_dir)
    folder, _, name = path.rpartition("/")
    raw = spark.readStream.schema(schema).option("pathGlobFilter", name).parquet(folder)
    return raw.select("event_id", scramble("event_id", bits).alias("s"), F.col("ts").cast("timestamp").alias("ts"), "event_type")


def _keys(bits: int, d: int):
    """(i, k) of every piece of ``s``."""
    return F.inline(F.array(*(F.struct(F.lit(i).alias("i"), F.col("s").bitwiseAND(F.lit(m)).alias("k")) for i, m in enumerate(piece_masks(bits, d + 1)))))


def stream_match(stream: DataFrame, stored: DataFrame, bits: int, d: int) -> DataFrame:
    """Pairs of new strings with the stored set, by pieces: a stateless stream-static join."""
    new = stream.select("*", _keys(bits, d)).withColumnRenamed("s", "x")
    old = piece_records(stored, bits, d).withColumnRenamed("s", "y")
    return new.join(old, ["i", "k"]).filter((distance("x", "y") <= d) & (F.col("x") != F.col("y")) & first_match(bits, d)).select("event_id", "x", "y", distance("x", "y").alias("dist"))


def stream_pairs(stream: DataFrame, bits: int, d: int, gap: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Pairs of events at most ``gap`` apart and within d: a stream-stream join with watermarks on both sides."""
    rows = stream.select("event_id", "s", "ts", _keys(bits, d))
    span = F.expr(f"greatest(1L, 2 * unix_micros(timestamp_seconds(0) + INTERVAL {gap}))")  # no gap reaches past the next span
    at = lambda time: F.floor(F.unix_micros(time) / span)
    a = rows.withColumnsRenamed({"event_id": "id_x", "s": "x", "ts": "tx"}).withColumn("g", at("tx")).withWatermark("tx", late).alias("a")
    b = rows.withColumnsRenamed({"event_id": "id_y", "s": "y", "ts": "ty", "i": "j", "k": "l"}).withColumn("h", F.explode(F.array(at("ty"), at("ty") - 1))).withWatermark("ty", late).alias("b")
    near = (F.col("i") == F.col("j")) & (F.col("k") == F.col("l")) & (F.col("g") == F.col("h")) & (F.col("ty") >= F.col("tx")) & (F.col("ty") <= F.col("tx") + F.expr(f"INTERVAL {gap}"))
    met = a.join(b, near).filter((F.col("id_x") != F.col("id_y")) & (distance("x", "y") <= d) & first_match(bits, d))
    return met.select("id_x", "id_y", "tx", "ty", distance("x", "y").alias("dist"))


def stream_window(stream: DataFrame, length: str = "1 day", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """Events and distinct strings in windows of event time."""
    grouped = stream.withWatermark("ts", late).groupBy(F.window("ts", length, slide) if slide else F.window("ts", length))
    return grouped.agg(F.count(F.lit(1)).alias("n"), F.sum(F.bit_count("s")).alias("ones")).select(F.col("window.start").alias("start"), "n", "ones")


def stream_sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    """Events of one type in sessions that end after a gap."""
    found = stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return found.select(F.col("session_window.start").alias("start"), "event_type", "n")


def stream_dedup(stream: DataFrame, keep_bits: int, late: str = "1 day") -> DataFrame:
    """The first event of each low part of the string, within the watermark."""
    part = F.col("s").bitwiseAND(F.lit((1 << keep_bits) - 1))
    return stream.withColumn("part", part).withWatermark("ts", late).dropDuplicatesWithinWatermark(["part"])


class PieceBuckets(StatefulProcessor):
    """Members of a piece bucket, kept until the watermark is ``keep_ms`` past their time; new strings are paired with those there."""

    def __init__(self, bits: int, d: int, keep_ms: int) -> None:
        self.masks, self.d, self.keep_ms = piece_masks(bits, d + 1), d, keep_ms

    def init(self, handle) -> None:
        self.handle = handle
        self.members = handle.getListState("members", "s long, at long")

    def _held(self) -> np.ndarray:
        return np.array([tuple(r) for r in self.members.get()], np.int64).reshape(-1, 2)

    def _pairs(self, new: np.ndarray, old: np.ndarray, key: int, inner: bool):
        """Pairs of new strings with old ones, or with the new ones before them, a tile at a time."""
        for a in range(0, len(new), 2048):
            for b in range(0, a + 1 if inner else len(old), 2048):
                apart = new[a : a + 2048, None] ^ old[None, b : b + 2048]
                good = (np.bitwise_count(apart) <= self.d) & (apart != 0)
                for mask in self.masks[:key]:
                    good &= (apart & mask) != 0
                p, q = np.nonzero(good)
                if inner:
                    before = b + q < a + p
                    p, q = p[before], q[before]
                u, v = new[a + p], old[b + q]
                yield pd.DataFrame({"x": np.minimum(u, v), "y": np.maximum(u, v), "dist": np.bitwise_count(u ^ v).astype(np.int32)})

    def handleInputRows(self, key, rows, timerValues):
        held, first = self._held(), None
        for frame in rows:
            new = frame["s"].to_numpy(np.int64)
            at = frame["ts"].to_numpy("datetime64[ms]").astype(np.int64)
            if not len(new):
                continue
            yield from self._pairs(new, held[:, 0], int(key[0]), False)
            yield from self._pairs(new, new, int(key[0]), True)
            held = np.concatenate([held, np.stack([new, at], 1)])
            self.members.appendList([tuple(map(int, r)) for r in zip(new, at, strict=True)])
            first = int(at.min()) if first is None else min(first, int(at.min()))
        if first is not None:
            self.handle.registerTimer(first + self.keep_ms)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo):
        held = self._held()
        held = held[held[:, 1] + self.keep_ms > expiredTimerInfo.getExpiryTimeInMs()]
        self.members.clear()
        if len(held):
            self.members.put([tuple(map(int, r)) for r in held])
            self.handle.registerTimer(int(held[:, 1].min()) + self.keep_ms)
        yield pd.DataFrame({"x": np.zeros(0, np.int64), "y": np.zeros(0, np.int64), "dist": np.zeros(0, np.int32)})

    def close(self) -> None:
        pass


def stream_buckets(stream: DataFrame, bits: int, d: int, keep_ms: int = 86_400_000, late: str = "1 day") -> DataFrame:
    """Pairs of a stream with itself through kept buckets (needs the RocksDB state store).

    State is bounded by the watermark: timers of event time drop members, so a replay to the end does end.
    """
    ship(stream.sparkSession)
    keyed = stream.select("s", "ts", _keys(bits, d)).withWatermark("ts", late)
    return keyed.groupBy("i", "k").transformWithStateInPandas(PieceBuckets(bits, d, keep_ms), "x long, y long, dist int", "Append", "EventTime")


def run_to_end(stream: DataFrame, name: str, mode: str = "append", state_store: str | None = None) -> DataFrame:
    """Replay all that is there into a table of the shared folder and return it; nothing is gathered in the driver."""
    spark = stream.sparkSession
    base = scratch_path(spark, name)
    rows = f"{base}/rows"
    writer = stream.writeStream.queryName(f"{name}-{uuid.uuid4().hex}").outputMode(mode).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True)
    provider = "spark.sql.streaming.stateStore.providerClass"
    old = spark.conf.get(provider)
    if state_store:
        spark.conf.set(provider, state_store)
    try:
        if mode == "append":
            query = writer.format("parquet").option("path", rows).start()
        else:  # the whole result anew with each batch
            spark.createDataFrame([], stream.schema).write.parquet(rows)
            query = writer.foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(rows)).start()
        query.awaitTermination()
    finally:
        if state_store:
            spark.conf.set(provider, old)
    remove(spark, f"{base}/checkpoint")
    return spark.read.schema(stream.schema).parquet(rows)

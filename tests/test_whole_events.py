"""Queries on events take every event, above 2^13 too."""

import duckdb
import pytest

from bitjoin import queries as library
from bitjoin.sources import tables
from bitjoin.streaming import match
from tests.test_queries import canon

SF = "/root/testdata/sf0.01"  # 10,000 events


def test_sources_keep_every_event(spark):
    assert tables.event_bits(spark, SF) == 14
    assert tables.events(spark, SF).select("s").distinct().count() == 10_000
    got = match.run_to_end(match.event_stream(spark, SF).select("event_id"), "every_event")
    assert got.distinct().count() == 10_000


@pytest.mark.parametrize("name", ["interval_events", "asof_events", "window_events", "stream_match", "stream_window", "stream_dedup", "stream_pairs", "stream_sessions", "stream_buckets"])
def test_events_equal_their_twins(spark, name):
    con = duckdb.connect()
    for table in ("events", "orders"):
        con.sql(f"CREATE VIEW {table} AS SELECT * FROM '{SF}/{table}.parquet'")
    got, wanted = library.QUERIES[name](spark, SF), con.sql(library.ORACLES[name])
    assert sorted(got.columns) == sorted(wanted.columns)
    assert canon(got.columns, [tuple(r) for r in got.collect()]) == canon(wanted.columns, wanted.fetchall())

"""Queries of the library against their DuckDB twins on the smallest tables, and the driver's contract."""

import math
import os

import duckdb
import pytest

import __spark_entry__ as entry
from bitjoin import queries as library

SF = "/root/testdata/sf0.001"
NAMES = ["piece_positional_universe", "piece_combination", "grid_copies", "grid_comparisons", "ball_half_equidistant", "anchor_coverage", "code_words", "near_documents", "near_vectors_62", "two_set_leak", "clusters", "udtf_ball", "skyline", "distance_sweep_wide", "nearest_k", "outer_payload", "multiway", "sql_view", "ball_limits", "pruning_gain", "join_merge", "join_shuffled_hash", "join_cartesian", "subqueries", "sample_estimate", "neighbour_maps", "bucket_statistics", "approximate_distinct", "ranked_distances"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for name in os.listdir(SF):
        con.sql(f"CREATE VIEW {name.split('.')[0]} AS SELECT * FROM '{SF}/{name}'")
    return con


def plain(value):
    if value is None or (isinstance(value, float) and math.isnan(value)):
        return None
    return round(value, 6) if isinstance(value, float) else value


def canon(columns, rows):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted((tuple(plain(r[i]) for i in order) for r in rows), key=repr)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_its_twin(spark, duck, name):
    got = library.QUERIES[name](spark, SF)
    wanted = duck.sql(library.ORACLES[name])
    assert sorted(got.columns) == sorted(wanted.columns)
    assert canon(got.columns, [tuple(r) for r in got.collect()]) == canon(wanted.columns, wanted.fetchall())


def test_contract(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert entry.entry(spark).count() == 4608  # 8-bit universe, distance 2


def test_no_query_reads_a_part_of_its_table(spark):
    assert library.QUERIES["outer_payload"](spark, SF).count() == 1_500
    assert library.QUERIES["window_events"](spark, SF).agg({"n": "sum"}).first()[0] == 1_000

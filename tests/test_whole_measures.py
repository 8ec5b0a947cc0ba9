"""Measured queries run every method at every distance, whatever the size of the input."""

import json

from bitjoin import queries as library
from bitjoin.plans import experiments, measure, planner
from bitjoin.plans.workloads import WORKLOADS
from bitjoin.sources import tables

SF = "/root/testdata/sf0.001"
SEEN = dict.fromkeys(("map_ms", "shuffle_ms", "reduce_ms", "total_ms", "cpu_ms", "shuffle_bytes", "shuffle_records", "wall_s", "peak_bytes_per_second"), 1.0)


def test_measured_runs_take_every_distance(spark, monkeypatch, tmp_path):
    tables.load(spark, SF, "orders").limit(1).crossJoin(spark.range(1 << 14)).write.parquet(f"{tmp_path}/orders.parquet")
    monkeypatch.setattr(planner, "fuzzy_join", lambda *_: None)
    monkeypatch.setattr(measure, "run_phases", lambda *_: SEEN)
    runs = {(r.workload, r.method, r.d) for r in library.phase_times(spark, str(tmp_path)).collect()}
    assert runs == {(w, m, d) for w in ("universe", "mid_1", "mid_2") for m in library.METHODS for d in WORKLOADS[w].distances(12)}
    assert max(d for *_, d in runs) == 4


def test_experiments_refuse_no_method(spark, monkeypatch, capsys):
    monkeypatch.setattr(planner, "refused", lambda *_: True)
    monkeypatch.setattr(measure, "run_phases", lambda *_: SEEN)
    monkeypatch.setattr(type(spark), "stop", lambda _: None)
    monkeypatch.setattr(tables, "base_bits", lambda *_: 6)
    experiments.run(SF, "2", "true", "mid_2", "2")
    lines = [json.loads(line) for line in capsys.readouterr().out.splitlines() if line.startswith("{")]
    assert [(x["method"], x["d"]) for x in lines] == [(m, d) for d in (1, 2) for m in experiments.METHODS]
    assert all(x["shuffle_bytes"] == 1.0 for x in lines)

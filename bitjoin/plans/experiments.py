"""Experiments that need a session of their own: ``python -m bitjoin.plans.experiments SF_DIR [CPUS] [WORKLOAD,...] [MOST_D]``.

Every method over the scaled workloads and distances, with and without shuffle compression (a setting that is
fixed when a session starts): one JSON line a run with phases, bytes, records, CPU share and write rates.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys

METHODS = ("grid_pruned", "ball_full_one_sided", "ball_half", "pieces", "anchors")


def run(sf_dir: str, cpus: str, compress: str, workloads: str, most_d: str) -> None:
    from pyspark.sql import SparkSession

    from bitjoin.plans import measure, planner
    from bitjoin.plans.workloads import WORKLOADS
    from bitjoin.sources import tables

    settings = {"spark.shuffle.compress": compress, "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false", "spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.shuffle.partitions": cpus}
    spark = SparkSession.builder.master(f"local[{cpus}]").config(map=settings).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    e = tables.base_bits(spark, sf_dir)
    joined = planner.fuzzy_join(tables.universe(spark, 8), 8, 2, "pieces")
    joined.write.format("noop").mode("overwrite").save()  # compiled before the clock runs
    for name in workloads.split(","):
        w = WORKLOADS[name]
        S, n = w.strings(spark, sf_dir, e), w.n(e)
        for d in (d for d in w.distances(e) if d <= int(most_d)):
            for method in METHODS:
                about = {"workload": name, "bits": w.bits(e), "n": n, "d": d, "method": method, "compress": compress}
                pairs = planner.fuzzy_join(S, w.bits(e), d, method)
                seen = measure.run_phases(spark, lambda p=pairs: p.write.format("noop").mode("overwrite").save())
                print(json.dumps(about | {"cpu_share": seen["cpu_ms"] / max(seen["total_ms"], 1)} | seen), flush=True)
    spark.stop()


def apart(sf_dir: str, cpus: str, compress: str, workloads: str, most_d: str) -> list[dict]:
    """The lines of a run in a process of its own."""
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    env = {k: v for k, v in os.environ.items() if k not in ("PYSPARK_GATEWAY_PORT", "PYSPARK_GATEWAY_SECRET", "PYSPARK_SUBMIT_ARGS")} | {"PYTHONPATH": f"{root}:{os.environ.get('PYTHONPATH', '')}"}
    said = subprocess.run([sys.executable, "-m", "bitjoin.plans.experiments", "--one", sf_dir, cpus, compress, workloads, most_d], check=True, capture_output=True, text=True, env=env)
    return [json.loads(line) for line in said.stdout.splitlines() if line.startswith("{")]


def main(args: list[str]) -> None:
    if args[:1] == ["--one"]:
        run(*args[1:6])
        return
    sf_dir, cpus, workloads, most_d = [*args, *["", "4", "universe,mid_1,mid_2", "9"][len(args) :]][:4]
    for compress in ("true", "false"):
        for line in apart(sf_dir, cpus, compress, workloads, most_d):
            print(json.dumps(line), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])

"""Cost and accuracy measures: records, comparisons, copies, recall, phase times, bytes, skyline."""

from __future__ import annotations

import threading
import time
from collections import Counter

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from bitjoin.functions import cost
from bitjoin.sources import storage


def emitted(records: DataFrame) -> int:
    """Communication cost: records from map to reduce."""
    return records.count()


def bucket_profile(records: DataFrame, key: list[str]) -> DataFrame:
    return records.groupBy(*key).agg(F.count(F.lit(1)).alias("size"))


def bucket_summary(profile: DataFrame) -> DataFrame:
    return profile.agg(F.max("size").alias("largest"), F.percentile_approx("size", 0.99).alias("p99"), F.sum("size").alias("records"), F.count(F.lit(1)).alias("buckets"))


def comparisons(profile: DataFrame) -> DataFrame:
    """Distance evaluations of buckets that compare all their pairs; nothing is compared to count them."""
    return profile.agg(F.coalesce(F.sum(F.expr("size * (size - 1) div 2")), F.lit(0)).alias("comparisons"))


def grid_comparisons(S: DataFrame, J: int, hash) -> DataFrame:
    """Comparisons of the unpruned and the pruned grid, from the number of strings a hash value has."""
    sizes = S.groupBy(hash.alias("h")).agg(F.count(F.lit(1)).alias("n"))
    a, b = sizes.withColumnsRenamed({"h": "i", "n": "ni"}), sizes.withColumnsRenamed({"h": "j", "n": "nj"})
    cells = a.join(F.broadcast(b), F.col("i") <= F.col("j"))  # J values at most
    same = F.col("i") == F.col("j")
    whole = F.when(same, F.expr("ni * (ni - 1) div 2")).otherwise(F.expr("(ni + nj) * (ni + nj - 1) div 2"))
    cut = F.when(same, F.expr("ni * (ni - 1) div 2")).otherwise(F.expr("ni * nj"))
    return cells.agg(F.sum(whole).alias("unpruned"), F.sum(cut).alias("pruned")).select(F.lit(J).alias("J"), F.expr("stack(2, 'unpruned', unpruned, 'pruned', pruned) as (variant, comparisons)"))


def recall(answer: DataFrame, truth: DataFrame) -> DataFrame:
    """Share of true pairs found, wrong pairs, and copies per distinct pair."""
    found = answer.groupBy("x", "y").agg(F.count(F.lit(1)).alias("copies"))
    both = truth.select("x", "y", F.lit(True).alias("right")).join(found, ["x", "y"], "full")
    n, hit = F.count("right"), F.count(F.when(F.col("right") & F.col("copies").isNotNull(), 1))
    return both.agg(F.when(n > 0, hit / n).otherwise(F.lit(1.0)).alias("recall"), F.count(F.when(F.col("right").isNull(), 1)).alias("wrong"), (F.sum("copies") / F.count("copies")).alias("copies"))


def model_ratio(measured: float, method: str, n: int, bits: int, d: int, **options) -> float:
    """Measured over predicted communication."""
    return measured / cost.emissions(method, n, bits, d, **options)


def model_table(spark: SparkSession, n: int, widths: list[int], distances: list[int], methods: list[str], J: int = 16) -> DataFrame:
    """Predicted cost of every method: method, bits, d, emitted, comparisons."""
    rows = [(m, b, d, float(cost.emissions(m, n, b, d, J=J)), float(cost.comparisons(m, n, b, d, J=J))) for m in methods for b in widths for d in distances if d <= b // 4]
    return spark.createDataFrame(rows, "method string, bits int, d int, emitted double, comparisons double")


def skyline(metrics: DataFrame, by: tuple[str, ...] = ("d",), costs: tuple[str, str] = ("emitted", "comparisons")) -> DataFrame:
    """Methods that no other beats in both costs."""
    other = metrics.select(*(F.col(c).alias(f"o_{c}") for c in (*by, *costs)))
    same = [F.col(c) == F.col(f"o_{c}") for c in by]
    no_worse = [F.col(f"o_{c}") <= F.col(c) for c in costs]
    better = (F.col(f"o_{costs[0]}") < F.col(costs[0])) | (F.col(f"o_{costs[1]}") < F.col(costs[1]))
    test = better
    for t in (*same, *no_worse):
        test = test & t
    return metrics.join(other, test, "left_anti")


def crossover(metrics: DataFrame, cost_: str, base: str = "grid_pruned", by: tuple[str, ...] = ("bits",)) -> DataFrame:
    """Smallest distance at which a method costs more than the base: method, by..., d."""
    yard = metrics.filter(F.col("method") == base).select(*by, "d", F.col(cost_).alias("yard"))
    return metrics.filter(F.col("method") != base).join(yard, [*by, "d"]).filter(F.col(cost_) > F.col("yard")).groupBy("method", *by).agg(F.min("d").alias("d"))


def growth(metrics: DataFrame, cost_: str, over: str, by: tuple[str, ...]) -> DataFrame:
    """Ratio of a cost to that of the step before."""
    line = W.partitionBy(*by).orderBy(over)
    return metrics.withColumn("ratio", F.col(cost_) / F.lag(cost_).over(line))


def shape(metrics: DataFrame, a: str, b: str, by: str = "method") -> DataFrame:
    """Correlation of two costs over the distances, null where one of them does not move."""
    wide = F.stddev_pop(a) * F.stddev_pop(b)
    return metrics.groupBy(by).agg(F.when(wide > 0, F.covar_pop(a, b) / F.when(wide > 0, wide)).alias("corr"))


def guarded_run(spark: SparkSession, job, seconds: float) -> dict:
    """Run an action; cancel it after a time.  {'done': bool, 'seconds': float, 'result': ...}"""
    context, group = spark.sparkContext, f"guard-{time.monotonic_ns()}"
    stop = threading.Event()

    def watch():
        pause = seconds
        while not stop.wait(pause):  # jobs that a query starts after the first cancel too
            context.cancelJobsWithTag(group)
            pause = 0.2

    context.addJobTag(group)
    began = time.monotonic()
    guard = threading.Thread(target=watch, daemon=True)
    guard.start()
    try:
        return {"done": True, "result": job(), "seconds": time.monotonic() - began}
    except Exception as error:
        if "cancel" not in str(error).lower():
            raise
        return {"done": False, "result": None, "seconds": time.monotonic() - began}
    finally:
        stop.set()
        context.removeJobTag(group)


def read_event_log(spark: SparkSession, path: str) -> DataFrame:
    """Task metrics of an event log: stage, run and CPU time, shuffle bytes written and read, waits, spills."""
    # nested names hold blanks: read the text and take them by path
    lines = spark.read.text(path).filter(F.get_json_object("value", "$.Event") == "SparkListenerTaskEnd")
    at = lambda p: F.get_json_object("value", p).cast("long")
    return lines.select(
        at("$['Stage ID']").alias("stage"),
        at("$['Task Metrics']['Executor Run Time']").alias("run_ms"),
        (at("$['Task Metrics']['Executor CPU Time']") / 1_000_000).alias("cpu_ms"),
        at("$['Task Metrics']['Shuffle Write Metrics']['Shuffle Bytes Written']").alias("written"),
        (at("$['Task Metrics']['Shuffle Write Metrics']['Shuffle Write Time']") / 1_000_000).alias("write_ms"),
        at("$['Task Metrics']['Shuffle Write Metrics']['Shuffle Records Written']").alias("records"),
        at("$['Task Metrics']['Shuffle Read Metrics']['Fetch Wait Time']").alias("wait_ms"),
        at("$['Task Metrics']['Shuffle Read Metrics']['Total Records Read']").alias("records_read"),
        at("$['Task Metrics']['Disk Bytes Spilled']").alias("spilled"),
        at("$['Task Info']['Launch Time']").alias("began"),
        at("$['Task Info']['Finish Time']").alias("ended"),
    )


def phase_times(log: DataFrame) -> DataFrame:
    """Map, shuffle and reduce seconds: stages that read no shuffle are map stages."""
    reads = F.coalesce(F.col("records_read"), F.lit(0)) > 0
    writes = F.coalesce(F.col("write_ms"), F.lit(0.0))
    waits = F.coalesce(F.col("wait_ms"), F.lit(0))
    return log.agg(
        F.sum(F.when(~reads, F.col("run_ms") - writes).otherwise(0)).alias("map_ms"),
        F.sum(writes + waits).alias("shuffle_ms"),
        F.sum(F.when(reads, F.col("run_ms") - waits - writes).otherwise(0)).alias("reduce_ms"),
        F.sum("run_ms").alias("total_ms"),
        F.sum("written").alias("shuffle_bytes"),
        F.sum("spilled").alias("spilled"),
        (F.sum("cpu_ms") / F.sum("run_ms")).alias("cpu_share"),
        (F.sum("written") / ((F.max("ended") - F.min("began")) / 1000)).alias("bytes_per_second"),
    )


def run_phases(spark: SparkSession, action) -> dict:
    """Run an action and sum the stages that it added, from the application's own status store.

    Stages that read no shuffle are map stages, the others reduce stages; writing and waiting is shuffle time.
    Records that share a row of a shuffle count each.
    """
    store, gateway = spark.sparkContext._jsc.sc().statusStore(), spark.sparkContext._gateway

    def stages():
        listed = store.stageList(None, False, False, gateway.new_array(gateway.jvm.double, 0), gateway.jvm.java.util.ArrayList())
        return {(s.stageId(), s.attemptId()): s for s in (listed.apply(i) for i in range(listed.size())) if s.status().toString() == "COMPLETE"}

    bus = spark.sparkContext._jsc.sc().listenerBus()
    bus.waitUntilEmpty(30_000)
    before, inside = set(stages()), storage.packed(spark)
    held = inside.value
    began = time.monotonic()
    action()
    wall = time.monotonic() - began
    bus.waitUntilEmpty(30_000)
    seconds: Counter = Counter()  # bytes written, by second
    out = dict.fromkeys(("map_ms", "shuffle_ms", "reduce_ms", "total_ms", "cpu_ms", "shuffle_bytes", "shuffle_records", "spilled"), 0.0)
    out["shuffle_records"] += inside.value - held
    for key, s in stages().items():
        if key in before:
            continue
        moved = s.shuffleWriteTime() / 1e6 + s.shuffleFetchWaitTime()
        out["reduce_ms" if s.shuffleReadRecords() else "map_ms"] += max(0.0, s.executorRunTime() - moved)
        out["shuffle_ms"] += moved
        out["total_ms"] += s.executorRunTime()
        out["cpu_ms"] += s.executorCpuTime() / 1e6
        out["shuffle_bytes"] += s.shuffleWriteBytes()
        out["shuffle_records"] += s.shuffleWriteRecords()
        out["spilled"] += s.diskBytesSpilled()
        if s.shuffleWriteBytes():
            listed = store.taskList(*key, 1 << 20)
            for t in (listed.apply(i) for i in range(listed.size())):
                if t.taskMetrics().isDefined():
                    start, ran = t.launchTime().getTime() / 1000, max(t.taskMetrics().get().executorRunTime(), 1) / 1000
                    bytes_ = t.taskMetrics().get().shuffleWriteMetrics().bytesWritten()
                    for second in range(int(start), int(start + ran) + 1):  # spread evenly over the task's time
                        share = min(start + ran, second + 1) - max(start, second)
                        seconds[second] += bytes_ * max(share, 0.0) / ran
    return out | {"wall_s": wall, "peak_bytes_per_second": float(max(seconds.values(), default=0.0))}

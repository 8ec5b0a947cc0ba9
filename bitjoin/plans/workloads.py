"""The experiment workloads: generated sets of 2^e, 2 * 2^e and 4 * 2^e strings, e following the size of ``orders``."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from bitjoin.sources import tables


@dataclass(frozen=True)
class Workload:
    """n = times * 2^e strings out of the universe of e + extra bits."""

    name: str
    extra: int
    times: int

    def bits(self, e: int) -> int:
        return e + self.extra

    def n(self, e: int) -> int:
        return self.times << e

    def strings(self, spark: SparkSession, sf_dir: str, e: int | None = None) -> DataFrame:
        e = tables.base_bits(spark, sf_dir) if e is None else e
        return tables.random_subset(spark, self.bits(e), self.n(e)) if self.extra else tables.universe(spark, e)

    def distances(self, e: int) -> range:
        return range(1, self.bits(e) // 4 + 1)


#: Whole universe; 1/16, 1/8 and 1/4 of one four bits wider; 1/256, 1/128 and 1/64 of one eight bits wider.
WORKLOADS = {w.name: w for w in (Workload("universe", 0, 1), *(Workload(f"mid_{t}", 4, t) for t in (1, 2, 4)), *(Workload(f"wide_{t}", 8, t) for t in (1, 2, 4)))}

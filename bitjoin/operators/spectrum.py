"""Numbers of pairs by distance without the pairs: squares of the transform of a set, summed by weight.

The transform of a set at u is the sum over its strings s of -1 to the number of bits that s and u share.  The sums of
its squares by the weight of u give the pairs by distance through the Krawtchouk polynomials, in whole numbers.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitjoin.functions.bits import check_bits
from bitjoin.operators.joins import strings
from bitjoin.sources.storage import ship

#: Low bits that a task transforms at once, widest strings that are transformed, and groups a core.
LOW, WIDEST, GROUPS = 20, 32, 2


def krawtchouk(bits: int, j: int, k: int) -> int:
    return sum((-1) ** i * comb(k, i) * comb(bits - k, j - i) for i in range(j + 1))


def transform(a: np.ndarray) -> np.ndarray:
    """The transform of 2^n numbers, in place."""
    h = 1
    while h < len(a):
        v = a.reshape(-1, 2, h)
        low = v[:, 0].copy()
        v[:, 0] += v[:, 1]
        np.subtract(low, v[:, 1], out=v[:, 1])
        h *= 2
    return a


def _squares(bits: int, groups: int):
    low = min(bits, LOW)

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = np.concatenate([b.column("s").to_numpy() for b in batches])
        # the rows of equal low bits stand together: sums over them are local
        s = np.sort(((s & ((1 << low) - 1)) << (bits - low)) | (s >> low))
        high, at = (s & ((1 << (bits - low)) - 1)).astype(np.uint32), s >> (bits - low)
        del s
        starts = np.flatnonzero(np.r_[True, at[1:] != at[:-1]])
        where = at[starts]
        del at
        weight = np.bitwise_count(np.arange(1 << low)).astype(np.int64)
        order = np.argsort(weight, kind="stable")
        firsts = np.r_[0, np.cumsum(np.bincount(weight, minlength=low + 1))[:-1]]
        total = [0] * (bits + 1)
        for u in range(key[0].as_py(), 1 << (bits - low), groups):
            sign = 1 - 2 * (np.bitwise_count(high & np.uint32(u)) & 1).astype(np.int8)
            a = np.zeros(1 << low, np.int32)
            a[where] = np.add.reduceat(sign, starts, dtype=np.int32)
            square = transform(a).astype(np.int64) ** 2
            for w, x in enumerate(np.add.reduceat(square[order], firsts).tolist()):
                total[w + u.bit_count()] += x
        yield pa.RecordBatch.from_pydict({"k": pa.array(range(bits + 1), pa.int32()), "total": pa.array(map(str, total), pa.string())})

    return run


def distance_counts(S: DataFrame, bits: int, most: int) -> DataFrame:
    """(dist, n): pairs of distinct strings at each distance from 1 to ``most`` that has any; a repeat counts as a string of its own."""
    check_bits(bits, most)
    if bits > WIDEST:
        raise ValueError(f"strings of at most {WIDEST} bits can be transformed, not {bits}")
    spark = S.sparkSession
    ship(spark)
    groups = min(1 << max(0, bits - LOW), GROUPS * spark.sparkContext.defaultParallelism)
    sent = strings(S).select(F.explode(F.sequence(F.lit(0), F.lit(groups - 1))).alias("g"), F.col("s").cast("long").alias("s"))
    squares = sent.repartition(groups, "g").groupBy("g").applyInArrow(_squares(bits, groups), "k int, total string").collect()
    by = [0] * (bits + 1)
    for r in squares:
        by[r.k] += int(r.total)
    counts = [(j, (sum(krawtchouk(bits, j, k) * b for k, b in enumerate(by)) >> bits) // 2) for j in range(1, most + 1)]
    return spark.createDataFrame([c for c in counts if c[1]], "dist int, n long")

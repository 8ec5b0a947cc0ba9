"""Similarity self-joins of bit strings: every method takes a DataFrame with distinct strings in ``s``.

Results are (x, y, dist) with x < y, each pair once unless a literal variant is asked for.  A string that the
table holds twice has its pairs twice; ``planner.fuzzy_join`` drops repeats first.

Records meet in shuffles whose number of tasks follows from the comparisons to be made, not from bytes.
"""

from __future__ import annotations

import math
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.core.broadcast import Broadcast
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from bitjoin.functions.bits import check_bits, distance, low_bits
from bitjoin.functions.cost import anchor_count, ball_size, comparisons, piece_masks
from bitjoin.operators import kernel as K
from bitjoin.sources.storage import keep, packed, ship

#: Rows up to which a generated table (masks, anchors, hot buckets) is sent to all tasks.
SMALL_ROWS = 1_000_000
#: Distance tests that a task is given, and the most tasks a core.
TASK_COMPARISONS, TASKS_PER_CORE = 4_000_000, 8
#: Strings of a bucket above which it is cut into cells, and strings whose buckets are counted to find such.
HOT, COUNTED = 1024, 1 << 22
#: Comparisons above which groups are compared by the kernel in numpy instead of a join, and bytes of its cells.
MANY, CELL_BYTES = 1e9, 32 << 20
#: Low bits of the home strings that the kernel takes as a group.
MIDDLES = 14
#: Records of balls above which they share the rows of a shuffle.
PACK = 1e6
#: Strings of a bucket of pieces that the kernel takes whole, and of a block of a product.
GROUP, BLOCK = 1 << 17, 1 << 16


def tasks(spark: SparkSession, comparisons: float) -> int:
    """Tasks of a join by its comparisons: bytes say little of work that is quadratic in the buckets."""
    least = int(spark.conf.get("spark.sql.shuffle.partitions"))
    most = max(least, TASKS_PER_CORE * spark.sparkContext.defaultParallelism)
    return int(min(most, max(least, math.ceil(comparisons / TASK_COMPARISONS))))


def meet(left: DataFrame, right: DataFrame, on: list[str], parts: int) -> DataFrame:
    """Sort-merge join of two sides that are dealt by their keys to ``parts`` tasks.

    The number is explicit, so adaptive execution does not fuse tasks that are small in bytes only, and no side
    is broadcast on the size that it had before its records were made.
    """
    return left.repartition(parts, *on).join(right.repartition(parts, *on).hint("merge"), on)


def strings(S: DataFrame) -> DataFrame:
    """The strings of a table as longs, nulls dropped; repeats stay."""
    return S.select(F.col("s").cast("long").alias("s")).filter("s is not null")


def _sides(S: DataFrame) -> tuple[DataFrame, DataFrame]:
    return S.withColumnRenamed("s", "x"), S.withColumnRenamed("s", "y")


def _pairs(df: DataFrame) -> DataFrame:
    return df.select("x", "y", distance("x", "y").alias("dist"))


# every pair


def reference_join(S: DataFrame, bits: int, d: int) -> DataFrame:
    """Compare every string with every other."""
    check_bits(bits, d)
    a, b = _sides(strings(S))
    return _pairs(a.join(b, (F.col("x") < F.col("y")) & (distance("x", "y") <= d)))


def product_join(S: DataFrame, bits: int, d: int, block: int = BLOCK, n: int | None = None) -> DataFrame:
    """Every block of strings meets every other in a cartesian product; the kernel compares the two.

    A pair of blocks is a row of 16 bytes a string of a block; a task gets about sixteen of them.
    """
    check_bits(bits, d)
    ship(S.sparkSession)
    blocks = max(1, math.ceil((S.count() if n is None else n) / block))
    held = strings(S).groupBy(F.pmod(F.xxhash64("s"), F.lit(blocks)).cast("int").alias("b")).agg(F.collect_list("s").alias("s"))
    dealt = keep(held, "blocks").repartitionByRange(math.ceil(blocks / 4), "b")
    left, right = dealt.select(F.col("b").alias("i"), F.col("s").alias("l")), dealt.select(F.col("b").alias("j"), F.col("s").alias("r"))
    return left.join(right.hint("shuffle_replicate_nl"), F.col("i") <= F.col("j")).mapInArrow(K.compare_blocks(bits, d), K.PAIRS)


# grid


def grid_cells(spark: SparkSession, J: int) -> DataFrame:
    """The triangle of reducer keys: J (J + 1) / 2 rows."""
    i = spark.range(J).select(F.col("id").cast("int").alias("i"))
    return i.select("i", F.explode(F.sequence(F.col("i"), F.lit(J - 1))).alias("j"))


def grid_side(n: int, slots: int, cell_bytes: int = 256 << 20) -> int:
    """Least side whose cells fit the memory budget and keep all task slots busy."""
    return max(-(-2 * n * 16 // cell_bytes), math.ceil((math.sqrt(8 * slots + 1) - 1) / 2), 1)


def _hash(J: int, hash: str) -> Column:
    return F.pmod(F.xxhash64("s") if hash == "mixed" else F.col("s"), F.lit(J)).cast("int")


def grid_replicas(S: DataFrame, J: int, hash: str = "mixed") -> DataFrame:
    """J copies of each string, one for each cell of its row and column: (i, j, h, s)."""
    return strings(S).select("s", _hash(J, hash).alias("h"), F.explode(F.sequence(F.lit(0), F.lit(J - 1))).alias("o")).select(F.least("h", "o").alias("i"), F.greatest("h", "o").alias("j"), "h", "s")


def grid_join(S: DataFrame, bits: int, d: int, J: int | None = None, pruned: bool = True, hash: str = "mixed", raw: bool = False, kernel: str | None = None, n: int | None = None) -> DataFrame:
    """Hash strings to rows of a triangular grid and compare inside its cells.

    Unpruned, a cell compares all strings that it got; pairs that hash alike are then found in J cells (``raw``
    keeps the copies).  Pruned, cell (i, j) compares those that hash to i with those that hash to j.  Without a
    side J the least one is taken that fits a cell in memory and gives every core several cells.  The kernel is
    'sql' (a join) or 'arrow' (``kernel.near_pairs`` in each cell), by default the latter above ``MANY`` comparisons.
    """
    check_bits(bits, d)
    spark = S.sparkSession
    n = S.count() if n is None else n
    work = n * (n - 1) / 2 if pruned else n * n
    parts = tasks(spark, work)
    if (kernel or ("arrow" if work > MANY else "sql")) == "arrow":
        ship(spark)
        J = J or grid_side(n, 2 * spark.sparkContext.defaultParallelism, CELL_BYTES)
        cells = grid_replicas(S, J, hash)
        side = F.when(F.col("i") == F.col("j"), K.BOTH).when(F.col("h") == F.col("i"), K.LEFT).otherwise(K.RIGHT)
        cells = cells.select("i", "j", side.cast("byte").alias("side"), "s").repartition(max(parts, J * (J + 1) // 2), "i", "j")
        return cells.groupBy("i", "j").applyInArrow(K.compare(bits, d) if pruned else K.compare_all(bits, d, raw), K.PAIRS)
    J = J or grid_side(n, 2 * parts)
    if not pruned:
        cells = grid_replicas(S, J, hash).select("i", "j", "s")
        met = meet(cells.withColumnRenamed("s", "x"), cells.withColumnRenamed("s", "y"), ["i", "j"], parts)
        found = _pairs(met.filter((F.col("x") < F.col("y")) & (distance("x", "y") <= d)))
        return found if raw else found.dropDuplicates(["x", "y"])
    own = strings(S).select("s", _hash(J, hash).alias("h"))
    rows = own.select(F.col("h").alias("i"), F.explode(F.sequence(F.col("h"), F.lit(J - 1))).alias("j"), F.col("s").alias("l"))
    columns = own.select(F.explode(F.sequence(F.lit(0), F.col("h"))).alias("i"), F.col("h").alias("j"), F.col("s").alias("r"))
    near = ((F.col("i") < F.col("j")) | (F.col("l") < F.col("r"))) & (distance("l", "r") <= d)
    met = meet(rows, columns, ["i", "j"], parts).filter(near)
    return _pairs(met.select(F.least("l", "r").alias("x"), F.greatest("l", "r").alias("y")))


def counted_copies(pairs: DataFrame) -> DataFrame:
    """(x, y, copies) of pairs that come with copies: two bytes a pair are shuffled, whatever the copies."""
    return _packed(pairs).applyInArrow(K.unpack, "x long, y long, copies long")


def count_copies(pairs: DataFrame) -> DataFrame:
    """(produced, distinct_pairs) of pairs that come with copies, which are not handed on."""
    sums = _packed(pairs).applyInArrow(K.totals, "produced long, distinct_pairs long")
    return sums.agg(*(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("produced", "distinct_pairs")))


def _packed(pairs: DataFrame):
    spark = pairs.sparkSession
    ship(spark)
    packed = pairs.select("x", "y").mapInArrow(K.pack, K.PACKED)
    return packed.repartition(tasks(spark, MANY), "m", "c").groupBy("m", "c")


# balls


def ball_masks(spark: SparkSession, bits: int, r: int) -> DataFrame:
    """(mask, weight) of all flips of at most r bits; large balls are products of two halves."""
    size = ball_size(bits, r)
    if size <= SMALL_ROWS:
        masks = flips(bits, r)
        made = spark.createDataFrame(pd.DataFrame({"mask": masks, "weight": np.bitwise_count(masks).astype(np.int32)}))
        return F.broadcast(made)
    low = bits // 2
    a = ball_masks(spark, low, min(r, low)).withColumnsRenamed({"mask": "lo", "weight": "wl"})
    b = ball_masks(spark, bits - low, min(r, bits - low)).withColumnsRenamed({"mask": "hi", "weight": "wh"})
    return b.join(a, F.col("wl") + F.col("wh") <= r).select(F.col("lo").bitwiseOR(F.shiftleft("hi", low)).alias("mask"), (F.col("wl") + F.col("wh")).alias("weight"))


def flips(bits: int, r: int) -> np.ndarray:
    """All flips of at most r bits."""
    return np.concatenate([_flips(bits, k) for k in range(min(r, bits) + 1)])


def _flips(bits: int, k: int) -> np.ndarray:
    if not k:
        return np.zeros(1, np.int64)
    places = np.array(list(combinations(range(bits), k)), np.int64).reshape(-1, k)
    return (np.int64(1) << places).sum(1)


def ball_records(S: DataFrame, bits: int, r: int, one_sided: bool = False) -> DataFrame:
    """(key, s, weight): every string sent to every string of its ball; one-sided to the smaller ones only."""
    masks, rows = ball_masks(S.sparkSession, bits, r), strings(S)
    if ball_size(bits, r) > SMALL_ROWS:  # tasks see between two strings of a shuffle that they were cancelled, inside a generated range they do not
        rows = rows.repartition(TASKS_PER_CORE * S.sparkSession.sparkContext.defaultParallelism)
        masks = masks.hint("shuffle_replicate_nl")
    sent = rows.crossJoin(masks).select(F.col("s").bitwiseXOR(F.col("mask")).alias("key"), "s", "weight")
    return sent.filter("key < s") if one_sided else sent


def member_bitmap(S: DataFrame) -> DataFrame:
    """Membership of a set as words of 64 bits: (word, bits)."""
    flag = F.expr("shiftleft(1L, cast(s & 63 as int))")
    return strings(S).groupBy(F.shiftright("s", 6).alias("word")).agg(F.bit_or(flag).alias("members"))


def ball_full_join(S: DataFrame, bits: int, d: int, one_sided: bool = True, markers: bool = False, prefilter: bool = False, observation: Observation | None = None, n: int | None = None) -> DataFrame:
    """Send each string to its whole ball of radius d; a bucket whose home string is in the set pairs it up.

    Two-sided sends both ways and drops one at the bucket; a metrics node keeps the optimizer from moving that
    test below the exchange.  ``markers`` groups records and home markers instead of joining.  ``prefilter``
    drops records with a bitmap of the set first, where the universe has at most 2^29 strings.  Above ``PACK``
    records (of ``n`` strings) those of one-sided balls share rows and the kernel pairs them.
    """
    check_bits(bits, d)
    S = strings(S)
    if one_sided and n is not None and not (markers or prefilter or observation) and _packs(n, bits, d):
        low = _low(bits)
        return _ball_groups(S, bits, d, True, n).applyInArrow(K.at_balls(low), K.PAIRS)
    sent = ball_records(S, bits, d, one_sided).filter("weight > 0")
    if not one_sided or observation is not None:
        sent = sent.observe(observation or Observation(), F.count(F.lit(1)).alias("emitted"))
    if prefilter and bits <= 29:
        words = F.broadcast(member_bitmap(S))
        sent = sent.join(words, F.shiftright("key", 6) == F.col("word")).filter(F.expr("(shiftright(members, cast(key & 63 as int)) & 1) = 1")).select("key", "s", "weight")
    if markers:
        both = sent.select("key", "s", "weight").unionByName(S.select(F.col("s").alias("key"), F.lit(None).cast("long").alias("s"), F.lit(0).alias("weight")))
        active = both.groupBy("key").agg(F.max(F.col("s").isNull()).alias("active"), F.collect_list(F.when(F.col("s").isNotNull(), F.struct("s", "weight"))).alias("got")).filter("active")
        met = active.select("key", F.inline("got"))
    else:
        met = sent.join(S.withColumnRenamed("s", "key"), "key")
    return met.filter("key < s").select(F.col("key").alias("x"), F.col("s").alias("y"), F.col("weight").alias("dist"))


def _packs(n: int, bits: int, r: int) -> bool:
    return n * ball_size(bits, r) > PACK and bits <= K.TABLE and ball_size(bits, r) <= SMALL_ROWS


def _low(bits: int) -> int:
    return min(MIDDLES, max(1, bits - 4))


def _ball_groups(S: DataFrame, bits: int, r: int, one_sided: bool, n: int):
    """Records of balls in groups of keys that are alike in their high bits: many a row, each of them written."""
    spark, low = S.sparkSession, _low(bits)
    ship(spark)
    groups = 1 << (bits - low)
    rows = S.repartition(min(groups, max(TASKS_PER_CORE * spark.sparkContext.defaultParallelism, math.ceil(n / (1 << 16)))), F.shiftright("s", low))
    sent = rows.mapInArrow(K.send_balls(bits, low, flips(bits, r), one_sided, packed(spark)), K.RECORDS)
    return sent.repartition(groups, "g").groupBy("g")


def ball_half_join(S: DataFrame, bits: int, d: int, emit: str = "canonical", n: int | None = None) -> DataFrame:
    """Send each string to its ball of radius ceil(d/2); every bucket compares what it got.

    emit: 'equidistant' keeps pairs equally far from the home string (never odd distances, and copies of even
    ones); 'equidistant_once' drops their copies where they are found, above ``MANY`` comparisons in groups of home
    strings that get each string once; 'distinct' keeps all and drops copies; 'canonical' keeps a pair only at the home that lies on half
    its lowest differing bits, exactly once.
    """
    check_bits(bits, d)
    r = -(-d // 2)
    n = S.count() if n is None else n
    work = comparisons("ball_half", n, bits, d)
    if emit == "canonical" and _packs(n, bits, r):
        return _ball_groups(strings(S), bits, r, False, n).applyInArrow(K.at_half_balls(bits, _low(bits), d), K.PAIRS)
    if emit == "equidistant_once" and work > MANY and bits <= K.TABLE:
        return _middle_groups(S, bits, d)
    sent = ball_records(S, bits, r)
    parts = tasks(S.sparkSession, 2 * work)
    a = sent.withColumnsRenamed({"s": "x", "weight": "wx"})
    b = sent.withColumnsRenamed({"s": "y", "weight": "wy"})
    met = meet(a, b, ["key"], parts).filter((F.col("x") < F.col("y")) & (distance("x", "y") <= d))
    if emit == "equidistant":
        return _pairs(met.filter("wx = wy"))
    if emit == "distinct":
        return _pairs(met).dropDuplicates(["x", "y"])
    if emit == "equidistant_once":
        met = met.filter("wx = wy")
    elif emit != "canonical":
        raise ValueError(emit)
    step = low_bits(F.col("x").bitwiseXOR(F.col("y")), F.floor(distance("x", "y") / 2), d // 2)
    return _pairs(met.filter(F.col("key") == F.col("x").bitwiseXOR(step)))


def _middle_groups(S: DataFrame, bits: int, d: int) -> DataFrame:
    """Home strings in groups of alike high bits, compared by the kernel; a string goes to the groups that its ball meets."""
    spark = S.sparkSession
    ship(spark)
    low = min(bits, MIDDLES)
    high = F.array(*(F.lit(int(m)).cast("long") for m in flips(bits - low, d // 2))) if bits > low else F.array(F.lit(0).cast("long"))
    dealt = strings(S).select("s", F.explode(high).alias("m")).select(F.shiftright("s", low).bitwiseXOR(F.col("m")).alias("g"), F.lit(low).alias("low"), "s")
    near = [_flips(bits, k) for k in range(d // 2 + 1)]
    return dealt.repartition(1 << (bits - low), "g").groupBy("g").applyInArrow(K.at_middles(bits, d, near), K.PAIRS)


# pieces


def piece_records(S: DataFrame, bits: int, d: int, key: str = "positional", parts: int | None = None, also: tuple[str, ...] = ()) -> DataFrame:
    """(i, k, s), and other columns: one record for each piece (or each choice of parts - d pieces)."""
    parts = parts or d + 1
    masks = piece_masks(bits, parts, parts - d)
    if key == "positional":
        made = F.array(*(F.struct(F.lit(i).alias("i"), F.col("s").bitwiseAND(F.lit(m)).alias("k")) for i, m in enumerate(masks)))
    else:
        low = [(m & -m).bit_length() - 1 for m in masks]
        values = F.array_distinct(F.array(*(F.shiftright(F.col("s").bitwiseAND(F.lit(m)), at) for m, at in zip(masks, low, strict=True))))
        made = F.transform(values, lambda v: F.struct(F.lit(0).alias("i"), v.alias("k")))
    rows = S.filter("s is not null").select(F.col("s").cast("long").alias("s"), *also)
    return rows.select("s", *also, F.inline(made)).select("i", "k", "s", *also)


def first_match(bits: int, d: int, parts: int | None = None) -> Column:
    """True in the first bucket that two strings x and y share."""
    parts = parts or d + 1
    apart = F.col("x").bitwiseXOR(F.col("y"))
    before = [(F.col("i") <= i) | (apart.bitwiseAND(F.lit(m)) != 0) for i, m in enumerate(piece_masks(bits, parts, parts - d))]
    out = F.lit(True)
    for test in before:
        out = out & test
    return out


def piece_join(S: DataFrame, bits: int, d: int, key: str = "positional", emit: str = "first_match", parts: int | None = None, other: DataFrame | None = None, hot: int = HOT, n: int | None = None) -> DataFrame:
    """Strings within d share a piece of d + 1; compare inside the buckets of equal pieces.

    ``parts`` above d + 1 makes keys of parts - d pieces: longer keys, smaller buckets.  ``other`` joins two
    sets (then pairs are (x of S, y of other) in any order).  Buckets of more than ``hot`` strings are cut into
    the cells of a pruned grid, so that a frequent piece does not end in one task and no pair is compared twice.
    Above ``MANY`` comparisons the buckets of one set are compared in numpy (``kernel.near_pairs``).
    """
    check_bits(bits, d)
    if (parts or d + 1) > bits:
        return reference_join(S, bits, d) if other is None else two_set_reference(S, other, bits, d)
    spark = S.sparkSession
    size = lambda rows: rows.count() if n is None or other is not None else n
    shares = [min(1.0, COUNTED / max(1, size(rows))) for rows in (S, *(() if other is None else (other,)))]
    records = lambda rows, share=1.0: piece_records(rows if share >= 1 else rows.sample(share, 7), bits, d, key, parts)
    total, buckets = hot_buckets(records(S, shares[0]), None if other is None else records(other, shares[1]), hot, shares[0], shares[-1])
    a = records(S).withColumnRenamed("s", "x")
    b = records(S if other is None else other).withColumnRenamed("s", "y")
    near, smaller = distance("x", "y") <= d, F.col("x") < F.col("y") if other is None else F.lit(True)
    if key == "positional" and emit == "first_match":
        near = near & first_match(bits, d, parts)
    spread, on = tasks(spark, total), ["i", "k"]
    if total > MANY and other is None and key == "positional" and emit == "first_match":
        return _piece_groups(records(S), buckets, hot, bits, d, parts, spread)
    if buckets is None:
        out = _pairs(meet(a, b, on, spread).filter(smaller & near))
    else:
        cold = meet(a.join(buckets, on, "left_anti"), b.join(buckets, on, "left_anti"), on, spread).filter(smaller & near)
        cells = meet(*_cells(a, b, buckets, other is None), [*on, "p", "q"], spread).filter(((F.col("p") < F.col("q")) | smaller) & near)
        if other is None:
            cells = cells.select(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y"))
        out = _pairs(cold).unionByName(_pairs(cells))
    return out if key == "positional" and emit == "first_match" else out.dropDuplicates(["x", "y"])


def last_near(rows: DataFrame, bits: int, d: int, hot: int = HOT) -> DataFrame:
    """(id, at, last): the greatest (at, id) before that of each row among the rows whose strings are within d of its own.

    Rows are (s, at, id), strings distinct.  Buckets of pieces hand on one row a string, pairs stay in their tasks.
    """
    check_bits(bits, d)
    share = min(1.0, COUNTED / max(1, rows.count()))
    total, buckets = hot_buckets(piece_records(rows if share >= 1 else rows.sample(share, 7), bits, d), None, hot, share)
    cells = _piece_cells(piece_records(rows, bits, d, also=("at", "id")), buckets, hot, tasks(rows.sparkSession, total), ("at", "id"))
    found = cells.applyInArrow(K.last_near(bits, d, piece_masks(bits, d + 1)), "id long, at long, last long")
    return found.groupBy("id").agg(F.max(F.struct("at", "last")).alias("m")).select("id", "m.at", "m.last")


def _piece_groups(records: DataFrame, buckets: DataFrame | None, hot: int, bits: int, d: int, parts: int | None, spread: int) -> DataFrame:
    """Buckets of one set compared by the kernel."""
    pieces = parts or d + 1
    return _piece_cells(records, buckets, hot, spread).applyInArrow(K.compare(bits, d, piece_masks(bits, pieces, pieces - d)), K.PAIRS)


def _piece_cells(records: DataFrame, buckets: DataFrame | None, hot: int, spread: int, also: tuple[str, ...] = ()):
    """Groups for the kernel: buckets of one set, those above ``GROUP`` strings in the cells of a pruned grid."""
    ship(records.sparkSession)
    rows = records.withColumn("cut", F.lit(1))
    if buckets is not None:
        cut = buckets.select("i", "k", F.ceil(F.col("side") * hot / F.lit(GROUP)).cast("int").alias("cut")).filter("cut > 1")
        rows = records.join(cut, ["i", "k"], "left").withColumn("cut", F.coalesce("cut", F.lit(1)))
    dealt = rows.select("i", "k", "s", *also, F.pmod(F.xxhash64("s"), F.col("cut")).cast("int").alias("h"), F.explode(F.expr("sequence(0, cut - 1)")).alias("o"))
    side = F.when(F.col("o") == F.col("h"), K.BOTH).when(F.col("h") < F.col("o"), K.LEFT).otherwise(K.RIGHT)
    on = ["i", "k", "p", "q"]
    cells = dealt.select("i", "k", F.least("h", "o").alias("p"), F.greatest("h", "o").alias("q"), side.cast("byte").alias("side"), "s", *also).repartition(spread, *on)
    return cells.groupBy(*on)


def hot_buckets(a: DataFrame, b: DataFrame | None, hot: int, share_a: float = 1.0, share_b: float = 1.0) -> tuple[float, DataFrame | None]:
    """Comparisons to expect, and the buckets to cut with the sides of their squares: (i, k, side), None if there are none.

    The records may be those of a sample of the strings: which buckets are cut changes the time that a join takes,
    never its pairs.  The table is written, so that all parts of a plan see the same one.
    """
    sizes = a.groupBy("i", "k").agg(F.count(F.lit(1)).alias("na"))
    if b is None:
        sizes = sizes.withColumn("nb", F.col("na"))
    else:
        sizes = sizes.join(b.groupBy("i", "k").agg(F.count(F.lit(1)).alias("nb")), ["i", "k"])
    most = F.greatest(F.col("na") / share_a, F.col("nb") / share_b)
    seen = F.greatest(F.when(F.lit(share_a) < 1, F.col("na")).otherwise(F.lit(8)), F.when(F.lit(share_b) < 1, F.col("nb")).otherwise(F.lit(8))) >= 8
    cut = (most > hot) & seen
    found = sizes.agg(F.sum(F.col("na") * F.col("nb") / (share_a * share_b)).alias("total"), F.count(F.when(cut, 1)).alias("cut")).first()
    if not found.cut:
        return found.total or 0.0, None
    table = keep(sizes.filter(cut).select("i", "k", F.ceil(most / hot).cast("int").alias("side")), "hot-buckets")
    return found.total, F.broadcast(table) if found.cut <= SMALL_ROWS else table


def _cells(a: DataFrame, b: DataFrame, buckets: DataFrame, triangle: bool) -> tuple[DataFrame, DataFrame]:
    """The strings of hot buckets: those of the left side along the rows of cells, of the right along the columns.

    One set with itself needs the triangle p <= q of a bucket's square only, two sets need all of it.
    """
    place = lambda c: F.pmod(F.xxhash64(c), F.col("side")).cast("int")
    line = lambda low, high: F.explode(F.expr(f"sequence({low}, {high})"))
    left = a.join(buckets, ["i", "k"]).withColumn("p", place("x")).select("i", "k", "x", "p", line("p" if triangle else "0", "side - 1").alias("q"))
    right = b.join(buckets, ["i", "k"]).withColumn("q", place("y")).select("i", "k", "y", line("0", "q" if triangle else "side - 1").alias("p"), "q")
    return left, right


def two_set_reference(R: DataFrame, S: DataFrame, bits: int, d: int) -> DataFrame:
    a, b = strings(R).withColumnRenamed("s", "x"), strings(S).withColumnRenamed("s", "y")
    return _pairs(a.join(b, distance("x", "y") <= d))


# anchors


def draw_anchors(spark: SparkSession, bits: int, m: int, seed: int = 42) -> DataFrame:
    """m random strings of the universe: (anchor_id, a)."""
    return spark.range(m).select(F.col("id").alias("anchor_id"), F.floor(F.rand(seed) * (1 << bits)).cast("long").alias("a"))


def anchor_members(S: DataFrame, anchors: DataFrame, bits: int, d: int, assign: str = "scan", small: bool = True) -> DataFrame:
    """(anchor_id, s, far): every string at every anchor within 2d of it, by looking at all anchors or by probing its ball."""
    near = F.broadcast(anchors) if small else anchors
    if assign == "probe":
        return ball_records(S, bits, min(bits, 2 * d)).join(near, F.col("key") == F.col("a")).select("anchor_id", "s", F.col("weight").alias("far"))
    return strings(S).join(near, distance("s", "a") <= 2 * d).select("anchor_id", "s", distance("s", "a").alias("far"))


def anchor_homes(members: DataFrame, d: int) -> DataFrame:
    """The lowest anchor within d of each string that has one."""
    return members.filter(F.col("far") <= d).groupBy("s").agg(F.min("anchor_id").alias("anchor_id"))


def anchor_join(S: DataFrame, bits: int, d: int, anchors: DataFrame | None = None, m: int | None = None, failure: float = 1e-3, failure_scope: str = "string", cover: str = "d", emit: str = "home", assign: str | None = None, repair: bool = False, seed: int = 42, n: int | None = None) -> DataFrame:
    """Strings meet at random anchors within 2d of them.

    emit 'home': a pair comes from the lowest anchor within d of its smaller string, once; 'all': every anchor
    compares all its strings and copies are dropped.  ``repair`` joins strings that no anchor covers by pieces.
    Strings find their anchors by probing their balls where those are smaller than the set of anchors.  Above
    ``MANY`` comparisons and looks at anchors the kernel finds the anchors and compares, and 'all' drops copies where they
    are found.
    """
    check_bits(bits, d)
    if emit not in ("home", "all"):
        raise ValueError(emit)
    spark = S.sparkSession
    n = S.count() if n is None else n
    if anchors is None:
        m = m or anchor_count(bits, d, failure, failure_scope, cover, n)
        anchors = draw_anchors(spark, bits, m, seed)
    else:
        m = anchors.count()
    small = m <= SMALL_ROWS
    held = n * ball_size(bits, min(bits, 2 * d)) / (1 << bits)  # strings that an anchor gets
    work = n * held if emit == "home" else m * held * held
    spread = tasks(spark, work)
    if assign is None and small and work + n * min(m, ball_size(bits, min(bits, 2 * d))) > MANY:
        return _anchor_groups(S, bits, d, anchors, m * held, n, emit, repair, spread)
    if assign is None or not small:
        assign = "probe" if not small or ball_size(bits, min(bits, 2 * d)) < m else "scan"
    members = anchor_members(S, anchors, bits, d, assign, small)
    homes = anchor_homes(members, d)
    theirs = members.select("anchor_id", F.col("s").alias("y"))
    if emit == "home":
        met = meet(homes.select("anchor_id", F.col("s").alias("x")), theirs, ["anchor_id"], spread)
        out = _pairs(met.filter((F.col("x") < F.col("y")) & (distance("x", "y") <= d)))
    else:
        met = meet(theirs.withColumnRenamed("y", "x"), theirs, ["anchor_id"], spread)
        out = _pairs(met.filter((F.col("x") < F.col("y")) & (distance("x", "y") <= d))).dropDuplicates(["x", "y"])
    if not repair:
        return out
    lost = keep(strings(S).join(homes.select("s"), "s", "left_anti"), "uncovered")
    more = piece_join(lost, bits, d, other=S).filter("x < y")
    return out.unionByName(more) if emit == "home" else out.unionByName(more).dropDuplicates(["x", "y"])


def _anchor_groups(S: DataFrame, bits: int, d: int, anchors: DataFrame, members: float, n: int, emit: str, repair: bool, spread: int) -> DataFrame:
    """Anchors, sent to all tasks, find their strings there; groups of them, whose records share rows, are compared by the kernel."""
    spark = S.sparkSession
    ship(spark)
    sent = spark.sparkContext.broadcast(anchors.orderBy("anchor_id").select("a").toArrow().column("a").to_numpy())
    rows = strings(S).repartition(max(spread, math.ceil(n / (1 << 16))))
    chunk = int(min(1 << 16, max(256, K.MEMBERS * n / max(1.0, members))))
    masks = flips(bits, 2 * d) if ball_size(bits, min(bits, 2 * d)) <= SMALL_ROWS else None
    groups = int(max(spread, math.ceil(members / (1 << 19))))
    found = rows.mapInArrow(K.memberships(sent, bits, d, chunk, groups, packed(spark), masks), K.RECORDS)
    cells = found.repartition(groups, "g").groupBy("g")
    out = cells.applyInArrow(K.at_homes(bits, d) if emit == "home" else K.at_anchors(sent, bits, d, repair), K.PAIRS)
    if not repair:
        return out
    lost = keep(rows.mapInArrow(K.uncovered(sent, bits, d), "s long"), "uncovered")
    return out.unionByName(piece_join(lost, bits, d, other=S).filter("x < y"))


def anchor_tally(S: DataFrame, bits: int, d: int, anchors: DataFrame, tally: bool = True, members: Broadcast | None = None) -> DataFrame:
    """(found, wrong): how many pairs the anchors find, those that are none apart; or the pairs of ``anchor_join`` themselves.

    Tasks get the set as a bitmap (``members``, if it was sent before) and look strings up there, so no string is sent
    to an anchor: strings of at most ``kernel.TABLE`` bits.
    """
    check_bits(bits, d)
    if bits > K.TABLE:
        raise ValueError(f"strings of at most {K.TABLE} bits have a table, not {bits}")
    spark = S.sparkSession
    ship(spark)
    drawn = anchors.orderBy("anchor_id").select("a").toArrow().column("a").to_numpy()
    sent, members = spark.sparkContext.broadcast(drawn), members or spark.sparkContext.broadcast(bitmap(S, bits))
    found = spark.range(0, len(drawn), 1, spark.sparkContext.defaultParallelism)
    run = K.at_lookups(sent, members, bits, d, flips(bits, d), tally)
    if not tally:
        return found.mapInArrow(run, K.PAIRS)
    return found.mapInArrow(run, "found long, wrong long").agg(*(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("found", "wrong")))


def bitmap(S: DataFrame, bits: int) -> np.ndarray:
    """A set of narrow strings as bytes of eight of them, the lowest first."""
    words = member_bitmap(S).toArrow()
    out = np.zeros(max(1, 1 << bits >> 6), np.int64)
    out[words.column("word").to_numpy()] = words.column("members").to_numpy()
    return out.view(np.uint8)


# code words of a perfect one-error code


def syndrome(s: Column, bits: int) -> Column:
    """Exclusive-or of the positions (from 1) of the set bits."""
    return _xor([F.when(s.bitwiseAND(F.lit(1 << i)) != 0, F.lit(i + 1)).otherwise(F.lit(0)) for i in range(bits)])


def _xor(parts: list[Column]) -> Column:
    out = parts[0]
    for p in parts[1:]:
        out = out.bitwiseXOR(p)
    return out


def code_home(s: Column, bits: int) -> Column:
    """The code word within one flip; strings are padded with zeros to 2^k - 1 bits."""
    at = syndrome(s, bits)
    return F.when(at == 0, s).otherwise(s.bitwiseXOR(F.expr("1L") * F.pow(F.lit(2.0), at - 1).cast("long")))


def code_join(S: DataFrame, bits: int) -> DataFrame:
    """Pairs at distance 1 with code words as anchors: exact, no random draw.

    The home of the smaller string emits; the larger one is delivered to all code words within two flips.
    """
    check_bits(bits, 1)
    size = (1 << bits.bit_length()) - 1
    if size > 62:
        raise ValueError("code words need at most 31 bits before padding")
    S = strings(S)
    homes = S.select(F.col("s").alias("x"), code_home(F.col("s"), size).alias("key"))
    flips = F.array(F.lit(0).cast("long"), *(F.lit(1 << i).cast("long") for i in range(size)))
    near = S.select("s", F.explode(flips).alias("flip")).select("s", code_home(F.col("s").bitwiseXOR(F.col("flip")), size).alias("key")).distinct()
    met = meet(homes, near.withColumnRenamed("s", "y"), ["key"], tasks(S.sparkSession, 0))
    return _pairs(met.filter((F.col("x") < F.col("y")) & (distance("x", "y") <= 1)))


# on pairs


def nearest(pairs: DataFrame, k: int = 1) -> DataFrame:
    """The k nearest of each string among its pairs, ties to the smaller string: (s, t, dist, rank)."""
    from pyspark.sql.window import Window as W

    both = pairs.select(F.col("x").alias("s"), F.col("y").alias("t"), "dist").unionByName(pairs.select(F.col("y").alias("s"), F.col("x").alias("t"), "dist"))
    rank = F.row_number().over(W.partitionBy("s").orderBy("dist", "t"))
    return both.withColumn("rank", rank).filter(F.col("rank") <= k)


def degrees(pairs: DataFrame) -> DataFrame:
    ends = pairs.select(F.col("x").alias("s")).unionByName(pairs.select(F.col("y").alias("s")))
    return ends.groupBy("s").agg(F.count(F.lit(1)).alias("degree"))

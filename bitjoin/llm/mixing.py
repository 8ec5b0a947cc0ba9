"""Mixing sources to target weights by Sainte-Lague apportionment, with DataFrame operations only.

Edge cases: a null text has size 0; a null source is a source of its own, ordered last; empty tables give
empty results; a corpus without words gives targets and takes of 0; repeated rows count once each, and rows
with a null doc_id are rows like others; equal quotients go to the source (or group, or shard) that comes first.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from bitjoin.llm.shared import ROW, keep, rows_of, small_or_shuffled, written

#: Fixed value: a word of the contract.
WORD = r"[^\x20\x09-\x0D]+"


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def capped_targets(sources: DataFrame, size: str = "source_size", weight: str = "weight", cap: int = 3) -> DataFrame:
    """Share the whole size by weight; a source stops at ``cap`` times its own size and the excess is reshared.

    In the order of cap over weight the sources that stop are a prefix, so one running sum finds all of them.
    """
    everything = W.partitionBy()
    order = W.partitionBy().orderBy(F.col(size) / F.col(weight), "place")
    before = order.rowsBetween(W.unboundedPreceding, -1)
    after = order.rowsBetween(0, W.unboundedFollowing)
    most = (F.col(size) * cap).cast("decimal(38,0)")
    rest = F.sum(F.col(size).cast("decimal(38,0)")).over(everything) - F.coalesce(F.sum(most).over(before), F.lit(0).cast("decimal(38,0)"))
    stops = most * F.sum(F.col(weight)).over(after) <= rest * F.col(weight)
    out = sources.withColumn("_stops", stops)
    left = F.sum(F.col(size)).over(everything) - F.coalesce(F.sum(F.when(F.col("_stops"), F.col(size) * cap)).over(everything), F.lit(0))
    open_weight = F.sum(F.when(~F.col("_stops"), F.col(weight))).over(everything)
    share = F.col(weight).cast("double") * left.cast("double") / open_weight.cast("double")
    return out.withColumn("target", F.when(F.col("_stops"), (F.col(size) * cap).cast("double")).otherwise(share)).drop("_stops")


def apportion(parties: DataFrame, within: list[str], weight: str, seats: str) -> DataFrame:
    """Add ``won``: the seats of each party by highest quotients weight / (2 j + 1), inside each group of ``within``.

    With n parties the final divisor lies within n / 2 seats of the plain one, so every seat below a lower
    bound is sure and only about five quotients a party have to be ranked.  Ties go to the lower ``place``.
    """
    group = W.partitionBy(*within)
    w, s = F.col(weight).cast("double"), F.col(seats).cast("double")
    total, n = F.sum(w).over(group), F.count(F.lit(1)).over(group).cast("double")
    ideal = F.when((total > 0) & (s > 0), w * s / total).otherwise(F.lit(0.0))
    slack = F.when(s > 0, n / (s * 2)).otherwise(F.lit(0.0))
    sure = F.greatest(F.lit(0), F.floor(ideal * (F.lit(1.0) - slack) - 0.5) - 1).cast("long")
    most = F.when(ideal > 0, F.ceil(ideal * (F.lit(1.0) + slack) + 0.5) + 1).otherwise(F.lit(0)).cast("long")
    bounds = parties.withColumn("_sure", sure).withColumn("_most", most).withColumn("_open", F.col(seats) - F.sum("_sure").over(group))
    key = [*within, "place"]
    drawn = bounds.filter(F.col("_most") > F.col("_sure")).select(*key, "_open", F.col(weight).cast("double").alias("_w"), F.explode(F.expr("sequence(_sure, _most - 1)")).alias("_j"))
    best = W.partitionBy(*within).orderBy(F.desc("_q"), "place", "_j")
    won = drawn.withColumn("_q", F.col("_w") / (F.col("_j") * 2 + 1).cast("double")).withColumn("_rank", F.row_number().over(best)).filter(F.col("_rank") <= F.col("_open"))
    counts = won.groupBy(*key).agg(F.count(F.lit(1)).alias("_more"))
    return bounds.join(counts, key, "left").withColumn("won", F.col("_sure") + F.coalesce(F.col("_more"), F.lit(0))).drop("_sure", "_most", "_open", "_more")


def _shares(docs: DataFrame, block: int, shard_docs: int, group_shards: int, cap: int, seed: int, text: str, source: str) -> DataFrame:
    """doc_id, the key of the row, size, source_size, target, taken."""
    turn = F.md5(F.concat_ws(":", F.coalesce(F.col("doc_id").cast("string"), F.lit("-")), F.lit(str(seed))))
    named = docs.select("doc_id", F.col(text).alias("text"), F.col(source).alias("source"))
    sized = keep(rows_of(named, "source").select("doc_id", *ROW, "source", n_words(F.col("text")).alias("size"), turn.alias("turn")), "sizes")
    sums = sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("source_docs"))
    placed = sums.withColumn("place", F.row_number().over(W.partitionBy().orderBy(F.col("source").asc_nulls_last())).cast("long"))
    weighed = placed.withColumn("weight", (F.lit(1) + (F.col("place") - 1) % 3).cast("long"))
    targets = capped_targets(weighed, cap=cap).withColumn("seats", F.floor(F.sum("source_size").over(W.partitionBy()) / block).cast("long"))
    shards = F.ceil(F.col("source_docs") / shard_docs).cast("long")
    quotas = keep(apportion(targets, [], "target", "seats").select("source", F.col("place").alias("source_place"), "source_size", "target", F.col("won").alias("source_seats"), shards.alias("shards")), "quotas")
    near = small_or_shuffled(quotas, 100_000)
    shard = F.pmod(F.conv(F.substring("turn", 1, 8), 16, 10).cast("long"), F.col("shards"))
    dealt = sized.join(near, sized["source"].eqNullSafe(near["source"])).select("doc_id", *ROW, "size", "turn", "source_place", "source_size", "target", "source_seats", shard.alias("shard"))
    group = F.floor(F.col("shard") / group_shards).cast("long")
    by_shard = keep(dealt.groupBy("source_place", "shard").agg(F.sum("size").alias("shard_size"), F.first("source_seats").alias("source_seats")).withColumn("group", group), "shards")
    by_group = by_shard.groupBy("source_place", F.col("group").alias("place")).agg(F.sum("shard_size").alias("group_size"), F.first("source_seats").alias("seats"))
    group_quotas = keep(apportion(by_group, ["source_place"], "group_size", "seats").select("source_place", F.col("place").alias("group"), F.col("won").alias("seats")), "group-quotas")
    within = by_shard.join(small_or_shuffled(group_quotas, 100_000), ["source_place", "group"]).withColumnRenamed("shard", "place")
    won = apportion(within.select("source_place", "group", "place", "shard_size", "seats"), ["source_place", "group"], "shard_size", "seats")
    shard_quotas = keep(won.select("source_place", F.col("place").alias("shard"), "shard_size", (F.col("won") * block).alias("quota")), "shard-quotas")
    line = W.partitionBy("source_place", "shard").orderBy("turn", "doc_id", "tag", "size").rowsBetween(W.unboundedPreceding, -1)
    laid = dealt.withColumn("_before", F.coalesce(F.sum("size").over(line), F.lit(0)))
    met = laid.join(small_or_shuffled(shard_quotas, 100_000), ["source_place", "shard"])
    passes = F.when(F.col("shard_size") > 0, F.floor(F.col("quota") / F.col("shard_size"))).otherwise(F.lit(0)).cast("long")
    front = F.greatest(F.lit(0).cast("long"), F.least(F.col("size"), F.col("quota") - passes * F.col("shard_size") - F.col("_before")))
    return met.select("doc_id", *ROW, "size", "source_size", "target", F.least(F.col("size") * cap, passes * F.col("size") + front).alias("taken"))


@written("mixing")
def mix(docs: DataFrame, block: int = 32, shard_docs: int = 2048, group_shards: int = 4096, cap: int = 3, seed: int = 42, text: str = "text", source: str = "source") -> DataFrame:
    """One row per row: doc_id, size, source_size, target, taken.

    Blocks of ``block`` words are apportioned to the sources by target, each source's blocks to its groups of
    shards by size, and each group's blocks to its shards of about ``shard_docs`` documents.  So no task ranks
    more than the quotients of one group.  A shard lays its documents end to end in a seeded order, takes whole
    passes while its quota lasts, and the rest from the front.
    """
    return _shares(docs, block, shard_docs, group_shards, cap, seed, text, source).select("doc_id", "size", "source_size", "target", "taken")


@written("mixed-shares")
def _taken(docs: DataFrame, **options) -> DataFrame:
    chosen = {"block": 32, "shard_docs": 2048, "group_shards": 4096, "cap": 3, "seed": 42, "text": "text", "source": "source"} | options
    return _shares(docs, **chosen).groupBy(*ROW).agg(F.max("size").alias("size"), F.max("taken").alias("taken")).filter("taken > 0")


def take(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus with the columns of ``docs``: whole copies, and one cut after the last word taken.

    A document that the mix does not take is left out; one that it takes twice and a half is there three times,
    the last time with its first words only.  Equal rows are each taken as often as the one taken most.
    ``n_chars`` follows the text.  Columns of the input may have any names.
    """
    own = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row")
    keyed = rows_of(docs.select("doc_id", "text", own), "row").select(*ROW, "row")
    piece = F.expr(r"array_join(slice(regexp_extract_all(row.text, '[\\x20\\x09-\\x0D]*[^\\x20\\x09-\\x0D]+', 0), 1, cast(taken % size as int)), '')")
    passes = F.ceil(F.col("taken") / F.col("size"))
    copies = keyed.join(_taken(docs, **options), ROW).withColumn("copy", F.explode(F.sequence(F.lit(1), passes.cast("int"))))
    cut = (F.col("taken") % F.col("size") > 0) & (F.col("copy") == passes)
    whole = copies.select("row", F.when(cut, piece).otherwise(F.col("row.text")).alias("text"), cut.alias("cut"))
    changed = {"text": F.col("text")}
    if "n_chars" in docs.columns:
        changed["n_chars"] = F.when(F.col("cut"), F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("row.n_chars"))
    return whole.select(*(changed.get(c, F.col(f"row.`{c}`")).alias(c) for c in docs.columns))

"""Benchmark decontamination by winnowing, with DataFrame operations only.

A window is ``span`` consecutive words of an item; a shorter item is one window of all its words.  Winnowing
keeps the least hash of every run of ``span - gram + 1`` word ``gram``-grams, a function of the window alone,
so a shared window always shares a fingerprint.  Documents that share one are read again and their hits are
extended to every window, compared as text.

Edge cases: null and empty texts have no words and no hits; an item without words has no window; equal items
count each; ties between equal hashes change nothing, since positions are not kept; rows that repeat a doc_id,
or have none, are judged each by its own text.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from bitjoin.llm.shared import ROW, keep, rows_of, small_or_shuffled, written

#: Fixed value: a word of the contract, after lower-casing A-Z.
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words(text: Column) -> Column:
    lowered = F.translate(text, string.ascii_uppercase, string.ascii_lowercase)
    return F.coalesce(F.regexp_extract_all(lowered, F.lit(WORD), F.lit(0)), F.array().cast("array<string>"))


def _bound(value: Column, body) -> Column:
    """``body(value)`` with the value computed once, however often the body names it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _grams(items: Column, n: int, of) -> Column:
    """``of`` applied to every run of n items; null where there is none."""
    made = lambda all_: F.transform(F.sequence(F.lit(1), F.size(all_) - (n - 1)), lambda i: of(i, F.slice(all_, i, n)))
    return _bound(items, lambda all_: F.when(F.size(all_) >= n, made(all_)))


def _shifted(left: Column, by: int, right: Column, of) -> Column:
    """``of`` each entry of the left and the entry of the right that stands ``by`` places further on."""
    both = F.greatest(F.lit(0), F.size(right) - by)
    return F.zip_with(F.slice(left, F.lit(1), both), F.slice(right, F.lit(by + 1), both), of)


def _runs(items: Column, n: int, of) -> Column:
    """Every run of n entries brought to one by ``of``, in about log n passes: runs are put together from powers of two."""

    def grow(power: Column, width: int, done: Column | None, length: int) -> Column:
        if n & width:
            done, length = (power, width) if done is None else (_shifted(done, length, power, of), length + width)
        return done if 2 * width > n else _bound(_shifted(power, width, power, of), lambda twice: grow(twice, 2 * width, done, length))

    return grow(items, 1, None, 0)


def gram_hashes(hashed: Column, n: int) -> Column:
    """Hashes of all n-grams from the hashes of the words."""
    return _runs(hashed, n, lambda a, b: F.xxhash64(a, b))


def word_hashes(items: Column) -> Column:
    return F.transform(items, lambda w: F.xxhash64(w))


def fingerprints(items: Column, span: int, gram: int, lengths: list[int]) -> Column:
    """Winnowed hashes of the windows of ``span`` words, and hashes of all windows of the shorter ``lengths``."""

    def made(hashed: Column) -> Column:
        kept = _bound(gram_hashes(hashed, gram), lambda grams: _runs(grams, span - gram + 1, lambda a, b: F.least(a, b)))
        return F.array_distinct(F.concat(kept, *(gram_hashes(hashed, n) for n in lengths)))

    return _bound(word_hashes(items), made)


def _windows(items: Column, lengths: list[int]) -> Column:
    """(start, length, text) of every window."""
    kind = "array<struct<start:int,length:int,piece:string>>"
    parts = [F.coalesce(_grams(items, n, lambda i, g, n=n: F.struct(i.alias("start"), F.lit(n).alias("length"), F.concat_ws(" ", g).alias("piece"))).cast(kind), F.array().cast(kind)) for n in lengths]
    return F.concat(*parts) if len(parts) > 1 else parts[0]


def _judged(docs: DataFrame, benchmark: DataFrame, span: int, gram: int, small_rows: int) -> DataFrame:
    """The key of each row with what was found in it, and how many rows have the key."""
    items = keep(benchmark.select("item_id", words(F.col("text")).alias("words")).filter(F.size("words") > 0).withColumn("length", F.least(F.size("words"), F.lit(span))), "items")
    lengths = sorted(r[0] for r in items.filter(F.col("length") < span).select("length").distinct().collect())  # fewer than ``span`` numbers
    short = F.array().cast("array<bigint>")
    for n in lengths:
        short = F.when(F.col("length") == n, gram_hashes(word_hashes(F.col("words")), n)).otherwise(short)
    prints = F.when(F.col("length") == span, fingerprints(F.col("words"), span, gram, [])).otherwise(short)
    test = small_or_shuffled(keep(items.select(F.explode(prints).alias("print")).distinct(), "prints"), small_rows)

    every = rows_of(docs).select("doc_id", *ROW, words(F.col("text")).alias("words"))
    posted = every.select("doc_id", *ROW, F.size("words").cast("long").alias("n_words"), F.posexplode_outer(fingerprints(F.col("words"), span, gram, lengths)).alias("at", "print"))
    met = posted.join(test.withColumn("met", F.lit(True)), "print", "left")
    copies = F.count(F.when(F.coalesce("at", F.lit(0)) == 0, 1)).alias("copies")
    counted = keep(met.groupBy(*ROW).agg(F.max("doc_id").alias("doc_id"), F.max("n_words").alias("n_words"), F.max(F.coalesce("met", F.lit(False))).alias("met"), copies), "counted")

    window = F.explode(F.when(F.col("length") == span, _windows(F.col("words"), [span])).otherwise(F.array(F.struct(F.lit(1).alias("start"), F.col("length"), F.concat_ws(" ", "words").alias("piece")))))
    pieces = keep(items.select("item_id", window.alias("w")).select("item_id", "w.piece").distinct(), "pieces")
    distinct_pieces = small_or_shuffled(pieces.select("piece").distinct(), small_rows)
    found = small_or_shuffled(counted.filter("met").select(*ROW), small_rows)
    again = rows_of(docs).join(found, ROW, "left_semi").select(*ROW, words(F.col("text")).alias("words"))
    spread = again.select(*ROW, F.explode(_windows(F.col("words"), sorted({span, *lengths}))).alias("w")).select(*ROW, "w.start", "w.length", "w.piece")
    hits = keep(spread.join(distinct_pieces, "piece", "left_semi").distinct(), "hits")

    line = W.partitionBy(*ROW).orderBy("start", "length").rowsBetween(W.unboundedPreceding, -1)
    stop = F.col("start") + F.col("length")
    fresh = F.greatest(F.lit(0), stop - F.greatest(F.col("start"), F.coalesce(F.max(stop).over(line), F.lit(0))))
    covered = hits.select(*ROW, "start", "length").withColumn("fresh", fresh).groupBy(*ROW).agg(F.sum("fresh").alias("n_hit"))
    named = hits.select(*ROW, "piece").distinct().join(pieces, "piece").select(*ROW, F.col("item_id").cast("string").alias("item")).distinct()
    listed = named.groupBy(*ROW).agg(F.count(F.lit(1)).alias("n_items"), F.array_join(F.sort_array(F.collect_list("item")), ",").alias("items"))
    whole = counted.join(covered, ROW, "left").join(listed, ROW, "left")
    none, n_hit = F.lit(0).cast("long"), F.coalesce("n_hit", F.lit(0).cast("long"))
    sha = F.sha2(F.coalesce("items", F.lit("")), 256)
    return whole.select(*ROW, "copies", "doc_id", "n_words", n_hit.alias("n_hit"), F.coalesce("n_items", none).alias("n_items"), sha.alias("items_sha256"), (n_hit > 0).alias("contaminated"))


@written("contamination")
def contamination(docs: DataFrame, benchmark: DataFrame, span: int = 10, gram: int = 5, small_rows: int = 2_000_000) -> DataFrame:
    """One row per row: doc_id, n_words, n_hit, n_items, items_sha256, contaminated."""
    found = _judged(docs, benchmark, span, gram, small_rows)
    each = found.withColumn("copy", F.explode(F.expr("sequence(1L, copies)")))
    return each.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")


@written("contaminated")
def _contaminated(docs: DataFrame, benchmark: DataFrame, span: int, gram: int, small_rows: int) -> DataFrame:
    return _judged(docs, benchmark, span, gram, small_rows).filter("contaminated").select(*ROW)


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, span: int = 10, gram: int = 5, small_rows: int = 2_000_000) -> DataFrame:
    """The rows without a window of the benchmark, with all their columns, whatever their names."""
    hit = small_or_shuffled(_contaminated(docs, benchmark, span, gram, small_rows), small_rows)
    own = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row")
    clean = rows_of(docs.select("doc_id", "text", own), "row").join(hit, ROW, "left_anti")
    return clean.select(*(F.col(f"row.`{c}`").alias(c) for c in docs.columns))

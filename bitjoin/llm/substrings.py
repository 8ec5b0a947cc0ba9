"""Substring dedup on words by recompression: repeated windows of 50 words are found by shared interior symbols.

Every round first names runs of equal symbols, then names pairs of a left and a right symbol; the side of a
symbol is a bit of its name.  A name is a hash of what it stands for, so all tasks name alike without talking
to each other.  Whether a symbol stands inside a window is a matter of the window's words alone: each round
gives up the outermost run and the neighbour it may pair with.  Each window is posted under its least interior
symbol of the highest level that it has, or under itself if it has none; windows that follow each other under
one symbol are one context.

Symbols that two documents share reveal candidates, which are verified on the words: contexts with one 128-bit
digest of their words are settled as a whole; where a symbol has different contexts their windows are compared
one by one.  Symbol names only bring equal windows together, so a clash of names costs time and nothing else.

Edge cases: null and empty texts have no words and lose none; texts of fewer words than a window lose none; a
null doc_id is never smaller or larger; rows that repeat a doc_id are one document, each cut by its own text.
Long texts are named a piece at a time, pieces overlapping by a window less a word.
"""

from __future__ import annotations

import hashlib
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitjoin.llm.shared import ROW, keep, light_or_shuffled, rows_of, ship, small_or_shuffled, written
from bitjoin.llm.spans import SpanHash, blocks, digests, mix, pack_lists, row_of, spaced, span_values, unpack_lists, words_of

LEVELS = 4
_RUN, _LEFT, _RIGHT, _LEVEL = (np.uint64(x) for x in (0x8CB92BA72F3D8DD7, 0xA24BAED4963EE407, 0x9FB21C651E98DF25, 0xD6E8FEB86659FD93))


def _stamp(level: int) -> np.uint64:
    return np.uint64(int(_LEVEL) * level & (1 << 64) - 1)


def recompress(names: np.ndarray, row: np.ndarray, spot: np.ndarray, level: int):
    """One round: (names, rows, first words, first symbol sure from the left, first symbol unsure at the right).

    The last two are given for each border of the old sequence.
    """
    n = len(names)
    new = np.ones(n, bool)
    new[1:] = (names[1:] != names[:-1]) | (row[1:] != row[:-1])
    heads = np.flatnonzero(new)
    long = np.diff(np.append(heads, n))
    run, run_row = names[heads], row[heads]
    stamp = _stamp(level)
    run = np.where(long > 1, mix(run * _RUN + long.astype(np.uint64) + stamp), run)
    right = (mix(run ^ stamp) & np.uint64(1)).astype(bool)
    m = len(run)
    pair = np.zeros(m, bool)  # with the next one
    pair[:-1] = ~right[:-1] & right[1:] & (run_row[:-1] == run_row[1:])
    kept = np.ones(m, bool)
    kept[1:] = ~pair[:-1]
    out = run.copy()
    at = np.flatnonzero(pair)
    out[at] = mix(run[at] * _LEFT + run[at + 1] * _RIGHT + stamp)
    place = np.zeros(m + 3, np.int64)
    place[1 : m + 1] = np.cumsum(kept)
    place[m + 1 :] = place[m]
    of = np.cumsum(new) - 1
    # from the left: the run at the border may have begun before it; the next symbol may pair with that run
    side = np.append(right, [False, False])
    sure = np.empty(n + 1, np.int64)
    sure[:n] = of + 1 + side[of + 1]
    sure[n] = m + 1
    # at the right: the run at the border may go on; the symbol before it may pair with that run
    unsure = np.empty(n + 1, np.int64)
    unsure[1:] = of - (~np.append(right, False)[of - 1])
    unsure[0] = 0
    return out[kept], run_row[kept], spot[heads][kept], place[np.minimum(sure, m + 2)], place[np.maximum(unsure, 0)]


def _least(order: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Index of the least entry in [low, high), the leftmost of equal ones; high > low."""
    mask = np.uint64((1 << 32) - 1)  # the same for every block, as the least entry must be a matter of the window alone
    steps = [(order & ~mask) | np.arange(len(order), dtype=np.uint64)]
    wide = high - low
    depth = np.frexp(wide.astype(np.float64))[1] - 1
    for k in range(int(depth.max()) if len(depth) else 0):
        last = steps[-1]
        step = last.copy()
        step[: len(last) - (1 << k)] = np.minimum(last[: len(last) - (1 << k)], last[1 << k :])
        steps.append(step)
    table = np.stack(steps)
    return (np.minimum(table[depth, low], table[depth, high - (1 << depth)]) & mask).astype(np.int64)


def contexts(words: np.ndarray, first: np.ndarray, span: int, levels: int = LEVELS):
    """(key, row, start, windows, lead) of every context; start counts from the first word of all.

    ``lead`` is how many words the symbol begins after the first window's start.
    """
    n, row = len(words), row_of(first)
    start = np.arange(max(0, n - span + 1))
    start = start[row[start] == row[start + span - 1]] if len(start) else start
    names, rows, spot, low, high = words, row, np.arange(n), start, start + span
    symbol = start.copy()
    key, anchor = np.zeros(len(start), np.uint64), np.full(len(start), -1, np.int64)
    if len(start):
        for level in range(1, levels + 1):
            names, rows, spot, sure, unsure = recompress(names, rows, spot, level)
            low, high = sure[low], unsure[high]
            has = np.flatnonzero(high > low)
            if not len(has):
                break
            found = _least(mix(names), low[has], high[has])
            key[has] = mix(names[found] + _stamp(level))
            anchor[has] = found + (np.int64(level) << 40)
            symbol[has] = spot[found]
    alone = np.flatnonzero(anchor < 0)
    if len(alone):
        key[alone] = SpanHash(words, 1)(start[alone], start[alone] + span)
    turn = np.ones(len(start), bool)
    turn[1:] = (anchor[1:] != anchor[:-1]) | (key[1:] != key[:-1]) | (start[1:] != start[:-1] + 1) | (row[start[1:]] != row[start[:-1]])
    at = np.flatnonzero(turn)
    return key[at], row[start[at]], start[at], np.diff(np.append(at, len(start))), symbol[at] - start[at]


def pieces(words: np.ndarray, first: np.ndarray, span: int, most: int = 1 << 18):
    """(offset, words, first) of a block; a single long row is cut so that each window lies in one piece."""
    if len(first) > 2 or len(words) <= most + span:
        yield 0, words, first
        return
    for a in range(0, len(words) - span + 1, most):
        own = words[a : a + most + span - 1]
        yield a, own, np.array([0, len(own)])


_POSTED = "key long, c1 long, c2 long, doc_id long, tag long, start int, many int, lead int"


def _posted(rows, row, key, digest, start, many, lead) -> pa.RecordBatch:
    take = pa.array(row)
    found = [pa.array(key.view(np.int64)), *map(pa.array, digest), rows.column("doc_id").take(take), rows.column("tag").take(take)]
    return pa.RecordBatch.from_arrays([*found, *(pa.array(x.astype(np.int32)) for x in (start, many, lead))], names=["key", "c1", "c2", "doc_id", "tag", "start", "many", "lead"])


def _post(span: int):
    def run(batches):
        for rows, data, offs in blocks(batches):
            s, e, first = words_of(data, offs)
            text, left, right = spaced(data, offs, s, e)
            for at, words, own in pieces(span_values(data, s, e), first, span):
                key, row, start, many, lead = contexts(words, own, span)
                digest = digests(text, left[at + start], right[at + start + many + span - 2])
                yield _posted(rows, row, key, digest, at + start - first[row], many, lead)

    return run


def _refine(span: int, step: int):
    """Cut the listed contexts by the distance of a window to its symbol; the words that all windows of a part
    have in common are its new key."""

    def run(batches):
        for rows, data, offs in blocks(batches):
            s, e, first = words_of(data, offs)
            text, left, right = spaced(data, offs, s, e)
            names = SpanHash(span_values(data, s, e), 0)
            doc, (start, many, lead) = unpack_lists(rows.column("places"), 3)
            start = first[doc] + start
            symbol = start + lead
            # windows start at symbol - step * q - (step - 1) to symbol - step * q
            low, high = -(-(symbol - start - many + 1 - step + 1) // step), (symbol - start) // step
            parts = high - low + 1
            q = np.repeat(low, parts) + np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
            which = np.repeat(np.arange(len(doc)), parts)
            core = symbol[which] - step * q
            a, b = np.maximum(start[which], core - step + 1), np.minimum(start[which] + many[which] - 1, core) + 1
            row = doc[which]
            yield _posted(rows, row, names(core, core + span - step + 1), digests(text, left[a], right[b + span - 2]), a - first[row], b - a, np.zeros(len(a)))

    return run


def _spell(span: int):
    """The windows of the listed contexts."""

    def run(batches):
        for rows, data, offs in blocks(batches):
            s, e, first = words_of(data, offs)
            text, left, right = spaced(data, offs, s, e)
            doc, (start, many, _) = unpack_lists(rows.column("places"), 3)
            at = np.repeat(first[doc] + start, many) + np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)
            row = np.repeat(doc, many)
            take = pa.array(row)
            found = [*map(pa.array, digests(text, left[at], right[at + span - 1])), rows.column("doc_id").take(take), rows.column("tag").take(take)]
            yield pa.RecordBatch.from_arrays([*found, pa.array((at - first[row]).astype(np.int32))], names=["w1", "w2", "doc_id", "tag", "start"])

    return run


def removed_words(first: np.ndarray, packed, span: int) -> np.ndarray:
    """Flags of the words that the packed ranges of window starts cover."""
    marks = np.zeros(first[-1] + 1, np.int64)
    doc, (start, many) = unpack_lists(packed, 2)
    np.add.at(marks, first[doc] + start, 1)
    np.add.at(marks, first[doc] + start + many + span - 1, -1)
    return np.cumsum(marks[:-1]) > 0


def _remove(span: int):
    def run(batches):
        for rows, data, offs in blocks(batches):
            _, _, first = words_of(data, offs)
            gone = removed_words(first, rows.column("ranges"), span)
            upto = np.concatenate([[0], np.cumsum(gone)])
            n = upto[first[1:]] - upto[first[:-1]]
            raw, digest = data.tobytes(), []
            for i, lost in enumerate(n.tolist()):
                words = raw[offs[i] : offs[i + 1]].split()
                if lost:
                    words = compress(words, (~gone[first[i] : first[i + 1]]).tolist())
                digest.append(hashlib.sha256(b" ".join(words)).hexdigest())
            counts = [pa.array(x.astype(np.int64)) for x in (np.diff(first), n)]
            yield pa.RecordBatch.from_arrays([rows.column("doc_id"), *counts, pa.array(digest)], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return run


def packed(found: DataFrame, fields: list[str], merged: bool) -> DataFrame:
    """(doc, tag, body): what was found in a row as packed ints; the length of its text bounds them."""
    lists = found.groupBy(*ROW).agg(F.collect_list(F.struct(*fields)).alias("list"))
    return lists.mapInArrow(pack_lists(len(fields), merged), "doc long, tag long, body binary")


def _settle(posted: DataFrame, small_rows: int) -> tuple[DataFrame, DataFrame]:
    """Ranges settled as whole contexts, and one set of occurrences of each context whose key stays open."""
    shared = keep(posted.groupBy("key").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).filter("low < high").select("key", "low"), "symbols")
    met = keep(posted.join(small_or_shuffled(shared, small_rows), "key"), "shared")
    # written, so that the join below reads plain exchanges, whose hot partitions can be split
    equal = keep(met.groupBy("key", "c1", "c2").agg(F.min("doc_id").alias("own")), "equal")
    owned = keep(met.join(equal, ["key", "c1", "c2"]).select("key", "doc_id", "tag", "start", "many", "lead", "own", "low"), "owned")
    # a context that starts with its own document may still share windows with other contexts of its key
    open_keys = keep(owned.filter("own > low").select("key").distinct(), "open")
    heads = owned.filter("doc_id = own").join(small_or_shuffled(open_keys, small_rows), "key", "left_semi")
    return owned.filter("doc_id > own").select("doc_id", "tag", "start", "many"), heads


def repeated_ranges(texts: DataFrame, span: int, small_rows: int = 1_000_000, step: int = 8) -> DataFrame:
    """(doc_id, tag, start, many): starts of the windows that also start in a document with a smaller doc_id.

    Contexts that stay open are cut to parts of at most ``step`` windows, whose key is all that the windows
    have in common; of the parts that stay open every window is compared.
    """
    texts = texts.filter("doc_id is not null")
    whole, heads = _settle(keep(texts.select("doc_id", "tag", "text").mapInArrow(_post(span), _POSTED), "contexts"), small_rows)

    def again(heads: DataFrame, run, schema: str, name: str) -> DataFrame:
        listed = heads.withColumnRenamed("doc_id", "doc")
        places = keep(packed(listed, ["start", "many", "lead"], False).withColumnRenamed("body", "places"), "places")
        return keep(texts.join(light_or_shuffled(places, "places"), ROW).select("doc_id", "tag", "text", "places").mapInArrow(run, schema), name)

    parts, heads = _settle(again(heads, _refine(span, min(step, span)), _POSTED, "parts"), small_rows)
    windows = again(heads, _spell(span), "w1 long, w2 long, doc_id long, tag long, start int", "windows")
    least = windows.groupBy("w1", "w2").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).filter("low < high")
    met = windows.join(least.select("w1", "w2", "low"), ["w1", "w2"]).filter("doc_id > low")
    return whole.unionByName(parts).unionByName(met.select("doc_id", "tag", "start", F.lit(1).alias("many")))


@written("substrings")
def deduplicate(docs: DataFrame, span: int = 50, small_rows: int = 1_000_000) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of every row."""
    ship(docs.sparkSession)
    texts = rows_of(docs)
    found = repeated_ranges(texts, span, small_rows).withColumnRenamed("doc_id", "doc")
    ranges = keep(packed(found, ["start", "many"], True).withColumnRenamed("body", "ranges"), "ranges")
    own = texts.withColumn("doc", F.col("doc_id"))  # null ids meet no range
    dressed = own.join(light_or_shuffled(ranges, "ranges"), ROW, "left").select("doc_id", "text", "ranges")
    return dressed.mapInArrow(_remove(span), "doc_id long, n_words long, n_removed long, kept_sha256 string")

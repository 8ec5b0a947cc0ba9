"""Substring dedup on bytes with a run-length index: a run-compressed Burrows-Wheeler transform, sampled at runs.

An index over the whole corpus is cut into buckets in which it is complete: every window of 200 bytes is filed
under its least 32-byte gram, so equal windows meet under one gram.  Windows that follow each other under one
occurrence of it are one context.  Contexts of grams that occur once are done.  Copies of a context (one 128-bit
digest of its bytes) would be one run after another of the transform: they repeat as a whole, and one of them
enters the index of its gram's bucket beside the gram's other contexts.

The index of a bucket keeps the runs of the transform, with suffix samples at both ends of runs and the common
prefix of each sample with the suffix beyond its run; the suffix order itself is given up.  Between samples the
longest match with another place shrinks by one a byte, so one pass streams it for all places from the samples:
windows are repeated where it reaches 200.  The runs also give the places of any pattern by backward search.

Edge cases: null and empty texts have no bytes; texts shorter than a window lose none; rows with a null doc_id
are rows like others; rows that repeat a doc_id are compared and cut each by its own text, and equal rows repeat
each other.  The contexts of a gram with very many are cut to single windows, which repeat where they have
copies.  Long texts are filed a piece at a time, pieces overlapping by a window less a byte.
"""

from __future__ import annotations

import functools
import hashlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitjoin.llm.shared import ROW, keep, light_or_shuffled, rows_of, ship, small_or_shuffled, written
from bitjoin.llm.spans import blocks, byte_hash, digests, unpack_lists
from bitjoin.llm.substrings import packed

GRAM = 32
_MASK = np.uint64((1 << 32) - 1)


def _sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    """Least entry of every run of ``width``."""
    n = len(x) - width + 1
    pad = -len(x) % width
    whole = np.concatenate([x, np.full(pad, np.uint64(0xFFFFFFFFFFFFFFFF))]).reshape(-1, width)
    ahead = np.minimum.accumulate(whole, axis=1).reshape(-1)
    back = np.minimum.accumulate(whole[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    return np.minimum(back[:n], ahead[width - 1 : width - 1 + n])


def contexts(data: np.ndarray, offs: np.ndarray, span: int):
    """(key, row, start, windows) of every context."""
    spell = byte_hash(data)
    empty = np.zeros(0, np.int64)
    if len(data) < span:
        return empty.astype(np.uint64), empty, empty, empty
    at = np.arange(len(data) - GRAM + 1)
    gram = spell(at, at + GRAM)
    least = (_sliding_least((gram & ~_MASK) | at.astype(np.uint64), span - GRAM + 1) & _MASK).astype(np.int64)
    many = np.maximum(np.diff(offs) - span + 1, 0)
    row = np.repeat(np.arange(len(many)), many)
    start = np.arange(len(row)) - np.repeat(np.cumsum(many) - many, many) + offs[row]
    anchor = least[start]
    turn = np.ones(len(start), bool)
    turn[1:] = (anchor[1:] != anchor[:-1]) | (row[1:] != row[:-1])
    first = np.flatnonzero(turn)
    return gram[anchor[first]], row[first], start[first], np.diff(np.append(first, len(start)))


def pieces(data: np.ndarray, offs: np.ndarray, span: int, most: int = 1 << 20):
    """(offset, bytes, offsets) of a block; a single long row is cut so that each window lies in one piece."""
    if len(offs) > 2 or len(data) <= most + span:
        yield 0, data, offs
        return
    for a in range(0, len(data) - span + 1, most):
        own = data[a : a + most + span - 1]
        yield a, own, np.array([0, len(own)])


def _post(span: int):
    def run(batches):
        for rows, data, offs in blocks(batches, limit=400_000):
            for at, own, cuts in pieces(data, offs, span):
                key, row, start, many = contexts(own, cuts, span)
                found = [pa.array(key.view(np.int64)), *map(pa.array, digests(own.tobytes(), start, start + many + span - 1))]
                take = pa.array(row)
                found += [rows.column("doc").take(take), rows.column("tag").take(take), pa.array((at + start - cuts[row]).astype(np.int32)), pa.array(many.astype(np.int32))]
                yield pa.RecordBatch.from_arrays(found, names=["key", "c1", "c2", "doc", "tag", "start", "many"])

    return run


class RunIndex:
    """Run-length index of separated texts: the runs of the transform, with suffix samples at both ends of runs.

    ``over`` and ``under`` are the places before the head and after the tail of a run in suffix order, and
    ``over_common`` and ``under_common`` the common prefixes with them.  The suffix order is not kept.
    """

    def __init__(self, texts: list[bytes], depth: int = 512) -> None:
        sizes = np.array([len(t) for t in texts], np.int64)
        n = self.n = int(sizes.sum()) + len(texts)
        self.shift = len(texts)
        self.ends = np.cumsum(sizes + 1) - 1
        text = np.zeros(n, np.int64)
        inner = np.ones(n, bool)
        inner[self.ends] = False
        text[inner] = np.frombuffer(b"".join(texts), np.uint8).astype(np.int64) + self.shift
        text[self.ends] = np.arange(len(texts))  # every separator differs, so no match crosses one
        order, ranks = _sorted(text, depth)
        before = text[order - 1]  # the text is read as a ring
        head = np.append(True, before[1:] != before[:-1])
        at = np.flatnonzero(head)
        to = np.append(at[1:], n) - 1
        self.symbols, self.lengths, self.starts = before[at], to - at + 1, at
        self.head_samples, self.tail_samples = order[at], order[to]
        self.over = np.where(at > 0, order[at - 1], -1)
        self.under = np.where(to < n - 1, order[np.minimum(to + 1, n - 1)], -1)
        self.over_common, self.under_common = (_common(text, ranks, a, np.maximum(b, 0)) for a, b in ((self.head_samples, self.over), (self.tail_samples, self.under)))
        self.by_head = np.argsort(self.head_samples)

    @functools.cached_property
    def _search(self) -> tuple[np.ndarray, ...]:
        """Runs by symbol with their sort keys; of each run, how often its symbol stands before it and where the suffixes that start with it begin."""
        kind = np.lexsort((self.starts, self.symbols))
        size, first = self.lengths[kind], np.append(True, np.diff(self.symbols[kind]) != 0)
        upto = np.cumsum(size) - size
        base = np.maximum.accumulate(np.where(first, upto, 0))
        earlier, bases = np.empty(len(kind), np.int64), np.empty(len(kind), np.int64)
        earlier[kind], bases[kind] = upto - base, base
        return kind, self.symbols[kind] * (self.n + 1) + self.starts[kind], earlier, bases

    def _last_run(self, symbol: int, before: int) -> int:
        """The last run of a symbol that begins before a row of the transform, or -1."""
        kind, keys, _, _ = self._search
        at = int(np.searchsorted(keys, symbol * (self.n + 1) + before)) - 1
        return int(kind[at]) if at >= 0 and self.symbols[kind[at]] == symbol else -1

    def _step(self, symbol: int, row: int) -> int:
        """Rows with the symbol before a row, moved to where its suffixes begin; -1 where the text lacks it."""
        kind, keys, earlier, bases = self._search
        run = self._last_run(symbol, row)
        if run < 0:
            first = int(np.searchsorted(keys, symbol * (self.n + 1)))
            known = first < len(kind) and self.symbols[kind[first]] == symbol
            return int(bases[kind[first]]) if known else -1
        return int(bases[run] + earlier[run] + min(row - self.starts[run], self.lengths[run]))

    def places(self, pattern: bytes) -> list[int]:
        """All places of a pattern: backward search that carries the sample of its last row, then steps up through the samples."""
        low, high, place = 0, self.n, int(self.tail_samples[-1])
        for symbol in reversed(pattern):
            c = symbol + self.shift
            a, b = self._step(c, low), self._step(c, high)
            if b <= a:
                return []
            run = self._last_run(c, high)
            inside = high - 1 < self.starts[run] + self.lengths[run]
            place = (place if inside else int(self.tail_samples[run])) - 1
            low, high = a, b
        found = [place]
        heads = self.head_samples[self.by_head]
        while len(found) < high - low:
            at = self.by_head[np.searchsorted(heads, found[-1], "right") - 1]
            found.append(int(self.over[at] + found[-1] - self.head_samples[at]))
        return sorted(found)

    def matches(self) -> np.ndarray:
        """For every place, the longest match with another place, streamed from the samples."""
        best, at = np.zeros(self.n, np.int64), np.arange(self.n)
        for sample, other, common in ((self.head_samples, self.over, self.over_common), (self.tail_samples, self.under, self.under_common)):
            value = np.full(self.n, -1, np.int64)
            value[sample] = sample + np.where(other >= 0, common, 0)
            np.maximum(best, np.maximum.accumulate(value) - at, out=best)
        return best


def _sorted(text: np.ndarray, depth: int):
    """Suffix order by doubling; the ranks of all steps serve to compare places later."""
    n, text = len(text), text.astype(np.uint64)
    first, width = text, 1
    if int(text.max()) < 1 << 16:  # four symbols fit one number
        ahead = np.concatenate([text, np.zeros(3, np.uint64)])
        first, width = (text << np.uint64(48)) | (ahead[1 : n + 1] << np.uint64(32)) | (ahead[2 : n + 2] << np.uint64(16)) | ahead[3:], 4
    ranks = []
    while True:
        order = np.argsort(first)  # ties get one rank, so their order does not matter
        sorted_ = first[order]
        rank = np.empty(n, np.uint64)
        rank[order] = np.cumsum(np.append(False, sorted_[1:] != sorted_[:-1])).astype(np.uint64)
        ranks.append((width, rank.astype(np.int32)))
        if width >= depth or rank[order[-1]] == n - 1:
            return order, ranks
        first = rank << np.uint64(32)
        first[: n - width] |= rank[width:] + np.uint64(1)
        width *= 2


def _common(text: np.ndarray, ranks: list, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Length of the common prefix of places a and b."""
    a, b, n = a.copy(), b.copy(), len(text)
    total = np.zeros(len(a), np.int64)
    single = [(1, text)] * 3
    for width, rank in [*reversed(ranks), *single]:
        same = (a < n) & (b < n)
        same &= rank[np.minimum(a, n - 1)] == rank[np.minimum(b, n - 1)]
        total[same] += width
        a[same] += width
        b[same] += width
    return total


_FOUND = "doc long, tag long, start int, many int"


def _index(span: int):
    """Repeated windows among the distinct contexts of a bucket."""

    def run(group: pd.DataFrame) -> pd.DataFrame:
        bodies = [bytes(b) for b in group["body"]]
        index = RunIndex(bodies)
        long = index.matches() >= span
        turn = np.flatnonzero(np.diff(np.concatenate([[False], long, [False]]).astype(np.int8)))
        start, stop = turn[::2], turn[1::2]
        which = np.searchsorted(index.ends, start)
        begin = np.concatenate([[0], index.ends[:-1] + 1])[which]
        own = {c: group[c].to_numpy()[which] for c in ROW}
        return pd.DataFrame(own | {"start": (group["start"].to_numpy()[which] + start - begin).astype(np.int32), "many": (stop - start).astype(np.int32)})

    return run


def _cut_out(span: int):
    """The bytes of the listed contexts."""

    def run(batches):
        for rows, data, offs in blocks(batches):
            raw = data.tobytes()
            doc, (bucket, start, many) = unpack_lists(rows.column("places"), 3)
            a = offs[doc] + start
            b = a + many + span - 1
            body = [raw[i:j] for i, j in zip(a.tolist(), b.tolist(), strict=True)]
            own = [rows.column(c).take(pa.array(doc)) for c in ROW]
            yield pa.RecordBatch.from_arrays([pa.array(bucket), *own, pa.array(start.astype(np.int32)), pa.array(body, pa.binary())], names=["bucket", *ROW, "start", "body"])

    return run


def _windows(span: int):
    """The windows of the listed contexts."""

    def run(batches):
        for batch in batches:
            bodies = batch.column("body").to_pylist()
            size = np.array([len(b) for b in bodies], np.int64)
            many = size - span + 1
            row = np.repeat(np.arange(len(many)), many)
            step = np.arange(len(row)) - np.repeat(np.cumsum(many) - many, many)
            at = (np.cumsum(size) - size)[row] + step
            own = [batch.column(c).take(pa.array(row)) for c in ROW]
            start = batch.column("start").to_numpy(zero_copy_only=False)[row] + step
            yield pa.RecordBatch.from_arrays([*map(pa.array, digests(b"".join(bodies), at, at + span)), *own, pa.array(start.astype(np.int32))], names=["w1", "w2", *ROW, "start"])

    return run


def repeated_ranges(texts: DataFrame, span: int, bucket_bytes: int = 300_000, hot_contexts: int = 4000, small_rows: int = 1_000_000) -> DataFrame:
    """(doc, tag, start, many): starts of the windows that also start elsewhere."""
    texts = texts.select(*ROW, "text")
    posted = keep(texts.mapInArrow(_post(span), "key long, c1 long, c2 long, doc long, tag long, start int, many int"), "contexts")
    shared = keep(posted.groupBy("key").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("key"), "grams")
    met = keep(posted.join(small_or_shuffled(shared, small_rows), "key"), "shared")
    place = F.struct("doc", "tag", "start", "many")
    distinct = keep(met.groupBy("key", "c1", "c2").agg(F.count(F.lit(1)).alias("copies"), F.min(place).alias("p")), "distinct")
    twice = keep(distinct.filter("copies > 1").select("key", "c1", "c2"), "twice")
    whole = met.join(small_or_shuffled(twice, small_rows), ["key", "c1", "c2"], "left_semi").select(*ROW, "start", "many")
    # grams with several contexts, of which one or more have no copy
    several = distinct.groupBy("key").agg(F.count(F.lit(1)).alias("contexts"), F.min("copies").alias("least"), F.sum(F.col("p.many") + span).alias("bytes"))
    grams = keep(several.filter("contexts > 1 and least = 1"), "several")
    hot = F.col("contexts") > hot_contexts
    total = grams.filter(~hot).agg(F.coalesce(F.sum("bytes"), F.lit(0))).first()[0]
    bucket = F.when(hot, F.lit(-1)).otherwise(F.pmod(F.xxhash64("key"), F.lit(max(1, -(-total // bucket_bytes))))).cast("int").alias("bucket")
    wanted = distinct.join(small_or_shuffled(grams.select("key", bucket), small_rows), "key").select("p.doc", "p.tag", "bucket", "p.start", "p.many")
    places = keep(packed(wanted, ["bucket", "start", "many"], False).withColumnRenamed("body", "places"), "places")
    met_texts = texts.join(light_or_shuffled(places, "places"), ROW).select(*ROW, "text", "places")
    cut = keep(met_texts.mapInArrow(_cut_out(span), "bucket long, doc long, tag long, start int, body binary"), "bodies")
    indexed = cut.filter("bucket >= 0").groupBy("bucket").applyInPandas(_index(span), _FOUND)
    windows = keep(cut.filter("bucket < 0").select(*ROW, "start", "body").mapInArrow(_windows(span), "w1 long, w2 long, doc long, tag long, start int"), "windows")
    again = windows.groupBy("w1", "w2").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("w1", "w2")
    single = windows.join(again, ["w1", "w2"], "left_semi").select(*ROW, "start", F.lit(1).alias("many"))
    return whole.unionByName(indexed).unionByName(single)


def _remove(span: int):
    def run(batches):
        for rows, data, offs in blocks(batches):
            marks = np.zeros(len(data) + 1, np.int64)
            doc, (start, many) = unpack_lists(rows.column("ranges"), 2)
            np.add.at(marks, offs[doc] + start, 1)
            np.add.at(marks, offs[doc] + start + many + span - 1, -1)
            gone = np.cumsum(marks[:-1]) > 0
            upto = np.concatenate([[0], np.cumsum(gone)])
            head = gone.copy()
            head[1:] &= ~gone[:-1]
            inside = offs[:-1][np.diff(offs) > 0]
            head[inside] = gone[inside]  # runs do not cross documents
            runs = np.concatenate([[0], np.cumsum(head)])
            n, m = upto[offs[1:]] - upto[offs[:-1]], runs[offs[1:]] - runs[offs[:-1]]
            digest = []
            for i, lost in enumerate(n.tolist()):
                own = data[offs[i] : offs[i + 1]]
                digest.append(hashlib.sha256((own[~gone[offs[i] : offs[i + 1]]] if lost else own).tobytes()).hexdigest())
            counts = [pa.array(x.astype(np.int64)) for x in (np.diff(offs), n, m)]
            yield pa.RecordBatch.from_arrays([rows.column("doc_id"), *counts, pa.array(digest)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return run


@written("runindex")
def deduplicate(docs: DataFrame, span: int = 200, small_rows: int = 1_000_000, **options) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every row."""
    ship(docs.sparkSession)
    texts = rows_of(docs)
    found = repeated_ranges(texts, span, small_rows=small_rows, **options)
    ranges = keep(packed(found, ["start", "many"], True).withColumnRenamed("body", "ranges"), "ranges")
    dressed = texts.join(light_or_shuffled(ranges, "ranges"), ROW, "left").select("doc_id", "text", "ranges")
    return dressed.mapInArrow(_remove(span), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")

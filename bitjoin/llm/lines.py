"""Line dedup that can be taken back: sharded cuckoo filters over exact reference counts.

The index of a corpus is two written tables.  ``refs`` holds every line key with the number of documents that
have it (the exact side); ``filters`` holds, for each shard of keys, a cuckoo filter of the keys that reached
the threshold.  Documents are added and deleted by adding and subtracting their counts; keys that cross the
threshold are inserted into or deleted from their shard's filter.  Shards follow the number of keys, so a filter
has a bounded size.  A line that its filter denies stays; the others are looked up in the exact table.

A key is a line stripped of white space and lower-cased (A-Z); it is held as a 128-bit digest.

Edge cases: null and empty texts have one empty line, which has no key and stays; a line that a document has
several times counts once, and rows that repeat a doc_id are one document; a row with a null doc_id is a
document of its own; a document that was never added must not be deleted (counts below one go).
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bitjoin.llm.shared import ROW, keep, rows_of, ship, small_or_shuffled, written
from bitjoin.llm.spans import LOWER, blocks, digests, lines_of, mix, row_of, words_of

SLOTS = 4
#: Keys that a shard's filter is made for, and parts that a shard's lines are dealt to, so that a hot line is not one task's.
SHARD_KEYS, SALT = 1 << 19, 16


class CuckooFilter:
    """16-bit fingerprints in buckets of four; inserts whole arrays, and deletes."""

    def __init__(self, buckets: int, table: np.ndarray | None = None) -> None:
        self.buckets = buckets
        self.table = np.zeros((buckets, SLOTS), np.uint16) if table is None else table

    @classmethod
    def sized(cls, keys: int) -> CuckooFilter:
        return cls(max(16, 1 << max(1, (keys - 1) // 2).bit_length()))

    def _places(self, key: np.ndarray):
        print_ = ((key >> np.uint64(48)).astype(np.uint16) | np.uint16(1)).astype(np.uint16)
        low = np.uint64(self.buckets - 1)
        first = key & low
        return print_, first, first ^ (mix(print_.astype(np.uint64)) & low)

    def contains(self, key: np.ndarray) -> np.ndarray:
        print_, a, b = self._places(key)
        return ((self.table[a] == print_[:, None]) | (self.table[b] == print_[:, None])).any(1)

    def insert(self, key: np.ndarray) -> bool:
        """False when the filter is too full: rebuild it larger from the exact table."""
        print_, a, b = self._places(key)
        waiting = np.arange(len(key))
        for place in (a, b):
            order = waiting[np.argsort(place[waiting], kind="stable")]
            at = place[order]
            new = np.append(True, at[1:] != at[:-1]) if len(at) else np.zeros(0, bool)
            rank = np.arange(len(at)) - np.maximum.accumulate(np.where(new, np.arange(len(at)), 0)) if len(at) else at.astype(np.int64)
            free = self.table[at] == 0
            slot = np.argsort(~free, axis=1, kind="stable")
            fits = rank < free.sum(1)
            self.table[at[fits], slot[fits, rank[fits]]] = print_[order[fits]]
            waiting = order[~fits]
        return all(self._push(int(print_[i]), int(b[i])) for i in waiting)

    def _push(self, print_: int, at: int) -> bool:
        for turn in range(500):
            row = self.table[at]
            empty = np.flatnonzero(row == 0)
            if len(empty):
                row[empty[0]] = print_
                return True
            slot = (turn * 7 + print_) % SLOTS
            print_, row[slot] = int(row[slot]), print_
            at ^= int(mix(np.array([print_], np.uint64))[0]) & (self.buckets - 1)
        return False

    def delete(self, key: np.ndarray) -> None:
        """Take back keys that were inserted, each once."""
        print_, a, b = self._places(key)
        waiting = np.arange(len(key))
        for place in (a, b):
            order = waiting[np.lexsort((print_[waiting], place[waiting]))]
            at, own = place[order], print_[order]
            if not len(at):
                return
            new = np.append(True, (at[1:] != at[:-1]) | (own[1:] != own[:-1]))
            rank = np.arange(len(at)) - np.maximum.accumulate(np.where(new, np.arange(len(at)), 0))
            match = self.table[at] == own[:, None]
            slot = np.argsort(~match, axis=1, kind="stable")
            held = rank < match.sum(1)
            self.table[at[held], slot[held, rank[held]]] = 0
            waiting = order[~held]


def _keys(data: np.ndarray, offs: np.ndarray):
    """Every line of every row: row, whether it has a key, and the digest of the key; the first line of each row."""
    s, e, _ = words_of(data, offs)
    ls, le, first = lines_of(data, offs)
    i, j = np.searchsorted(s, ls), np.searchsorted(s, le)
    full = j > i
    one, two = digests(LOWER[data].tobytes(), s[i[full]], e[j[full] - 1])
    return row_of(first), full, one, two, first


def _count(batches):
    for _, data, offs in blocks(batches):
        row, full, one, two, _ = _keys(data, offs)
        row = row[full]
        order = np.lexsort((row, two, one))
        one, two, row = one[order], two[order], row[order]
        if not len(one):
            continue
        key = np.append(True, (one[1:] != one[:-1]) | (two[1:] != two[:-1]))
        pair = key | np.append(True, row[1:] != row[:-1])
        at = np.flatnonzero(key)
        yield pa.RecordBatch.from_arrays([pa.array(one[at]), pa.array(two[at]), pa.array(np.add.reduceat(pair.astype(np.int64), at))], names=["h1", "h2", "n"])


def _held_by(batches):
    """(key, doc_id) of every line."""
    for rows, data, offs in blocks(batches):
        row, full, one, two, _ = _keys(data, offs)
        yield pa.RecordBatch.from_arrays([pa.array(one), pa.array(two), rows.column("doc_id").take(pa.array(row[full]))], names=["h1", "h2", "doc_id"])


def line_counts(docs: DataFrame, small_rows: int = 2_000_000) -> DataFrame:
    """Every line key with the number of documents that have it.

    Rows are counted where they are read; only those that share their doc_id with others are told apart by it.
    """
    ship(docs.sparkSession)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    again = texts.filter("doc_id is not null").groupBy("doc_id").agg(F.count(F.lit(1)).alias("rows")).filter("rows > 1").select("doc_id")
    again = keep(again, "repeated-ids")
    if not again.limit(1).count():
        return texts.select("text").mapInArrow(_count, "h1 long, h2 long, n long").groupBy("h1", "h2").agg(F.sum("n").alias("refs"))
    near = small_or_shuffled(again, small_rows)
    once = texts.join(near, "doc_id", "left_anti").select("text").mapInArrow(_count, "h1 long, h2 long, n long")
    held = texts.join(near, "doc_id", "left_semi").mapInArrow(_held_by, "h1 long, h2 long, doc_id long").distinct()
    return once.unionByName(held.select("h1", "h2", F.lit(1).cast("long").alias("n"))).groupBy("h1", "h2").agg(F.sum("n").alias("refs"))


@dataclass
class LineIndex:
    """The written tables of an index; ``shards`` is set with the first keys and grows with them."""

    refs: DataFrame
    filters: DataFrame
    threshold: int
    shards: int | None

    @classmethod
    def empty(cls, spark: SparkSession, threshold: int = 10, shards: int | None = None) -> LineIndex:
        refs = spark.createDataFrame([], "h1 long, h2 long, refs long")
        return cls(refs, spark.createDataFrame([], _FILTER), threshold, shards)

    def insert(self, docs: DataFrame) -> LineIndex:
        return self._changed(docs, 1)

    def delete(self, docs: DataFrame) -> LineIndex:
        return self._changed(docs, -1)

    def _changed(self, docs: DataFrame, sign: int) -> LineIndex:
        delta = line_counts(docs).withColumnRenamed("refs", "delta")
        none = F.lit(0).cast("long")
        before = F.coalesce("refs", none)
        after = before + F.coalesce("delta", none) * sign
        both = keep(self.refs.join(delta, ["h1", "h2"], "full").select("h1", "h2", before.alias("before"), after.alias("refs")), "refs")
        index = LineIndex(both.filter("refs > 0").select("h1", "h2", "refs"), self.filters, self.threshold, self.shards)
        wanted = max(16, 1 << max(0, -(-index.frequent().count() // SHARD_KEYS) - 1).bit_length())
        if self.shards is None or wanted > 2 * self.shards:
            index.shards = wanted if self.shards is None else max(wanted, self.shards)
            index.filters = keep(index._made(index._sharded(index.frequent())), "filters")
            return index
        crossed = both.filter((F.col("before") >= self.threshold) != (F.col("refs") >= self.threshold))
        turned = index._sharded(crossed.withColumn("up", F.col("refs") >= self.threshold))
        index.filters = keep(self.filters.groupBy("shard").cogroup(turned.groupBy("shard")).applyInPandas(_turn, _FILTER), "filters")
        full = index.filters.filter("body is null").select("shard")
        if full.limit(1).count():  # a full filter is built anew, larger, from the exact table
            held = index._sharded(index.frequent()).join(full, "shard", "left_semi")
            index.filters = keep(index.filters.filter("body is not null").unionByName(index._made(held)), "filters")
        return index

    def _sharded(self, keys: DataFrame) -> DataFrame:
        return keys.withColumn("shard", F.pmod("h2", F.lit(self.shards)).cast("int"))

    def _made(self, keys: DataFrame) -> DataFrame:
        return keys.select("shard", "h1").groupBy("shard").applyInPandas(_build, _FILTER)

    def frequent(self) -> DataFrame:
        """The keys at or above the threshold, from the exact table."""
        return self.refs.filter(F.col("refs") >= self.threshold).select("h1", "h2")


_FILTER = "shard int, buckets long, held long, body binary"


def _row(shard: int, made: CuckooFilter | None, held: int) -> pd.DataFrame:
    return pd.DataFrame({"shard": [shard], "buckets": [made.buckets if made else 0], "held": [held], "body": [made.table.tobytes() if made else None]})


def _turn(old: pd.DataFrame, turned: pd.DataFrame) -> pd.DataFrame:
    shard = int((old if len(old) else turned)["shard"].iloc[0])
    up = turned.loc[turned["up"].astype(bool), "h1"].to_numpy(np.int64).view(np.uint64)
    down = turned.loc[~turned["up"].astype(bool), "h1"].to_numpy(np.int64).view(np.uint64)
    held = (int(old["held"].iloc[0]) if len(old) else 0) + len(up) - len(down)
    if len(old):
        size = int(old["buckets"].iloc[0])
        made = CuckooFilter(size, np.frombuffer(old["body"].iloc[0], np.uint16).reshape(size, SLOTS).copy())
    else:
        made = CuckooFilter.sized(len(up))
    made.delete(down)
    fits = held <= made.buckets * SLOTS * 0.9 and made.insert(up)
    return _row(shard, made if fits else None, held)


def _build(keys: pd.DataFrame) -> pd.DataFrame:
    made = CuckooFilter.sized(2 * len(keys))
    while not made.insert(keys["h1"].to_numpy(np.int64).view(np.uint64)):
        made = CuckooFilter(made.buckets * 2)
    return _row(int(keys["shard"].iloc[0]), made, len(keys))


def _rest(raw: bytes, dropped: np.ndarray) -> bytes:
    return b"\n".join(line for line, gone in zip(raw.split(b"\n"), dropped.tolist(), strict=True) if not gone)


def _maybe(filters: dict[int, tuple[int, bytes]], shards: int, one: np.ndarray, two: np.ndarray) -> np.ndarray:
    """What the filters of the keys' shards do not deny."""
    out, shard = np.zeros(len(one), bool), two % shards
    for k in np.unique(shard).tolist():
        if k in filters:
            size, body = filters[k]
            own = shard == k
            out[own] = CuckooFilter(size, np.frombuffer(body, np.uint16).reshape(size, SLOTS)).contains(one[own].view(np.uint64))
    return out


def _dropper(sent, shards: int):
    def run(batches):
        h1, h2, filters = sent.value
        for rows, data, offs in blocks(batches):
            row, full, one, two, first = _keys(data, offs)
            gone = np.zeros(len(row), bool)
            if len(h1) and len(one):
                maybe = _maybe(filters, shards, one, two)
                at = np.flatnonzero(maybe)
                spot = np.searchsorted(h1, one[at])
                spot[spot == len(h1)] = 0
                while len(at):  # equal first halves are rare; step through them
                    hit = (h1[spot] == one[at]) & (h2[spot] == two[at])
                    maybe[at] = hit
                    more = ~hit & (h1[spot] == one[at]) & (spot + 1 < len(h1))
                    at, spot = at[more], spot[more] + 1
                gone[np.flatnonzero(full)[maybe]] = True
            yield from _texts(rows, data, offs, first, gone)

    return run


def _texts(rows, data, offs, first, gone):
    upto = np.concatenate([[0], np.cumsum(gone)])
    dropped = upto[first[1:]] - upto[first[:-1]]
    raw = data.tobytes()
    digest = []
    for i, n in enumerate(dropped.tolist()):
        text = raw[offs[i] : offs[i + 1]]
        digest.append(hashlib.sha256(_rest(text, gone[first[i] : first[i + 1]]) if n else text).hexdigest())
    counts = [pa.array(x.astype(np.int64)) for x in (np.diff(first), dropped)]
    yield pa.RecordBatch.from_arrays([rows.column("doc_id"), *counts, pa.array(digest)], names=["doc_id", "n_lines", "n_dropped", "kept_sha256"])


_LINE = "doc long, tag long, line long, h1 long, h2 long"


def _spread(batches):
    """Every line that has a key: its row, its number and its key."""
    for rows, data, offs in blocks(batches):
        row, full, one, two, first = _keys(data, offs)
        take = pa.array(row[full])
        number = (np.arange(len(row)) - first[row])[full]
        yield pa.RecordBatch.from_arrays([rows.column("doc").take(take), rows.column("tag").take(take), pa.array(number), pa.array(one), pa.array(two)], names=["doc", "tag", "line", "h1", "h2"])


def _admitted(batches):
    """Of rows sorted by shard, each shard's filter before its lines: the lines that the filter does not deny."""
    shard, held = None, None
    for batch in batches:
        shards, bodies, sizes = batch.column("shard").to_numpy(), batch.column("body"), batch.column("buckets")
        one = pc.fill_null(batch.column("h1"), 0).to_numpy()  # filters have no key
        made = np.asarray(bodies.is_valid())
        turn = np.append(True, (shards[1:] != shards[:-1]) | made[1:] | made[:-1]) if len(batch) else np.zeros(0, bool)
        keep_ = np.zeros(len(batch), bool)
        cuts = np.append(np.flatnonzero(turn), len(batch)).tolist()
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            if made[a]:
                size = sizes[a].as_py()
                shard, held = shards[a], CuckooFilter(size, np.frombuffer(bodies[a].as_py(), np.uint16).reshape(size, SLOTS))
            elif shard == shards[a]:  # a shard without a filter has no frequent key
                keep_[a:b] = held.contains(one[a:b].view(np.uint64))
        yield batch.select(["doc", "tag", "line", "h1", "h2"]).filter(pa.array(keep_))


def _without(batches):
    for rows, data, offs in blocks(batches):
        _, _, first = lines_of(data, offs)
        flags = np.zeros(first[-1], bool)
        for i, lines_ in enumerate(rows.column("gone").to_pylist()):
            if lines_:
                flags[first[i] + np.array(lines_)] = True
        yield from _texts(rows, data, offs, first, flags)


def drop_lines(docs: DataFrame, index: LineIndex, small_keys: int = 2_000_000) -> DataFrame:
    """doc_id, n_lines, n_dropped, kept_sha256 of every row: lines whose key is at the threshold leave every document.

    Up to ``small_keys`` frequent keys, filters and exact keys are sent to all tasks.  Beyond it the lines are dealt
    to the filters of their shards, and those that a filter admits meet the exact table in a join.
    """
    spark = docs.sparkSession
    ship(spark)
    texts = rows_of(docs)
    out = "doc_id long, n_lines long, n_dropped long, kept_sha256 string"
    frequent = keep(index.frequent(), "frequent")
    if frequent.limit(small_keys + 1).count() <= small_keys:
        pairs = frequent.toPandas()
        order = np.lexsort((pairs["h2"].to_numpy(), pairs["h1"].to_numpy()))
        filters = {r.shard: (r.buckets, bytes(r.body)) for r in index.filters.collect()}
        sent = spark.sparkContext.broadcast((pairs["h1"].to_numpy()[order], pairs["h2"].to_numpy()[order], filters))
        return texts.select("doc_id", "text").mapInArrow(_dropper(sent, index.shards), out)
    lines = index._sharded(texts.select(*ROW, "text").mapInArrow(_spread, _LINE)).withColumn("part", F.pmod(F.xxhash64("doc", "line"), F.lit(SALT)).cast("int"))
    none = lambda kind: F.lit(None).cast(kind)
    rows = lines.select("shard", "part", F.lit(1).alias("kind"), "doc", "tag", "line", "h1", "h2", none("long").alias("buckets"), none("binary").alias("body"))
    everywhere = F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))).alias("part")
    heads = index.filters.select("shard", everywhere, F.lit(0).alias("kind"), *(none("long").alias(c) for c in ("doc", "tag", "line", "h1", "h2")), "buckets", "body")
    dealt = rows.unionByName(heads).repartition("shard", "part").sortWithinPartitions("part", "shard", "kind")
    admitted = dealt.select("shard", "doc", "tag", "line", "h1", "h2", "buckets", "body").mapInArrow(_admitted, _LINE)
    gone = admitted.join(frequent, ["h1", "h2"], "left_semi").groupBy(*ROW).agg(F.collect_set("line").alias("gone"))
    return texts.join(gone, ROW, "left").select("doc_id", "text", "gone").mapInArrow(_without, out)


@written("lines")
def deduplicate(docs: DataFrame, threshold: int = 10, **options) -> DataFrame:
    """``drop_lines`` under an index of the documents themselves."""
    return drop_lines(docs, LineIndex.empty(docs.sparkSession, threshold).insert(docs), **options)

"""Near duplicates: an inverted join of minhash signature coordinates, confirmed on full shingle sets.

Two documents with similarity 0.8 agree in 51 of 64 coordinates on average, and in fewer than 32 with a chance
of about 1e-8.  Documents are posted under coordinate-value pairs.  Of two documents that agree in 32 of 64
coordinates, each has one of the common ones among its first 33 in any fixed order (prefix), so the other 31
lists are skipped; values that a sample shows to be frequent come last in that order, which only shortens lists.
The collisions of two members of a list are counted over all coordinates, in the list itself and in the first
list that both are on only: merging the lists of a document would send every pair of every list through a shuffle.

Equal sets are one class from the start.  In each posting list every class meets the list's least one first;
what these links connect is not compared again.  Lists that still hold several components are compared by
collision counts, first of short sketches and then of whole signatures, and the classes that pass meet on full
sets, inside the list, where a class stops at its first link to a component.  So no link is lost and no list is
spelled out as pairs.  Lists are cut into cells of a bounded number of classes, and of bytes of their sets.

Edge cases: documents without words have no shingle, are their own component and kept; fewer words than a
shingle has are one shingle; a null doc_id links nothing and is not kept; repeated doc_ids are one document
with the links of all its rows.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitjoin.llm.shared import keep, ship, small_or_shuffled, written
from bitjoin.llm.spans import LOWER, SpanHash, blocks, mix, release, span_values, words_of
from bitjoin.operators.components import connected_components

#: Coordinates of a signature, and those whose low bytes make its sketch.
COORDINATES, SKETCH = 64, 24
#: Chances to miss a pair at the threshold by its signature and by its sketch.
MISSES = 2e-8, 2e-8
#: A posting list of more classes is cut into a triangle of cells, and so are those that still meet by the bytes of their sets.
CELL, SET_BYTES = 2048, 32 << 20
LISTED = ("key", "i", "j")
PARTED = (*LISTED, "p", "q")
_FACTORS = mix(np.arange(1, COORDINATES + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)


@dataclass(frozen=True)
class Match:
    """What two documents at the threshold have in common: coordinates, and equal bytes of the sketch."""

    percent: int
    agree: int
    sketch: int

    @classmethod
    def at(cls, percent: int) -> Match:
        def least(n: int, miss: float) -> int:
            p, below, k = percent / 100, 0.0, 0
            while k < n and (below := below + math.comb(n, k) * p**k * (1 - p) ** (n - k)) <= miss:
                k += 1
            return k

        agree, sketch = least(COORDINATES, MISSES[0]), least(SKETCH, MISSES[1])
        if not agree:
            raise ValueError(f"{COORDINATES} coordinates cannot tell pairs at {percent} percent")
        return cls(percent, agree, sketch)

    @property
    def prefix(self) -> int:
        return COORDINATES - self.agree + 1


def shingles(data: np.ndarray, offs: np.ndarray, width: int):
    """Distinct shingle hashes of every row, ascending, and the first of each row (one more than rows)."""
    s, e, first = words_of(data, offs)
    word = span_values(LOWER[data], s, e)
    n = np.diff(first)
    many = np.maximum(np.where(n > 0, 1, 0), n - width + 1)
    rows = np.repeat(np.arange(len(n)), many)
    at = np.arange(len(rows)) - np.repeat(np.cumsum(many) - many, many) + first[rows]
    found = SpanHash(word, 1)(at, np.minimum(at + width, first[rows + 1])) if len(rows) else np.zeros(0, np.uint64)
    order = np.lexsort((found, rows))
    found = found[order]
    new = np.append(True, (found[1:] != found[:-1]) | (rows[1:] != rows[:-1])) if len(rows) else np.zeros(0, bool)
    found, rows = found[new], rows[new]
    return found, np.searchsorted(rows, np.arange(len(n) + 1))


def _signed(found: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Coordinates of sets that follow each other and begin at ``first``, none of them empty."""
    coded = np.zeros((len(first), COORDINATES), np.uint32)
    if len(first):
        for k in range(COORDINATES):
            coded[:, k] = np.minimum.reduceat(found * _FACTORS[k], first) >> np.uint64(32)
    return coded


def _signatures(width: int):
    def run(batches):
        for batch, data, offs in blocks(batches):
            found, first = shingles(data, offs, width)
            n = np.diff(first)
            full = np.flatnonzero(n)
            at = first[:-1][full]
            coded = _signed(found, at)
            one, two = np.zeros(len(n), np.uint64), np.zeros(len(n), np.uint64)
            if len(full):
                one[full], two[full] = np.add.reduceat(mix(found), at), np.bitwise_xor.reduceat(mix(found ^ np.uint64(0xA5A5A5A5)), at)
            bodies, sketches = np.full(len(n), None, dtype=object), np.full(len(n), None, dtype=object)
            raw, size, low = coded.tobytes(), COORDINATES * 4, coded[:, :SKETCH].astype(np.uint8).tobytes()
            for i, row in enumerate(full.tolist()):
                bodies[row], sketches[row] = raw[i * size : (i + 1) * size], low[i * SKETCH : (i + 1) * SKETCH]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n.astype(np.int64)), pa.array(one.view(np.int64)), pa.array(two.view(np.int64)), pa.array(bodies, pa.binary()), pa.array(sketches, pa.binary())], names=["doc_id", "n_shingles", "h1", "h2", "sig", "sketch"])

    return run


def _sets(width: int):
    def run(batches):
        for batch, data, offs in blocks(batches):
            found, first = shingles(data, offs, width)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([found[a:b].tobytes() for a, b in zip(first[:-1], first[1:], strict=True)], pa.binary())], names=["rep", "body"])

    return run


def _matrix(bodies) -> np.ndarray:
    return np.frombuffer(b"".join(bodies), np.uint32).reshape(-1, COORDINATES)


def _keys(coded: np.ndarray) -> np.ndarray:
    return (np.arange(COORDINATES, dtype=np.uint64) << np.uint64(32)) | coded.astype(np.uint64)


def _ranks(keys: np.ndarray, frequent: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Place of coordinate-value pairs in the fixed order: those not known to be frequent, then by count."""
    spot = np.minimum(np.searchsorted(frequent, keys), max(0, len(frequent) - 1))
    cost = np.where(frequent[spot] == keys, counts[spot], 0) if len(frequent) else np.zeros(keys.shape, np.int64)
    return (cost.astype(np.uint64) << np.uint64(48)) | (mix(keys) >> np.uint64(16))


def _postings(prefix: int, frequent: np.ndarray, counts: np.ndarray):
    """The first coordinates of each class in the fixed order."""

    def run(batches):
        for batch in batches:
            if not len(batch):
                continue
            keys = _keys(_matrix(batch.column("sig").to_pylist()))
            first = np.argsort(_ranks(keys, frequent, counts), axis=1, kind="stable")[:, :prefix]
            posted = np.take_along_axis(keys, first, 1)
            yield pa.RecordBatch.from_arrays([pa.array(posted.reshape(-1).view(np.int64)), batch.column("rep").take(pa.array(np.repeat(np.arange(len(batch)), prefix)))], names=["key", "rep"])

    return run


def _close_enough(a: int, b: int, percent: int) -> bool:
    return 100 * min(a, b) >= percent * max(a, b)


def _linked(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    if not _close_enough(len(a), len(b), percent):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * both >= percent * (len(a) + len(b) - both)


def _alike(least: int):
    def run(batches):
        for batch in batches:
            if len(batch):
                x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint8).reshape(-1, SKETCH) for c in ("sketch_x", "sketch_y"))
                yield batch.select(["x", "y"]).filter(pa.array((x == y).sum(1) >= least))

    return run


def _agree(least: int):
    def run(batches):
        for batch in batches:
            if len(batch):
                hits = (_matrix(batch.column("sig_x").to_pylist()) == _matrix(batch.column("sig_y").to_pylist())).sum(1) >= least
                yield batch.select(["x", "y"]).filter(pa.array(hits))

    return run


def _confirm(percent: int):
    def run(batches):
        for batch in batches:
            bodies = zip(batch.column("body_x").to_pylist(), batch.column("body_y").to_pylist(), strict=True)
            yield batch.select(["x", "y"]).filter(pa.array([_linked(np.frombuffer(a, np.uint64), np.frombuffer(b, np.uint64), percent) for a, b in bodies], pa.bool_()))

    return run


class _List:
    """The classes of one posting list: which two agree in enough coordinates, and here first."""

    def __init__(self, table: pa.Table, frequent: np.ndarray, counts: np.ndarray) -> None:
        self.sets = [np.frombuffer(b, np.uint64) for b in table.column("body").to_pylist()]
        self.size = np.array([len(s) for s in self.sets], np.int64)
        self.coded = _signed(np.concatenate(self.sets), np.cumsum(self.size) - self.size)  # cheaper than sending it
        self.part = table.column("comp").to_numpy()
        here = table.column("key").to_numpy()[:1].view(np.uint64)
        self.before = _ranks(_keys(self.coded), frequent, counts) < _ranks(here, frequent, counts)

    def near(self, row: int, match: Match) -> np.ndarray:
        """Those before a row that are in another component, alike in size, and collide with it often enough and here first."""
        size = self.size[:row]
        out = (self.part[:row] != self.part[row]) & (100 * np.minimum(size, self.size[row]) >= match.percent * np.maximum(size, self.size[row]))
        at = np.flatnonzero(out)
        same = self.coded[at] == self.coded[row]
        out[at] = (same.sum(1) >= match.agree) & ~(same & self.before[row]).any(1)
        return out


def _whole_lists(batches, names: tuple[str, ...], rows: int = 30_000):
    """Tables of whole lists from batches that are sorted by list, whose columns are named."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        held.append(batch)
        if sum(map(len, held)) >= rows:
            table = pa.Table.from_batches(held).combine_chunks()
            last = np.flatnonzero(_turns(table, names))[-1]
            if last:
                yield table.slice(0, last)
            held = table.slice(last).to_batches()
    if held and sum(map(len, held)):
        yield pa.Table.from_batches(held).combine_chunks()


def _turns(table: pa.Table, names: tuple[str, ...]) -> np.ndarray:
    """Where another list begins."""
    out = np.zeros(len(table), bool)
    out[:1] = True
    for c in names:
        x = table.column(c).to_numpy()
        out[1:] |= x[1:] != x[:-1]
    return out


def _suspects(match: Match, order: tuple[np.ndarray, np.ndarray] | None):
    """Of each list: the classes that collide often enough with a class of another component.

    Without an order, sketches are compared; with it, whole signatures, each pair in its first common list.
    """

    def run(batches):
        for table in _whole_lists(batches, LISTED):
            new = _turns(table, LISTED)
            at = np.arange(len(table))
            past = at - np.maximum.accumulate(np.where(new, at, 0))
            part, size = table.column("comp").to_numpy(), table.column("n_shingles").to_numpy()
            if order is None:
                coded, least, before = np.frombuffer(b"".join(table.column("code").to_pylist()), np.uint8).reshape(-1, SKETCH), match.sketch, None
            else:
                coded, least = _matrix(table.column("code").to_pylist()), match.agree
                before = _ranks(_keys(coded), *order) < _ranks(table.column("key").to_numpy().view(np.uint64), *order)[:, None]
            hit = np.zeros(len(table), bool)
            upto = np.concatenate([[0], np.cumsum(past)])
            k = 0
            while k < len(table):  # each class with those before it in its list, a bounded number of pairs at a time
                stop = max(k + 1, int(np.searchsorted(upto, upto[k] + (1 << 18), "right")) - 1)
                many = past[k:stop]
                i = np.repeat(at[k:stop], many)
                j = np.repeat(at[k:stop] - many, many) + np.arange(len(i)) - np.repeat(np.cumsum(many) - many, many)
                near = (part[i] != part[j]) & (100 * np.minimum(size[i], size[j]) >= match.percent * np.maximum(size[i], size[j]))
                i, j = i[near], j[near]
                for b in range(0, len(i), 1 << 15):
                    p, q = i[b : b + (1 << 15)], j[b : b + (1 << 15)]
                    same = coded[p] == coded[q]
                    good = same.sum(1) >= least
                    if before is not None:
                        good &= ~(same & before[p]).any(1)
                    hit[p[good]] = True
                    hit[q[good]] = True
                k = stop
            yield from table.filter(pa.array(hit)).select([*LISTED, "rep", "comp"]).to_batches()
        release()

    return run


def _settle(match: Match, frequent: np.ndarray, counts: np.ndarray):
    """Of each list: a link for each two components that have one, found on full sets.

    An index of the list's shingles gives the sizes of all intersections of a class at once.
    """

    def links(table: pa.Table):
        classes, part, rep = _List(table, frequent, counts), table.column("comp").to_pylist(), table.column("rep").to_pylist()
        sets, size = classes.sets, classes.size
        flat, owner = np.concatenate(sets), np.repeat(np.arange(len(sets), dtype=np.int32), size)
        order = np.argsort(flat, kind="stable")
        flat, owner = flat[order], owner[order]
        root = {p: p for p in part}

        def top(p):
            while root[p] != p:
                root[p] = p = root[root[p]]
            return p

        for i in range(1, len(rep)):
            near = classes.near(i, match)
            if not near.any():
                continue
            low, high = np.searchsorted(flat, sets[i], "left"), np.searchsorted(flat, sets[i], "right")
            n = high - low
            both = np.bincount(owner[np.repeat(low, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)], minlength=len(rep))[:i]
            for j in np.flatnonzero(near & (100 * both >= match.percent * (size[:i] + size[i] - both))).tolist():
                if top(part[i]) != top(part[j]):
                    root[top(part[i])] = top(part[j])
                    yield rep[i], rep[j]

    def run(batches):
        for table in _whole_lists(batches, PARTED, 2048):
            cuts = [*np.flatnonzero(_turns(table, PARTED)).tolist(), len(table)]
            found = [link for a, b in zip(cuts[:-1], cuts[1:], strict=True) if b - a > 1 for link in links(table.slice(a, b - a))]
            yield pa.RecordBatch.from_arrays([pa.array([link[k] for link in found], pa.int64()) for k in (0, 1)], names=["x", "y"])
        release()

    return run


def _by_list(rows: DataFrame, code: str) -> DataFrame:
    return rows.select(*LISTED, "rep", "comp", "n_shingles", F.col(code).alias("code")).repartition(*LISTED).sortWithinPartitions(*LISTED)


def _triangle(side: str, place: str) -> str:
    """SQL of the cells of a triangle of ``side`` rows that the class in ``place`` is on."""
    return f"transform(sequence(0, {side} - 1), o -> struct(least(o, {place}) as i, greatest(o, {place}) as j))"


@written("neardup")
def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80, sample: int = 4096, set_bytes: int = SET_BYTES) -> DataFrame:
    """One row per row: doc_id, n_shingles, class_id, component_id, kept.

    ``sample`` classes tell which coordinate values are frequent; that order is an aid to speed and any order
    gives the same links.
    """
    ship(docs.sparkSession)
    match = Match.at(percent)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    signed = keep(texts.mapInArrow(_signatures(width), "doc_id long, n_shingles long, h1 long, h2 long, sig binary, sketch binary"), "signatures")
    # copies are classes of their own; what has none is not joined with anything
    sets = signed.filter("n_shingles > 0 and doc_id is not null").groupBy("h1", "h2", "n_shingles").agg(F.min("doc_id").alias("class_id"), F.count(F.lit(1)).alias("copies"))
    equal = keep(sets.filter("copies > 1").drop("copies"), "equal")
    own = F.when(F.col("n_shingles") > 0, F.coalesce("class_id", "doc_id"))
    met = signed.join(small_or_shuffled(equal, 1_000_000), ["h1", "h2", "n_shingles"], "left").withColumn("class_id", own)
    filed = keep(met.select("doc_id", "n_shingles", "class_id", *(F.when(F.col("doc_id") == F.col("class_id"), F.col(c)).alias(c) for c in ("sig", "sketch"))), "classes")
    classes = filed.filter("sig is not null").select(F.col("doc_id").alias("rep"), "n_shingles", "sig")
    sketches = filed.filter("sig is not null").select(F.col("doc_id").alias("rep"), "n_shingles", "sketch")

    seen = classes.orderBy(F.xxhash64("rep")).limit(sample).select("sig").collect()
    values, many = np.unique(_keys(_matrix([bytes(r[0]) for r in seen])).reshape(-1), return_counts=True) if seen else (np.zeros(0, np.uint64), np.zeros(0, np.int64))
    order = values[many > 2], many[many > 2]
    posted = keep(classes.mapInArrow(_postings(match.prefix, *order), "key long, rep long"), "postings")
    lists = keep(posted.groupBy("key").agg(F.min("rep").alias("lead"), F.max("rep").alias("last"), F.count(F.lit(1)).alias("n")).filter("lead < last").drop("last"), "lists")
    members = keep(posted.join(small_or_shuffled(lists, 2_000_000), "key"), "members")

    def confirmed(pairs: DataFrame) -> DataFrame:
        # sketches travel with the pairs first, whole signatures with the few that are left
        low = lambda c: sketches.select(F.col("rep").alias(c), F.col("sketch").alias(f"sketch_{c}"), F.col("n_shingles").alias(f"n_{c}"))
        sized = pairs.join(low("x"), "x").join(low("y"), "y").filter(F.least("n_x", "n_y") * 100 >= F.greatest("n_x", "n_y") * percent)
        alike = keep(sized.select("x", "y", "sketch_x", "sketch_y").mapInArrow(_alike(match.sketch), "x long, y long"), "alike")
        known = signatures(alike.select(F.col("x").alias("rep")).unionByName(alike.select(F.col("y").alias("rep"))).distinct())
        side = lambda c: known.select(F.col("rep").alias(c), F.col("sig").alias(f"sig_{c}"))
        passed = keep(alike.join(side("x"), "x").join(side("y"), "y").select("x", "y", "sig_x", "sig_y").mapInArrow(_agree(match.agree), "x long, y long"), "agreeing")
        sets = full_sets(passed.select(F.col("x").alias("rep")).unionByName(passed.select(F.col("y").alias("rep"))).distinct())
        leads = small_or_shuffled(keep(passed.select(F.col("y").alias("rep")).distinct(), "leads"), 2_000_000)
        lead_sets = sets.join(leads, "rep", "left_semi").select(F.col("rep").alias("y"), F.col("body").alias("body_y"))
        both = sets.select(F.col("rep").alias("x"), F.col("body").alias("body_x")).join(small_or_shuffled(passed, 2_000_000), "x").join(lead_sets, "y")
        return keep(both.select("x", "y", "body_x", "body_y").mapInArrow(_confirm(percent), "x long, y long"), "links")

    def signatures(wanted: DataFrame) -> DataFrame:
        return classes.join(small_or_shuffled(keep(wanted, "wanted"), 2_000_000), "rep", "left_semi")

    def full_sets(wanted: DataFrame) -> DataFrame:
        few = small_or_shuffled(keep(wanted.select(F.col("rep").alias("doc_id")), "wanted"), 2_000_000)
        return keep(texts.join(few, "doc_id", "left_semi").mapInArrow(_sets(width), "rep long, body binary"), "sets")

    links = confirmed(members.filter("rep <> lead").select(F.col("rep").alias("x"), F.col("lead").alias("y")).distinct())
    parts = keep(connected_components(links).withColumnRenamed("node", "rep").withColumnRenamed("component", "comp"), "parts")
    placed = keep(members.join(parts, "rep", "left").select("key", "rep", "n", F.coalesce("comp", "rep").alias("comp")), "placed")
    mixed = placed.groupBy("key").agg(F.min("comp").alias("a"), F.max("comp").alias("b")).filter("a < b").select("key")
    side, alone = f"cast(ceil(n / {CELL // 2}) as int)", "array(struct(0 as i, 0 as j))"
    cells = F.expr(f"if(n <= {CELL}, {alone}, {_triangle(side, f'cast(pmod(xxhash64(rep), {side}) as int)')})")
    open_ = placed.join(mixed, "key", "left_semi").select("key", "rep", "comp", F.inline(cells))
    found = "key long, i int, j int, rep long, comp long"
    rough = keep(_by_list(open_.join(sketches, "rep"), "sketch").mapInArrow(_suspects(match, None), found), "rough")
    suspects = keep(_by_list(rough.join(signatures(rough.select("rep").distinct()), "rep"), "sig").mapInArrow(_suspects(match, order), found), "suspects")
    if suspects.limit(1).count():
        sets = full_sets(suspects.select("rep").distinct())
        weight = suspects.join(classes.select("rep", "n_shingles"), "rep").groupBy(*LISTED).agg((F.sum("n_shingles") * 8).alias("held")).filter(F.col("held") > set_bytes)
        heavy = keep(weight.select(*LISTED, F.ceil(F.col("held") * 2 / set_bytes).cast("int").alias("side")), "heavy")
        cut = F.expr(f"if(side is null, {alone}, {_triangle('side', 'cast(pmod(xxhash64(rep, 5), side) as int)')})")
        parted = suspects.join(small_or_shuffled(heavy, 2_000_000), [*LISTED], "left").select(*LISTED, "rep", "comp", F.inline(cut).alias("p", "q"))
        dressed = parted.join(sets, "rep").select(*PARTED, "rep", "comp", "body").repartition(*PARTED).sortWithinPartitions(*PARTED)
        more = dressed.mapInArrow(_settle(match, *order), "x long, y long")
        links = keep(links.unionByName(more), "all-links")
        parts = keep(connected_components(links).withColumnRenamed("node", "rep").withColumnRenamed("component", "comp"), "parts")

    whole = filed.select("doc_id", "n_shingles", "class_id").join(parts, F.col("class_id") == F.col("rep"), "left")
    component = F.coalesce("comp", "class_id", "doc_id")
    return whole.select("doc_id", "n_shingles", F.coalesce("class_id", "doc_id").alias("class_id"), component.alias("component_id"), F.coalesce(component == F.col("doc_id"), F.lit(False)).alias("kept"))


def drop_near_duplicates(docs: DataFrame, **options) -> DataFrame:
    """One document of each component, that with the smallest doc_id, with all its columns."""
    gone = keep(near_duplicates(docs, **options).filter("not kept").select("doc_id"), "gone")
    return docs.join(small_or_shuffled(gone, 2_000_000), "doc_id", "left_anti").select(*docs.columns)

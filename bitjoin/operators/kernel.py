"""Near strings inside one group of a shuffle, in numpy: cells of grids, buckets of pieces, blocks of products.

What a group gets is fixed by its method; how a task finds the near ones among them is decided here by cost: every
pair, or the pairs that agree on some of the parts of the bits that may differ, each taken at the first such choice.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa

#: Seconds of a distance test, of a tile and of a string sorted by a key, as measured on one core.
TEST, TILE, ROW = 2.5e-9, 4e-5, 1.5e-7
#: Seconds of a flip that is looked up, flips that are looked up at once, and widest strings with a table of them all.
LOOK, LOOKS, TABLE = 4e-9, 1 << 21, 26
#: Sides of a tile, and pairs that are handed on at once.
TALL, WIDE, FLUSH = 512, 2048, 1 << 20
#: Sides of the rows that a group gets: of the left set, of the right set, of one set with itself.
LEFT, RIGHT, BOTH = 0, 1, 2
PAIRS = "x long, y long, dist int"


def near_pairs(left: np.ndarray, right: np.ndarray | None, places: list[int], d: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Batches of (u, v) within d, u of ``left`` and v of ``right``, or u < v of ``left`` alone.

    Strings may differ at the given bit places only.
    """
    one = right is None
    right = left if one else right
    if not len(left) or not len(right):
        return
    kind = np.uint32 if max(left.max(), right.max()) < 1 << 32 else np.uint64
    left, right = left.astype(kind), right.astype(kind)
    parts = _parts(len(left), len(right), len(places), d)
    cut = [sum(1 << places[k] for k in range(len(places) * i // parts, len(places) * (i + 1) // parts)) for i in range(parts)] if parts else []
    chosen = list(combinations(range(parts), parts - d)) if parts else [()]
    # the first choice of parts that are all alike, by the parts in which two strings differ
    first = np.array([next((n for n, c in enumerate(chosen) if not any(t >> i & 1 for i in c)), -1) for t in range(1 << parts)], np.int16)
    held: list[tuple[np.ndarray, np.ndarray]] = []
    count = 0
    for number, choice in enumerate(chosen):
        key = kind(sum(cut[i] for i in choice))
        a, b = _sorted(left, key), None if one else _sorted(right, key)
        for u, v, tri in _buckets(a, b, key):
            for p, q in _tiles(u, v, d, tri):
                held.append((p, q))
                count += len(p)
                if count >= FLUSH:
                    yield _firsts(held, cut, first, number)
                    held, count = [], 0
        if held:
            yield _firsts(held, cut, first, number)
            held, count = [], 0


def _parts(nl: int, nr: int, bits: int, d: int) -> int:
    """The parts of the least predicted time, 0 to compare every pair."""
    return _least(nl, nr, bits, d)[1]


def _least(nl: int, nr: int, bits: int, d: int) -> tuple[float, int]:
    """The least predicted time and its parts."""
    best = nl * nr * TEST, 0
    for parts in range(d + 1, min(bits, d + 6) + 1):
        width = bits * (parts - d) / parts
        best = min(best, (comb(parts, d) * (nl * nr / 2**width * TEST + min(2**width, nl, nr) * TILE + (nl + nr) * ROW), parts))
    return best


def _sorted(rows: np.ndarray, key) -> np.ndarray:
    if not key:
        return np.sort(rows)
    return rows[np.lexsort((rows, rows & key))]


def _edges(rows: np.ndarray, key) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    keys = rows & key
    starts = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
    return keys[starts], starts, np.r_[starts[1:], len(rows)]


def _buckets(a: np.ndarray, b: np.ndarray | None, key) -> Iterator[tuple[np.ndarray, np.ndarray, bool]]:
    ka, sa, ea = _edges(a, key)
    if b is None:
        for i in np.flatnonzero(ea - sa > 1):
            rows = a[sa[i] : ea[i]]
            yield rows, rows, True
        return
    kb, sb, eb = _edges(b, key)
    _, at, bt = np.intersect1d(ka, kb, assume_unique=True, return_indices=True)
    for i, j in zip(at, bt, strict=True):
        yield a[sa[i] : ea[i]], b[sb[j] : eb[j]], False


def _tiles(u: np.ndarray, v: np.ndarray, d: int, tri: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    tall = min(TALL, max(64, len(u) // 4)) if tri else TALL
    for i in range(0, len(u), tall):
        rows = u[i : i + tall]
        for j in range(i if tri else 0, len(v), WIDE):
            columns = v[j : j + WIDE]
            hit = np.flatnonzero(np.bitwise_count(rows[:, None] ^ columns[None, :]) <= d)
            if len(hit):
                p, q = np.divmod(hit, len(columns))
                p, q = rows[p], columns[q]
                if tri:
                    up = p < q
                    p, q = p[up], q[up]
                yield p, q


def _firsts(held: list, cut: list[int], first: np.ndarray, number: int) -> tuple[np.ndarray, np.ndarray]:
    u, v = (np.concatenate(c) for c in zip(*held, strict=True))
    if number:
        apart = u ^ v
        touched = np.zeros(len(u), np.int16)
        for i, mask in enumerate(cut):
            touched |= ((apart & u.dtype.type(mask)) != 0).astype(np.int16) << i
        own = first[touched] == number
        u, v = u[own], v[own]
    return u.astype(np.int64), v.astype(np.int64)


def _read(batches: Iterator[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray]:
    got = [(b.column("side").to_numpy(), b.column("s").to_numpy()) for b in batches]
    return np.concatenate([g[0] for g in got]), np.concatenate([g[1] for g in got])


def _found(side: np.ndarray, s: np.ndarray, places: list[int], d: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    if side[0] == BOTH:
        yield from near_pairs(s, None, places, d)
    else:
        yield from near_pairs(s[side == LEFT], s[side == RIGHT], places, d)


def _batch(u: np.ndarray, v: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(u), pa.array(v), pa.array(np.bitwise_count(u ^ v).astype(np.int32))], ["x", "y", "dist"])


def compare(bits: int, d: int, masks: list[int] = (), ordered: bool = False) -> Callable:
    """Function of a group (i, ..., side, s): its near pairs as (x, y, dist), x < y unless ``ordered``.

    With masks, the strings of group i agree on mask i, and a pair is kept where no mask before i is alike.
    """

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        side, s = _read(batches)
        i = key[0].as_py() if masks else 0
        places = [b for b in range(bits) if not masks or not masks[i] >> b & 1]
        for u, v in _found(side, s, places, d):
            for mask in masks[:i] if masks else ():
                own = ((u ^ v) & mask) != 0
                u, v = u[own], v[own]
            yield _batch(u, v) if ordered else _batch(np.minimum(u, v), np.maximum(u, v))

    return run


def compare_all(bits: int, d: int, raw: bool) -> Callable:
    """Function of a cell (i, j) of an unpruned grid: every pair of the strings that it got, those with equal hashes too.

    Such pairs are found in every cell of their row; unless ``raw``, cell (i, i) alone hands them on.
    """

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        side, s = _read(batches)
        places, lone = list(range(bits)), side[0] == BOTH
        groups = [s] if lone else [s[side == LEFT], s[side == RIGHT]]
        for rows in groups:
            for u, v in near_pairs(rows, None, places, d):
                if raw or lone:
                    yield _batch(u, v)
        if not lone:
            for u, v in near_pairs(*groups, places, d):
                yield _batch(np.minimum(u, v), np.maximum(u, v))

    return run


def compare_blocks(bits: int, d: int) -> Callable:
    """Function of pairs of blocks (i, l, j, r): the near pairs between the two, or inside one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in range(batch.num_rows):
                l, r = (batch.column(c)[row].values.to_numpy() for c in ("l", "r"))  # noqa: E741
                lone = batch.column("i")[row].as_py() == batch.column("j")[row].as_py()
                for u, v in near_pairs(l, None if lone else r, list(range(bits)), d):
                    yield _batch(np.minimum(u, v), np.maximum(u, v))

    return run


def last_near(bits: int, d: int, masks: list[int]) -> Callable:
    """Function of a group (i, ..., side, s, at, id): for each row the greatest (at, id) of a near one that comes before it."""

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = pa.Table.from_batches(list(batches))
        side, s, at, own = (got.column(c).to_numpy() for c in ("side", "s", "at", "id"))
        order = np.lexsort((own, at))
        side, s, at, own = side[order], s[order], at[order], own[order]
        by = np.argsort(s)
        line = s[by]
        best = np.full(len(s), -1)
        places = [b for b in range(bits) if not masks[key[0].as_py()] >> b & 1]
        for u, v in _found(side, s, places, d):
            p, q = by[np.searchsorted(line, u)], by[np.searchsorted(line, v)]
            np.maximum.at(best, np.maximum(p, q), np.minimum(p, q))
        hit = np.flatnonzero(best >= 0)
        yield pa.RecordBatch.from_arrays([pa.array(own[hit]), pa.array(at[best[hit]]), pa.array(own[best[hit]])], ["id", "at", "last"])

    return run


#: Memberships of strings in anchors that are found at once.
MEMBERS = 1 << 22


def _chunks(batches: Iterator[pa.RecordBatch], rows: int) -> Iterator[np.ndarray]:
    held, count = [], 0
    for batch in batches:
        held.append(batch.column("s").to_numpy())
        count += len(held[-1])
        if count >= rows:
            yield from _cut(np.concatenate(held), rows)
            held, count = [], 0
    if count:
        yield from _cut(np.concatenate(held), rows)


def _cut(s: np.ndarray, rows: int) -> Iterator[np.ndarray]:
    for at in range(0, len(s), rows):
        yield s[at : at + rows]


def probed(s: np.ndarray, has: np.ndarray, masks: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Batches of (u, v), u of ``s`` and v one of its flips by a mask that the table has."""
    s, masks = s.astype(np.uint32), masks.astype(np.uint32)
    rows = max(1, LOOKS // len(masks))
    for at in range(0, len(s), rows):
        keys = s[at : at + rows, None] ^ masks[None, :]
        hit = np.flatnonzero(has[keys])
        yield s[at + hit // len(masks)].astype(np.int64), keys.ravel()[hit].astype(np.int64)


def _table(values: np.ndarray, bits: int) -> np.ndarray:
    has = np.zeros(1 << bits, bool)
    has[values] = True
    return has


def memberships(anchors, bits: int, d: int, rows: int, groups: int, inside, masks: np.ndarray | None = None) -> Callable:
    """Function of strings: rows (g, s, at) of records of a string under every anchor within 2d of it, by its place in ``anchors.value``.

    Its home is the first anchor within d; it is covered if it has one: the two low bits of ``at``, the others are the
    anchor.  Records of the anchors of a group share a row; ``inside`` counts them.  With the masks of all flips of at most 2d
    bits, strings of at most ``TABLE`` bits look their anchors up where that is predicted to take less time.
    """

    kind = "<u4" if bits <= 32 else "<i8"

    def made(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[bytes]]]:
        by = np.argsort(anchors.value, kind="stable")
        values, starts, counts = np.unique(anchors.value[by], return_index=True, return_counts=True)
        lone, has, place = len(values) == len(by), None, None
        for s in _chunks(batches, rows):
            order = np.argsort(s)
            line, own, theirs, far = s[order], [], [], []
            distinct = np.unique(line)
            if masks is not None and bits <= TABLE and len(distinct) * len(masks) * LOOK < _least(len(distinct), len(values), bits, 2 * d)[0]:
                if has is None:
                    has, place = _table(values, bits), np.zeros(1 << bits, np.int32)
                    place[values] = np.arange(len(values))
                found = probed(distinct, has, masks)
            else:
                found = near_pairs(distinct, values, list(range(bits)), 2 * d)
            for u, v in found:
                own.append(np.searchsorted(distinct, u))
                theirs.append(np.searchsorted(values, v) if place is None else place[v])
                far.append(np.bitwise_count(u ^ v) <= d)
            if not own:
                continue
            own, theirs, far = np.concatenate(own), np.concatenate(theirs), np.concatenate(far)
            if lone:
                at = by[theirs]
            else:  # anchors that were drawn twice
                times = counts[theirs]
                at = by[np.repeat(starts[theirs], times) + np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)]
                own, far = np.repeat(own, times), np.repeat(far, times)
            home = np.full(len(distinct), len(by))
            np.minimum.at(home, own[far], at[far])
            g = at % groups
            order = np.argsort(g.astype(np.uint16) if groups <= 1 << 16 else g, kind="stable")
            at, own, g = at[order], own[order], g[order]
            records = (at << 2 | (at == home[own]) << 1 | (home < len(by))[own]).astype("<i4")
            theirs = distinct[own].astype(kind)
            edges = np.r_[np.flatnonzero(np.r_[True, g[1:] != g[:-1]]), len(g)]
            inside.add(len(g) - len(edges) + 1)
            for first, end in zip(edges[:-1], edges[1:], strict=True):
                yield int(g[first]), [theirs[first:end].tobytes(), records[first:end].tobytes()]

    return lambda batches: _rows(made(batches), ["s", "at"])


def uncovered(anchors, bits: int, d: int) -> Callable:
    """Function of strings: those that no anchor is within d of."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        values = np.unique(anchors.value)
        for s in _chunks(batches, 1 << 16):
            near = [np.unique(u) for u, _ in near_pairs(s, values, list(range(bits)), d)]
            yield pa.RecordBatch.from_arrays([pa.array(s[~np.isin(s, np.concatenate(near))] if near else s)], ["s"])

    return run


def at_lookups(anchors, members, bits: int, d: int, masks: np.ndarray, tally: bool) -> Callable:
    """Function of places of anchors: pairs of a string that is at home there and a larger one within 2d of the anchor.

    Both are looked up in ``members.value``, the set as a bitmap.  With ``tally`` a row of counts, (found, wrong), takes the
    place of the pairs: a string has one home, so its pairs are found in one place; each is tested again.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        values, near = anchors.value.astype(np.uint32), masks.astype(np.uint32)
        has = np.unpackbits(members.value, bitorder="little")[: 1 << bits].astype(bool)
        home = np.full(1 << bits, len(values), np.int32)
        step = max(1, LOOKS // len(near))
        for end in range(len(values), 0, -step):  # the lowest anchor is written last
            ids = np.arange(end - 1, max(0, end - step) - 1, -1, dtype=np.int32)
            home[(values[ids][:, None] ^ near[None, :]).ravel()] = np.repeat(ids, len(near))
        step = max(1, LOOKS // len(near) // 32)
        for batch in batches:
            places = batch.column("id").to_numpy()
            for first in range(0, len(places), step):
                ids = places[first : first + step]
                keys = values[ids][:, None] ^ near[None, :]
                row, column = np.nonzero(has[keys] & (home[keys] == ids[:, None]))
                x, a = keys[row, column][:, None], values[ids[row]][:, None]
                y = x ^ near[None, :]
                hit = np.flatnonzero((y > x) & has[y] & (np.bitwise_count(y ^ a) <= 2 * d))
                x, y = x[hit // len(near), 0].astype(np.int64), y.ravel()[hit].astype(np.int64)
                if tally:
                    right = int(np.count_nonzero((x < y) & (np.bitwise_count(x ^ y) <= d) & has[x] & has[y]))
                    yield pa.RecordBatch.from_pydict({"found": [right], "wrong": [len(x) - right]})
                else:
                    yield _batch(x, y)

    return run


def at_middles(bits: int, d: int, near: list[np.ndarray]) -> Callable:
    """Function of a group (g) of home strings that are alike above ``low`` bits: pairs of strings equally far from one.

    ``near`` holds the flips of r bits by r.  A pair comes from the home on half its lowest differing bits alone.
    """

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = pa.Table.from_batches(list(batches))
        g, low = key[0].as_py(), got.column("low")[0].as_py()
        has = _table(got.column("s").to_numpy(), bits)
        homes = (g << low) | np.arange(1 << low, dtype=np.int64)
        clear = [homes[homes >> b & 1 == 0] for b in range(bits)]
        held, count = [], 0
        for r in range(1, d // 2 + 1):
            for a in near[r]:
                for b in near[r][near[r] & -near[r] > a]:  # y flips the higher half: it is the larger where its highest flip sets a bit
                    h = clear[int(b).bit_length() - 1]
                    x, y = h ^ a, h ^ b
                    both = has[x] & has[y]
                    if not both.all():
                        x, y = x[both], y[both]
                    held.append((x, y))
                    count += len(x)
                    if count >= FLUSH:
                        yield _batch(*(np.concatenate(c) for c in zip(*held, strict=True)))
                        held, count = [], 0
        if held:
            yield _batch(*(np.concatenate(c) for c in zip(*held, strict=True)))

    return run


#: Records of balls that share a row, about, and bytes of rows that are handed on at once.
ROW_RECORDS, ROW_BYTES = 1 << 18, 8 << 20
RECORDS = "g long, s binary, at binary"


def _rows(made: Iterator[tuple[int, list[bytes]]], names: list[str]) -> Iterator[pa.RecordBatch]:
    """Packed rows (g, columns of bytes) in batches."""
    held, size = [], 0
    for g, columns in made:
        held.append((g, *columns))
        size += sum(map(len, columns))
        if size >= ROW_BYTES:
            yield _packed_rows(held, names)
            held, size = [], 0
    if held:
        yield _packed_rows(held, names)


def _packed_rows(held: list[tuple], names: list[str]) -> pa.RecordBatch:
    first, *rest = zip(*held, strict=True)
    return pa.RecordBatch.from_arrays([pa.array(first, pa.int64()), *(pa.array(c, pa.binary()) for c in rest)], ["g", *names])


def send_balls(bits: int, low: int, masks: np.ndarray, one_sided: bool, inside) -> Callable:
    """Function of strings: rows (g, s, at) of records (key, s) to the flips of strings by the masks, by the high bits g of their keys.

    Strings ``s`` of alike high bits share a row and its masks: ``at`` holds the ``low`` bits of the keys, two bytes a
    record, string by string.  One-sided leaves out keys above their strings.  ``inside`` counts the records.
    """
    order = np.lexsort((masks, masks >> low))
    masks = masks[order]
    kinds: list[tuple[int, int, np.ndarray]] = []  # high flips, the bit that a string needs to be above its keys, low flips
    for high in np.unique(masks >> low).tolist():
        own = masks[masks >> low == high] & ((1 << low) - 1)
        if not one_sided:
            kinds.append((high, -1, own))
        elif high:
            kinds.append((high, low + high.bit_length() - 1, own))
        else:
            top = np.array([int(m).bit_length() - 1 for m in own])
            kinds.extend((0, int(t), own[top == t]) for t in np.unique(top))
    kinds = [(high, bit, own.astype("<u2")) for high, bit, own in kinds]

    def made(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[bytes]]]:
        for s in _chunks(batches, 1 << 16):
            s = np.sort(s)
            edges = np.r_[np.flatnonzero(np.r_[True, s[1:] >> low != s[:-1] >> low]), len(s)]
            for first, end in zip(edges[:-1], edges[1:], strict=True):
                alike, g = s[first:end], int(s[first] >> low)
                for high, bit, flips in kinds:
                    if bit >= low and not g >> (bit - low) & 1:
                        continue
                    own = alike[alike >> bit & 1 == 1] if 0 <= bit < low else alike
                    step = max(1, ROW_RECORDS // len(flips))
                    for at in range(0, len(own), step):
                        part = own[at : at + step]
                        keys = (part & ((1 << low) - 1)).astype("<u2")[:, None] ^ flips[None, :]
                        inside.add(keys.size - 1)
                        yield g ^ high, [part.astype("<i8").tobytes(), keys.tobytes()]

    return lambda batches: _rows(made(batches), ["s", "at"])


def _records(batches: Iterator[pa.RecordBatch]) -> list[tuple[np.ndarray, np.ndarray]]:
    """The strings and keys of packed rows, a key a column."""
    out = []
    for batch in batches:
        strings, at = batch.column("s"), batch.column("at")
        for i in range(batch.num_rows):
            s = np.frombuffer(strings[i].as_buffer(), "<i8")
            out.append((s, np.frombuffer(at[i].as_buffer(), "<u2").reshape(len(s), -1)))
    return out


def _flushed(found: Iterator[tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
    held, count = [], 0
    for x, y in found:
        held.append((x, y))
        count += len(x)
        if count >= FLUSH:
            yield _batch(*(np.concatenate(c) for c in zip(*held, strict=True)))
            held, count = [], 0
    if count:
        yield _batch(*(np.concatenate(c) for c in zip(*held, strict=True)))


def at_balls(low: int) -> Callable:
    """Function of a group (g) of records of one-sided balls: a home string that sent itself a record pairs with all others that it got."""

    def found(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        g, held = key[0].as_py(), _records(batches)
        has = np.zeros(1 << low, bool)
        for s, _ in held:
            has[s[s >> low == g] & ((1 << low) - 1)] = True
        for s, at in held:
            hit = np.flatnonzero(has[at])
            x, y = at.ravel()[hit].astype(np.int64) | g << low, s[hit // at.shape[1]]
            yield (x, y) if s[0] >> low != g else (x[x < y], y[x < y])

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from _flushed(found(key, batches))

    return run


def at_half_balls(bits: int, low: int, d: int) -> Callable:
    """Function of a group (g) of records of balls of radius ceil(d/2): pairs that meet at the home on half their lowest differing bits.

    The first of such a pair flips the half of the differing bits to its home, and the second, which the home got too,
    the others, all above.
    """

    def above(a: int) -> np.ndarray:
        top, weight = a.bit_length(), a.bit_count()
        made = [sum(1 << p for p in c) << top for k in (weight, weight + 1) if 0 < k <= d - weight for c in combinations(range(bits - top), k)]
        return np.array(made, np.uint32)

    def found(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        g, held, others = key[0].as_py(), _records(batches), {}
        has = np.zeros(1 << bits, bool)
        alike: dict[int, list[int]] = {}  # rows of the same high bits have the same flips
        for i, (s, _) in enumerate(held):
            has[s] = True
            alike.setdefault(int(s[0] >> low), []).append(i)
        for rows in alike.values():
            flips = (held[rows[0]][1][0].astype(np.int64) | g << low) ^ held[rows[0]][0][0]
            s = np.concatenate([held[i][0] for i in rows])
            for column in np.flatnonzero(np.bitwise_count(flips) <= d // 2):
                a = int(flips[column])
                if (a.bit_length(), a.bit_count()) not in others:
                    others[a.bit_length(), a.bit_count()] = above(a)
                b = others[a.bit_length(), a.bit_count()]
                step = max(1, LOOKS // max(1, len(b)))
                for first in range(0, len(s) if len(b) else 0, step):
                    x = s[first : first + step]
                    y = (x ^ a).astype(np.uint32)[:, None] ^ b[None, :]
                    hit = np.flatnonzero(has[y])
                    x, y = x[hit // len(b)], y.ravel()[hit].astype(np.int64)
                    yield x[x < y], y[x < y]

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from _flushed(found(key, batches))

    return run


def _by_anchor(batches: Iterator[pa.RecordBatch], bits: int) -> Iterator[tuple[int, list[np.ndarray]]]:
    kind, s, at = "<u4" if bits <= 32 else "<i8", [], []
    for batch in batches:
        s.extend(np.frombuffer(v.as_buffer(), kind) for v in batch.column("s"))
        at.extend(np.frombuffer(v.as_buffer(), "<i4") for v in batch.column("at"))
    s, at = np.concatenate(s).astype(np.int64), np.concatenate(at)
    order = np.argsort(at >> 2, kind="stable")
    s, at = s[order], at[order]
    a, rest = at >> 2, [s, at & 2 != 0, at & 1 != 0]
    edges = np.r_[np.flatnonzero(np.r_[True, a[1:] != a[:-1]]), len(a)]
    for first, end in zip(edges[:-1], edges[1:], strict=True):
        yield int(a[first]), [c[first:end] for c in rest]


def at_homes(bits: int, d: int) -> Callable:
    """Function of a group of anchors: pairs of a string that is at home and a larger one."""

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, count = [], 0
        for _, (s, home, _) in _by_anchor(batches, bits):
            if home.any():
                s = s.astype(np.uint32 if bits <= 32 else np.uint64)
                for u, v in _tiles(s[home], s, d, False):
                    up = u < v
                    held.append((u[up], v[up]))
                    count += len(u)
            if count >= FLUSH:
                yield _batch(*(np.concatenate(c).astype(np.int64) for c in zip(*held, strict=True)))
                held, count = [], 0
        if held:
            yield _batch(*(np.concatenate(c).astype(np.int64) for c in zip(*held, strict=True)))

    return run


def at_anchors(anchors, bits: int, d: int, covered_only: bool) -> Callable:
    """Function of a group of anchors: every pair of strings of an anchor, dropped where an anchor before it has both.

    ``covered_only`` leaves out pairs whose smaller string has no anchor within d.
    """

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for a, (s, _, covered) in _by_anchor(batches, bits):
            order = np.argsort(s)
            s, covered = s[order], covered[order]
            words = _before(anchors.value, a, s, bits, d)
            for u, v in near_pairs(s, None, list(range(bits)), d):
                p, q = np.searchsorted(s, u), np.searchsorted(s, v)
                if covered_only:
                    own = covered[p]
                    p, q = p[own], q[own]
                for word in words:
                    fresh = (word[p] & word[q]) == 0
                    p, q = p[fresh], q[fresh]
                yield _batch(s[p], s[q])

    return run


def _before(anchors: np.ndarray, a: int, s: np.ndarray, bits: int, d: int) -> np.ndarray:
    """Words of 64 bits by string: the anchors before a that have it, those that are near a, which have most, first."""
    kind = np.uint32 if bits <= 32 else np.uint64
    low, own = anchors[:a].astype(kind), kind(anchors[a])
    far = np.bitwise_count(low ^ own)
    low = low[np.argsort(far, kind="stable")][: np.count_nonzero(far <= 4 * d)]
    words = np.empty((-(-len(low) // 64), len(s)), np.uint64)
    s = s.astype(kind)
    for w in range(len(words)):
        has = np.bitwise_count(s[:, None] ^ low[None, 64 * w : 64 * w + 64]) <= 2 * d
        packed = np.zeros((len(s), 8), np.uint8)
        packed[:, : -(-has.shape[1] // 8)] = np.packbits(has, axis=1)
        words[w] = packed.view(np.uint64)[:, 0]
    return words


#: Bits of the smaller string that a packed row holds; the others, with the flips, are its key.
LOW = 15
PACKED = "m long, c long, at binary"


def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs (x, y) as rows of two bytes a pair: flips m, high bits c of x, low bits of all such x."""
    for batch in batches:
        x, y = batch.column("x").to_numpy(), batch.column("y").to_numpy()
        if not len(x):
            continue
        order = np.lexsort((x, x ^ y))
        x, m = x[order], (x ^ y)[order]
        c = x >> LOW
        starts = np.flatnonzero(np.r_[True, (m[1:] != m[:-1]) | (c[1:] != c[:-1])])
        low = (x & ((1 << LOW) - 1)).astype("<u2").tobytes()
        ends = np.r_[starts, len(x)].astype(np.int64) * 2
        at = pa.Array.from_buffers(pa.binary(), len(starts), [None, pa.py_buffer(ends.astype(np.int32).tobytes()), pa.py_buffer(low)])
        yield pa.RecordBatch.from_arrays([pa.array(m[starts]), pa.array(c[starts]), at], ["m", "c", "at"])


def _seen(batches: Iterator[pa.RecordBatch]) -> np.ndarray:
    seen = np.zeros(1 << LOW, np.int64)
    for batch in batches:
        seen += np.bincount(np.frombuffer(b"".join(batch.column("at").to_pylist()), "<u2"), minlength=1 << LOW)
    return seen


def totals(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A group of packed rows as one row: (produced, distinct_pairs)."""
    seen = _seen(batches)
    yield pa.RecordBatch.from_pydict({"produced": [int(seen.sum())], "distinct_pairs": [int(np.count_nonzero(seen))]})


def unpack(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A group of packed rows as (x, y, copies)."""
    m, c = (k.as_py() for k in key)
    seen = _seen(batches)
    at = np.flatnonzero(seen)
    x = (c << LOW) | at.astype(np.int64)
    yield pa.RecordBatch.from_arrays([pa.array(x), pa.array(x ^ m), pa.array(seen[at])], ["x", "y", "copies"])

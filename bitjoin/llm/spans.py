"""Whole-column byte work for Arrow batches: word and line spans, and hashes of any span in constant time."""

from __future__ import annotations

import ctypes
import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_C1, _C2 = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53)
_S33 = np.uint64(33)
#: Odd bases of the two span hashes; odd numbers have an inverse modulo 2^64.
_BASES = (0x9E3779B97F4A7C15, 0xD1342543DE82EF95)
_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}

#: The white space of the word contract.
SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
#: A-Z to a-z, all other bytes unchanged.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 0x20


def mix(x: np.ndarray) -> np.ndarray:
    """Finalizer that spreads every input bit over all output bits."""
    x = x ^ (x >> _S33)
    x *= _C1
    x ^= x >> _S33
    x *= _C2
    x ^= x >> _S33
    return x


_BYTES = tuple(mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(k)) for k in (0x5851F42D4C957F2D, 0x14057B7EF767814F))


def _powers(n: int, which: int) -> tuple[np.ndarray, np.ndarray]:
    have = _POWERS.get(which)
    if have is None or len(have[0]) < n:
        size = max(1 << 16, 1 << (n - 1).bit_length())
        out = []
        for base in (_BASES[which], pow(_BASES[which], -1, 1 << 64)):
            steps = np.full(size, base, dtype=np.uint64)
            steps[0] = 1
            out.append(np.cumprod(steps, dtype=np.uint64))
        have = _POWERS[which] = (out[0], out[1])
    return have


class SpanHash:
    """64-bit hashes of spans of a sequence of 64-bit values."""

    def __init__(self, values: np.ndarray, which: int = 0) -> None:
        up, self.down = _powers(len(values) + 1, which)
        self.total = np.zeros(len(values) + 1, dtype=np.uint64)
        np.cumsum(values * up[: len(values)], out=self.total[1:])

    def __call__(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        x = (self.total[stop] - self.total[start]) * self.down[start]
        x += (stop - start).astype(np.uint64) * _C2
        return mix(x)


def span_values(data: np.ndarray, start: np.ndarray, stop: np.ndarray, most: int = 1 << 20) -> np.ndarray:
    """Hashes of ascending spans of bytes, a bounded number of bytes at a time however long a text is.

    They name and group; equality is decided on digests or on the bytes themselves.
    """
    out = np.empty(len(start), np.uint64)
    i = 0
    while i < len(start):
        j = max(i + 1, int(np.searchsorted(stop, start[i] + most, "right")))
        a, b = int(start[i]), int(stop[j - 1])
        out[i:j] = byte_hash(data[a:b])(start[i:j] - a, stop[i:j] - a)
        i = j
    return out


def digests(raw: bytes, start: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """128-bit digests (BLAKE2b) of spans of bytes, as two columns: spans with equal digests are taken as equal."""
    make = hashlib.blake2b
    found = b"".join([make(raw[a:b], digest_size=16).digest() for a, b in zip(start.tolist(), stop.tolist(), strict=True)])
    both = np.frombuffer(found, "<i8").reshape(-1, 2)
    return np.ascontiguousarray(both[:, 0]), np.ascontiguousarray(both[:, 1])


def spaced(data: np.ndarray, offs: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[bytes, np.ndarray, np.ndarray]:
    """All words of all rows with one blank between two, and where each word starts and stops there."""
    raw = data.tobytes()
    size = e - s
    stop = np.cumsum(size + 1) - 1
    return b" ".join(b" ".join([raw[a:b] for a, b in zip(offs[:-1].tolist(), offs[1:].tolist(), strict=True)]).split()), stop - size, stop


def word_numbers(data: np.ndarray, s: np.ndarray, e: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """The same number for equal words of a block and for no others: words are compared, not hashes."""
    text, start, stop = spaced(data, offs, s, e)
    where = np.append(start, stop[-1:] + 1 if len(stop) else [0]).astype(np.int64)
    words = pa.Array.from_buffers(pa.large_binary(), len(s), [None, pa.py_buffer(where), pa.py_buffer(text + b" ")])
    return words.dictionary_encode().indices.to_numpy(zero_copy_only=False)  # each with the blank after it


def byte_hash(data: np.ndarray, which: int = 0) -> SpanHash:
    return SpanHash(_BYTES[which][data], which)


def _c_library():
    """The C library, told once to give arrays of 4 MB and more back as soon as they are freed."""
    try:
        library = ctypes.CDLL(None)
        library.mallopt(_MMAP_THRESHOLD, 4 << 20)
        library.malloc_trim  # noqa: B018
        return library
    except (AttributeError, OSError):  # another C library
        return None


#: Fixed value: the number of the setting in glibc.
_MMAP_THRESHOLD = -3
_C = _c_library()


def release() -> None:
    """Give back what a task has held: Python workers outlive their tasks, and executors count their memory."""
    _POWERS.clear()
    pa.default_memory_pool().release_unused()
    if _C is not None:
        _C.malloc_trim(0)


def blocks(batches, column: str = "text", limit: int = 500_000):
    """Cut Arrow batches into runs of whole rows of about ``limit`` text bytes: (rows, bytes, offsets); null is empty."""
    try:
        for batch in batches:
            texts = batch.column(column)
            if texts.null_count:
                texts = pc.fill_null(texts, "")
            kind = np.int64 if pa.types.is_large_string(texts.type) or pa.types.is_large_binary(texts.type) else np.int32
            _, where, body = texts.buffers()
            n = len(texts)
            if not n:
                continue
            offs = np.frombuffer(where, kind, n + 1, texts.offset * kind().itemsize).astype(np.int64)
            data = np.frombuffer(body, np.uint8) if body is not None else np.zeros(0, np.uint8)
            i = 0
            while i < n:
                j = max(i + 1, int(np.searchsorted(offs, offs[i] + limit, "right")) - 1)
                yield batch.slice(i, j - i), data[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
                i = j
    finally:
        release()


def runs_of(solid: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Maximal runs of True that do not cross rows: starts, stops, and the first run of each row (one more than rows)."""
    start, stop = solid.copy(), solid.copy()
    start[1:] &= ~solid[:-1]
    stop[:-1] &= ~solid[1:]
    full = offs[1:] > offs[:-1]
    head, tail = offs[:-1][full], offs[1:][full] - 1
    start[head] = solid[head]
    stop[tail] = solid[tail]
    s = np.flatnonzero(start)
    return s, np.flatnonzero(stop) + 1, np.searchsorted(s, offs)


def words_of(data: np.ndarray, offs: np.ndarray):
    """Words ``[^\\x20\\x09-\\x0D]+`` of every row."""
    return runs_of(~SPACE[data], offs)


def lines_of(data: np.ndarray, offs: np.ndarray):
    """Lines of every row, cut at \\n; an empty row has one empty line."""
    cuts = np.flatnonzero(data == 10)
    s = np.concatenate([offs[:-1], cuts + 1])
    e = np.concatenate([offs[1:], cuts])
    row = np.concatenate([np.arange(len(offs) - 1), np.searchsorted(offs, cuts, "right") - 1])
    order = np.lexsort((s, row))
    s, row = s[order], row[order]
    # a line ends where the next one of its row starts, less the line feed
    last = np.append(row[1:] != row[:-1], True) if len(row) else np.zeros(0, bool)
    stop = np.append(s[1:] - 1, 0) if len(s) else s
    stop[last] = offs[1:][row[last]]
    return s, stop, np.searchsorted(row, np.arange(len(offs)))


def row_of(first: np.ndarray) -> np.ndarray:
    """Row number of every item, from the first item of each row."""
    return np.repeat(np.arange(len(first) - 1), np.diff(first))


def pack_lists(fields: int, merged: bool = False):
    """Arrow step (doc, tag, list of structs of ints) to (doc, tag, body): the ints as bytes.

    ``merged`` joins (start, many) ranges of a row that touch or overlap.
    """

    def run(batches):
        for batch in batches:
            lists = batch.column("list")
            size = np.diff(np.asarray(lists.offsets)).astype(np.int64)
            flat = lists.flatten()
            values = np.stack([flat.field(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in range(fields)], 1)
            row = np.repeat(np.arange(len(size)), size)
            if merged and len(row):
                order = np.lexsort((values[:, 0], row))
                values, row = values[order], row[order]
                base = row << np.int64(32)
                stop = np.maximum.accumulate(base + values.sum(1))
                first = np.append(True, base[1:] + values[1:, 0] > stop[:-1])
                last = np.append(first[1:], True)
                values = np.stack([values[first, 0], (stop - base)[last] - values[first, 0]], 1)
                size = np.bincount(row[first], minlength=len(size))
            raw, at = values.astype("<i4").tobytes(), np.concatenate([[0], np.cumsum(size)]) * 4 * fields
            bodies = pa.array([raw[a:b] for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column("doc"), batch.column("tag"), bodies], names=["doc", "tag", "body"])

    return run


def unpack_lists(column, fields: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """Row and values of every entry of packed lists; null is an empty list."""
    bodies = [b or b"" for b in column.to_pylist()]
    values = np.frombuffer(b"".join(bodies), "<i4").reshape(-1, fields).astype(np.int64)
    size = np.array([len(b) for b in bodies], np.int64) // (4 * fields)
    return np.repeat(np.arange(len(bodies)), size), [values[:, k] for k in range(fields)]

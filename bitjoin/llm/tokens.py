"""Token-id shards: every document is a zstandard frame of its own under one shared dictionary.

Shard file: magic, frames, index (one record per document), footer (JSON), footer length, magic.  The footer
names the hash of the dictionary, which is stored once beside the shards, so a reader can open any one document
by its index record.  Each task attempt writes files of its own; the manifest lists those of the tasks that
ended, so lost executors leave unlisted files only.

Edge cases: null and empty texts hold the end id alone; a null doc_id is kept as null and comes first; repeated
doc_ids are ordered by text; an empty table gives no shard and no row.
"""

from __future__ import annotations

import hashlib
import json
import os
import re
import uuid
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bitjoin.llm.shared import keep, scratch_path, ship
from bitjoin.llm.spans import blocks, byte_hash

MAGIC = b"TOKSHRD1"
INDEX = np.dtype([("doc_id", "<i8"), ("known", "u1"), ("offset", "<u8"), ("bytes", "<u8"), ("tokens", "<u8")])
#: Signs that always begin a new piece after a letter.
_SIGNS = np.zeros(256, bool)
_SIGNS[list(b",.;:!?#$%&*|")] = True
_GRAPHIC = np.zeros(256, bool)
_GRAPHIC[0x21:0x7F] = True
_LETTER = np.zeros(256, bool)
_LETTER[[*range(0x41, 0x5B), *range(0x61, 0x7B)]] = True


class PieceEncoder:
    """Ids of whole texts through a cache of pieces.

    Texts are cut only where the byte-level splitter cuts in any context: before a blank or line feed that
    follows a visible sign, and before a sign that follows a letter.  A piece's ids then depend on the piece
    alone.  An added token of the vocabulary, such as an end sign spelled out in a text, is a piece of its own, as
    the library takes it out before it splits.  The cache is direct-mapped and bounded; pieces it lacks go to the
    tokenizers library.
    """

    def __init__(self, path: str, slots: int = 1 << 20, pool: int = 1 << 23) -> None:
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        self.model = Tokenizer.from_file(path)
        added = list(self.model.get_added_tokens_decoder().values())
        if any(a.single_word or a.lstrip or a.rstrip for a in added):
            raise ValueError("added tokens that look at their neighbours cannot be cut out")
        names = sorted((a.content.encode() for a in added), key=len, reverse=True)
        self.added = re.compile(b"|".join(map(re.escape, names))) if names else None
        self.chains = not any(b" " in name for name in names)  # else pieces side by side could spell a token
        size = self.model.get_vocab_size()
        self.width = np.zeros(size, np.int64)
        for token, i in self.model.get_vocab().items():
            self.width[i] = len(token)
        self.kind = np.dtype("<u2") if size <= 1 << 16 else np.dtype("<u4")
        self.slots, self.limit = slots, pool
        self.reset()

    def reset(self) -> None:
        self.key = np.zeros(self.slots, np.uint64)
        self.check = np.zeros(self.slots, np.uint32)
        self.at = np.zeros(self.slots, np.int64)
        self.length = np.zeros(self.slots, np.int32)
        self.pool = np.zeros(1 << 16, self.kind)
        self.used = 0

    def _add(self, ids: np.ndarray) -> int:
        while self.used + len(ids) > len(self.pool):
            self.pool = np.concatenate([self.pool, np.zeros_like(self.pool)])
        at = self.used
        self.pool[at : at + len(ids)] = ids
        self.used += len(ids)
        return at

    def cuts(self, data: np.ndarray, offs: np.ndarray) -> np.ndarray:
        cut = np.zeros(len(data) + 1, bool)
        if len(data) > 1:
            before, here = data[:-1], data[1:]
            accented = np.zeros(len(before), bool)
            accented[1:] = (data[:-2] == 0xC3) & (before[1:] >= 0x80) & (before[1:] != 0x97) & (before[1:] != 0xB7)
            cut[1:-1] = (((here == 0x20) | (here == 0x0A)) & (_GRAPHIC[before] | accented)) | (_SIGNS[here] & (_LETTER[before] | accented))
        raw = data.tobytes()
        if self.added and self.added.search(raw):
            for a, b in zip(offs[:-1].tolist(), offs[1:].tolist(), strict=True):
                for found in self.added.finditer(raw, a, b):
                    cut[found.start() + 1 : found.end()] = False
                    cut[[found.start(), found.end()]] = True
        cut[offs] = True
        return np.flatnonzero(cut)

    def encode(self, data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all rows in a line, and the first id of each row (one more than rows)."""
        if self.used > self.limit:
            self.reset()
        cuts = self.cuts(data, offs)
        s, e = cuts[:-1], cuts[1:]
        key, check = byte_hash(data)(s, e), (byte_hash(data, 1)(s, e) >> np.uint64(32)).astype(np.uint32)
        slot = (key & np.uint64(self.slots - 1)).astype(np.int64)
        hit = (self.key[slot] == key) & (self.check[slot] == check) & (self.length[slot] > 0)
        at, n = self.at[slot], self.length[slot].astype(np.int64)
        miss = np.flatnonzero(~hit)
        if len(miss):
            miss = miss[np.argsort(key[miss])]
            fresh = np.append(True, (key[miss[1:]] != key[miss[:-1]]) | (check[miss[1:]] != check[miss[:-1]]))
            lead, back = miss[fresh], np.cumsum(fresh) - 1
            new_at, new_n = self._new(data, s[lead], e[lead])
            at[miss], n[miss] = new_at[back], new_n[back]
            self.key[slot[lead]], self.check[slot[lead]] = key[lead], check[lead]
            self.at[slot[lead]], self.length[slot[lead]] = new_at, new_n
        ends = np.cumsum(n)
        total = int(ends[-1]) if len(ends) else 0
        where = np.arange(total) + np.repeat(at - (ends - n), n)
        first = np.concatenate([[0], ends])[np.searchsorted(s, offs)] if len(s) else np.zeros(len(offs), np.int64)
        return self.pool[where], first

    def _new(self, data: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        raw = data.tobytes()
        last, prior = data[e - 1], data[np.maximum(e - 2, 0)]
        sound = _GRAPHIC[last] | ((prior == 0xC3) & (last >= 0x80) & (last != 0x97) & (last != 0xB7) & (e - s > 1))
        chained = np.flatnonzero((data[s] == 0x20) & sound & self.chains)
        at, n = np.zeros(len(s), np.int64), np.zeros(len(s), np.int64)
        texts, groups = [], []
        for k in range(0, len(chained), 256):
            group = chained[k : k + 256]
            texts.append(b"".join(raw[a:b] for a, b in zip(s[group].tolist(), e[group].tolist(), strict=True)).decode())
            groups.append(group)
        for group, found in zip(groups, self.model.encode_batch_fast(texts, add_special_tokens=False) if texts else [], strict=True):
            ids = np.array(found.ids, self.kind)
            ends = np.searchsorted(np.cumsum(self.width[ids]), np.cumsum(e[group] - s[group])) + 1
            starts = np.concatenate([[0], ends[:-1]])
            at[group], n[group] = self._add(ids) + starts, ends - starts
        alone = np.setdiff1d(np.arange(len(s)), chained)
        for k in range(0, len(alone), 4096):
            part = alone[k : k + 4096]
            found = self.model.encode_batch_fast([raw[a:b].decode() for a, b in zip(s[part].tolist(), e[part].tolist(), strict=True)], add_special_tokens=False)
            for i, one in zip(part, found, strict=True):
                at[i], n[i] = self._add(np.array(one.ids, self.kind)), len(one.ids)
        return at, n


_KEPT: dict[str, PieceEncoder] = {}


def encoder(path: str) -> PieceEncoder:
    """The encoder of this worker process, whose cache serves all its tasks: one vocabulary, about 100 MB at most."""
    if path not in _KEPT:
        _KEPT.clear()
        _KEPT[path] = PieceEncoder(path)
    return _KEPT[path]


def _open(uri: str):
    system, path = pafs.FileSystem.from_uri(uri)
    return system, path


def train_dictionary(docs: DataFrame, vocabulary: str, end_id: int, documents: int = 1500, ids: int = 8192, size: int = 64 << 10) -> bytes:
    """Dictionary over the serialized ids of a sample of about ``documents`` documents, ``ids`` of each at most.

    The bound keeps the training set within 25 MB; the frames are lossless under any dictionary.
    """
    count = docs.count()
    share = docs.select("text") if count <= documents else docs.select("text").sample(documents / count, seed=11)

    def run(batches):
        model = encoder(vocabulary)
        for _, data, offs in blocks(batches):
            found, first = model.encode(data, offs)
            yield pa.RecordBatch.from_pydict({"body": pa.array([np.append(found[a : min(b, a + ids)], found.dtype.type(end_id)).tobytes() for a, b in zip(first[:-1], first[1:], strict=True)], pa.binary())})

    samples = [bytes(r[0]) for r in share.mapInArrow(run, "body binary").limit(2 * documents).collect()]
    try:
        return zstandard.train_dictionary(size, samples).as_bytes()
    except zstandard.ZstdError:  # too few samples
        return b""


class _Shard:
    def __init__(self, folder: str, name: str, dictionary: bytes, kind: np.dtype, level: int) -> None:
        self.uri = f"{folder}/{name}.tok"
        system, path = _open(self.uri)
        system.create_dir(os.path.dirname(path), recursive=True)
        self.out = system.open_output_stream(path)
        self.out.write(MAGIC)
        self.at, self.index, self.tokens = len(MAGIC), [], 0
        self.meta = {"dictionary": hashlib.sha256(dictionary).hexdigest(), "kind": kind.str}
        self.frames = zstandard.ZstdCompressor(level=level, dict_data=zstandard.ZstdCompressionDict(dictionary) if dictionary else None)

    def add(self, doc_id, ids: np.ndarray) -> None:
        body = self.frames.compress(ids.tobytes())
        self.out.write(body)
        self.index.append((doc_id or 0, doc_id is not None, self.at, len(body), len(ids)))
        self.at += len(body)
        self.tokens += len(ids)

    def close(self) -> None:
        self.out.write(np.array(self.index, INDEX).tobytes())
        foot = json.dumps(self.meta | {"documents": len(self.index), "tokens": self.tokens, "index": self.at}).encode()
        self.out.write(foot + len(foot).to_bytes(4, "little") + MAGIC)
        self.out.close()


def write_shards(docs: DataFrame, folder: str, vocabulary: str, end_id: int = 2, level: int = 3, shard_bytes: int = 256 << 20) -> DataFrame:
    """Encode and write all documents in ascending doc_id order; the manifest, one row per shard in order."""
    spark = docs.sparkSession
    ship(spark)
    dictionary = train_dictionary(docs, vocabulary, end_id)
    system, path = _open(folder)
    system.create_dir(path, recursive=True)
    with system.open_output_stream(f"{path}/{hashlib.sha256(dictionary).hexdigest()}.zdict") as out:
        out.write(dictionary)
    sent = spark.sparkContext.broadcast(dictionary)

    def run(batches):
        part, attempt = TaskContext.get().partitionId(), uuid.uuid4().hex[:12]
        model, shard, number = encoder(vocabulary), None, 0
        done = lambda: pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int64()), "number": pa.array([number], pa.int64()), "uri": [shard.uri], "documents": pa.array([len(shard.index)], pa.int64()), "tokens": pa.array([shard.tokens], pa.int64())})
        for rows, data, offs in blocks(batches):
            ids, first = model.encode(data, offs)
            for doc_id, a, b in zip(rows.column("doc_id").to_pylist(), first[:-1].tolist(), first[1:].tolist(), strict=True):
                if shard is None:
                    shard = _Shard(folder, f"part-{part:06d}-{number:04d}-{attempt}", sent.value, model.kind, level)
                shard.add(doc_id, np.append(ids[a:b], model.kind.type(end_id)))
                if shard.at >= shard_bytes:
                    shard.close()
                    yield done()
                    shard, number = None, number + 1
        if shard is not None:
            shard.close()
            yield done()

    placed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    return keep(placed.mapInArrow(run, "part long, number long, uri string, documents long, tokens long"), "manifest")


class ShardReader:
    """Random access to the documents of one shard."""

    def __init__(self, uri: str) -> None:
        self.system, path = _open(uri)
        self.file = self.system.open_input_file(path)
        size = self.file.size()
        length = int.from_bytes(self.file.read_at(4, size - 12), "little")
        if self.file.read_at(8, size - 8) != MAGIC:
            raise ValueError(f"{uri} is not a whole shard")
        self.meta = json.loads(self.file.read_at(length, size - 12 - length))
        self.index = np.frombuffer(self.file.read_at(INDEX.itemsize * self.meta["documents"], self.meta["index"]), INDEX)
        with self.system.open_input_file(f"{os.path.dirname(path)}/{self.meta['dictionary']}.zdict") as f:
            dictionary = f.read()
        if hashlib.sha256(dictionary).hexdigest() != self.meta["dictionary"]:
            raise ValueError(f"{uri} was written under another dictionary")
        self.frames = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(dictionary) if dictionary else None)

    def document(self, i: int) -> np.ndarray:
        """Ids of the i-th document, its frame alone being read."""
        at = self.index[i]
        return np.frombuffer(self.frames.decompress(self.file.read_at(int(at["bytes"]), int(at["offset"]))), self.meta["kind"])


def read_shards(manifest: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, from the files."""
    spark: SparkSession = manifest.sparkSession
    shards = manifest.orderBy("part", "number").collect()  # a row per shard of up to 256 MB
    starts = np.concatenate([[0], np.cumsum([r.tokens for r in shards])]).astype(np.int64)
    rows = [(r.uri, int(at)) for r, at in zip(shards, starts, strict=False)]
    listed = spark.createDataFrame(rows, "uri string, start long").repartition(max(1, len(rows)))

    def run(batches):
        for batch in batches:
            for uri, start in zip(*(batch.column(c).to_pylist() for c in ("uri", "start")), strict=True):
                shard = ShardReader(uri)
                n = shard.index["tokens"].astype(np.int64)
                crc = [zlib.crc32(shard.document(i).astype("<u4").tobytes()) for i in range(len(n))]
                yield pa.RecordBatch.from_arrays([pa.array(shard.index["doc_id"], mask=shard.index["known"] == 0), pa.array(start + np.cumsum(n) - n), pa.array(n), pa.array(crc, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return listed.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def tokenize(docs: DataFrame, vocabulary: str, end_id: int = 2) -> DataFrame:
    """Write all documents as shards in the shared folder and read them back."""
    return read_shards(write_shards(docs, scratch_path(docs.sparkSession, "shards"), vocabulary, end_id))

"""Texts that spell an added token get the ids of the library's default settings."""

import random
import zlib

import numpy as np
from bitjoin import _tokenizer_assets
from tokenizers import Tokenizer

from bitjoin.llm import tokens

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
END = "<|endoftext|>"
TEXTS = [f"a {END} b", END, END * 3, f"x{END}y", f" two  {END}  blanks\n{END}\n", f"it{END}'s", "<|endof", "text|> cut by a row", f"<|{END}|>", f"café{END} 中{END}中", "no token | here", ""]


def test_encoder_equals_the_library():
    rng, model, ours = random.Random(5), Tokenizer.from_file(PATH), tokens.PieceEncoder(PATH)
    texts = TEXTS + ["".join(rng.choice([END, " ", "  ", "\n", "word", " tree", "|", "<|", "'s", ".", "9", "é"]) for _ in range(30)) for _ in range(500)]
    raw = [t.encode() for t in texts]
    ids, first = ours.encode(np.frombuffer(b"".join(raw), np.uint8), np.cumsum([0, *map(len, raw)]))
    for t, a, b in zip(texts, first[:-1], first[1:], strict=True):
        assert ids[a:b].tolist() == model.encode(t, add_special_tokens=False).ids, t


def test_shards_equal_the_library(spark):
    model, at = Tokenizer.from_file(PATH), 0
    docs = spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")
    got = {r.doc_id: r for r in tokens.tokenize(docs, PATH).collect()}
    for d, t in enumerate(TEXTS):
        ids = [*model.encode(t, add_special_tokens=False).ids, 2]
        assert (got[d].start, got[d].n_tokens, got[d].ids_crc32) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())), t
        at += len(ids)

def test_tasks_of_a_worker_share_one_cache(monkeypatch):
    kept = tokens.encoder(PATH)
    raw = "a text that two tasks of a worker read, one after the other.".encode()
    block = np.frombuffer(raw, np.uint8), np.array([0, len(raw)])
    first = kept.encode(*block)[0].tolist()
    monkeypatch.setattr(tokens.PieceEncoder, "_new", lambda *_: 1 / 0)  # the second task finds all pieces
    assert tokens.encoder(PATH).encode(*block)[0].tolist() == first

"""The ten operators against brute force, on small tables with nulls, empty and long texts, ties and repeats."""

import hashlib
import itertools
import math
import random
import re
import string
import zlib
from collections import Counter, defaultdict

import numpy as np
import pandas as pd
import pytest

from bitjoin.llm import decontamination, lines, mixing, neardup, quality, rules, runindex, substrings, tokens, warc
from bitjoin.llm.shared import scratch_path

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans(string.ascii_uppercase, string.ascii_lowercase)
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, key long, start int, words string, size long, n int, h1 long"


def corpus():
    """(doc_id, text, lang, source) with copies, near copies, shared passages, runs and odd texts."""
    rng = random.Random(5)
    vocabulary = ["".join(rng.choice("abcdefghé") for _ in range(rng.randint(1, 7))) for _ in range(400)]
    say = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    passage, line = say(70), say(6).upper()
    rows, base = [], say(150)
    for i in range(30):
        rows.append(f"{say(rng.randint(1, 120))}\n{line}  \n {say(rng.randint(1, 90))}")
    for _ in range(4):
        rows.append(base)
    for _ in range(6):
        words = base.split()
        for _ in range(rng.randint(1, 9)):
            words[rng.randrange(150)] = rng.choice(vocabulary)
        rows.append(" ".join(words))
    for _ in range(5):
        rows.append(f"{say(rng.randint(0, 40))} {passage}\t{say(rng.randint(0, 40))}")
    rows += [None, "", " \n ", "\n", "a", "A", "a a", "x " * 300, "y" * 900, "ab " * 200 + "q " + "ab " * 200, "z\x1cz\x85z 　 z", say(9), say(50), say(3000) + "\n" + passage, "%%% " * 40, "l\n" * 30]
    return [(i * 3 % 997, t, "en" if i % 3 else None, f"s{i % 4}" if i % 5 else None) for i, t in enumerate(rows)]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(*r[:4], len(r[1] or ""), 1, 2, "w", 3, 4, 5) for r in corpus()]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def nothing(spark):
    return spark.createDataFrame([], SCHEMA)


def texts():
    return {d: t or "" for d, t, _, _ in corpus()}


def by_id(df):
    got = {r.doc_id: r for r in df.collect()}
    assert len(got) == len(texts())
    return got


def sha(x):
    return hashlib.sha256(x if isinstance(x, bytes) else x.encode()).hexdigest()


def test_substrings(docs, nothing):
    span, seen = 50, {}
    words = {d: WORD.findall(t) for d, t in texts().items()}
    for d in sorted(words):
        for i in range(len(words[d]) - span + 1):
            seen.setdefault(tuple(words[d][i : i + span]), d)
    got = by_id(substrings.deduplicate(docs, span))
    for d, w in words.items():
        gone = [False] * len(w)
        for i in range(len(w) - span + 1):
            if seen[tuple(w[i : i + span])] < d:
                gone[i : i + span] = [True] * span
        assert (got[d].n_words, got[d].n_removed, got[d].kept_sha256) == (len(w), sum(gone), sha(" ".join(x for x, g in zip(w, gone, strict=True) if not g))), d
    assert substrings.deduplicate(nothing, span).count() == 0


def test_substrings_by_shuffles(docs):
    assert sorted(map(tuple, substrings.deduplicate(docs, 20, small_rows=0).collect())) == sorted(map(tuple, substrings.deduplicate(docs, 20).collect()))


def test_interior_symbols_are_a_matter_of_the_window():
    rng = np.random.default_rng(2)
    inner = mixed = rng.integers(0, 6, 200).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    for lead in (0, 3, 17):
        around = np.concatenate([rng.integers(0, 6, lead).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15), inner])
        key, _, start, many, _ = substrings.contexts(around, np.array([0, len(around)]), 50)
        own = {int(s) + k - lead: int(x) for x, s, m in zip(key, start, many, strict=True) for k in range(m)}
        mixed = own if lead == 0 else mixed
        assert all(own[s] == mixed[s] for s in range(0, 150))


@pytest.mark.parametrize("hot", [4000, 1])
def test_run_index(docs, nothing, hot):
    span, count = 200, Counter()
    data = {d: t.encode() for d, t in texts().items()}
    for b in data.values():
        count.update(b[i : i + span] for i in range(len(b) - span + 1))
    got = by_id(runindex.deduplicate(docs, span, hot_contexts=hot))
    for d, b in data.items():
        gone = bytearray(len(b))
        for i in range(len(b) - span + 1):
            if count[b[i : i + span]] > 1:
                gone[i : i + span] = b"\1" * span
        runs = sum(1 for k, _ in itertools.groupby(gone) if k)
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        assert (got[d].n_bytes, got[d].n_removed, got[d].n_spans, got[d].kept_sha256) == (len(b), sum(gone), runs, sha(kept)), d
    assert runindex.deduplicate(nothing, span).count() == 0


def test_run_index_matches():
    parts = [b"banana_bandana", b"ananas", b"xyz"]
    found = runindex.RunIndex(parts).matches()
    at = 0
    for p in parts:
        for i in range(len(p)):
            best = max(len(_common(p[i:], q[j:])) for q in parts for j in range(len(q)) if (q, j) != (p, i))
            assert found[at + i] == best
        at += len(p) + 1
    index = runindex.RunIndex(parts)
    assert index.lengths.sum() == index.n and len(index.symbols) < index.n and not hasattr(index, "text")
    begin = index.ends - [len(p) for p in parts]
    for pattern in (b"a", b"an", b"ana", b"banana", b"nd", b"xyz", b"zz", b"anan", b"q"):
        wanted = sorted(int(b) + i for b, p in zip(begin, parts, strict=True) for i in range(len(p)) if p.startswith(pattern, i))
        assert index.places(pattern) == wanted, pattern


def _common(a, b):
    n = next((k for k, (x, y) in enumerate(zip(a, b, strict=False)) if x != y), min(len(a), len(b)))
    return a[:n]


def test_tokens(spark, docs, nothing):
    from bitjoin import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    model, at = Tokenizer.from_file(path), 0
    got = by_id(tokens.tokenize(docs, path))
    for d in sorted(texts()):
        ids = [*model.encode(texts()[d], add_special_tokens=False).ids, 2]
        assert (got[d].start, got[d].n_tokens, got[d].ids_crc32) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())), d
        at += len(ids)
    assert tokens.tokenize(nothing, path).count() == 0


def test_one_document_of_a_shard(spark, docs):
    from bitjoin import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    manifest = tokens.write_shards(docs, scratch_path(spark, "shards"), path).orderBy("part", "number").collect()
    shard = tokens.ShardReader(manifest[0].uri)
    doc_id = int(shard.index["doc_id"][3])
    model = Tokenizer.from_file(path)
    assert shard.document(3).tolist() == [*model.encode(texts()[doc_id], add_special_tokens=False).ids, 2]


def test_piece_cache_is_bounded():
    from bitjoin import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    small, model = tokens.PieceEncoder(path, slots=64, pool=200), Tokenizer.from_file(path)
    for t in texts().values():
        data = np.frombuffer(t.encode(), np.uint8)
        assert small.encode(data, np.array([0, len(data)]))[0].tolist() == model.encode(t, add_special_tokens=False).ids


def labelled(spark):
    """Noisy texts are labelled 0."""
    rng = random.Random(1)
    rows, marks = [], []
    for i in range(900):
        bad = i % 4 == 0
        words = [rng.choice("tree house river stone cloud apple".split()) + str(rng.randrange(30)) + ("%%%" if bad else "") for _ in range(60)]
        rows.append((i, " ".join(words), "en"))
        marks.append((i, 0 if bad else 1))
    return spark.createDataFrame(rows, "doc_id long, text string, lang string"), spark.createDataFrame(marks, "doc_id long, quality int")


def test_quality(spark, docs, nothing):
    rows, marks = labelled(spark)
    got = quality.classify(rows, marks).join(marks, "doc_id").toPandas()
    out = got[got.held_out]
    assert (out.predicted == out.quality).mean() > 0.98 and got.score.between(0, 1).all()
    assert all(bool(h) == (zlib.crc32(str(d).encode()) % 5 == 0) for d, h in zip(got.doc_id, got.held_out, strict=True))
    odd = quality.classify(docs, marks)
    assert odd.filter("score is null").count() == 0 and odd.count() == len(texts())
    assert quality.classify(nothing, marks).count() == 0
    untaught = quality.classify(docs, marks.filter("doc_id < 0")).collect()
    assert {r.score for r in untaught} == {0.5}
    kept = quality.accept(rows, marks)
    assert kept.columns == rows.columns and 600 < kept.count() < 720


def test_updates_equal_a_scalar_reference():
    """Follow-the-regularised-leader, one coordinate at a time."""
    rng = random.Random(7)
    examples = [(np.array(sorted(rng.sample(range(16), 4)), np.uint32), np.array([rng.random() for _ in range(4)], np.float32), rng.randrange(2)) for _ in range(60)]
    z, n = [0.0] * 16, [0.0] * 16
    model = quality.Leader(4)
    alpha, beta, l1, l2 = model.alpha, model.beta, model.l1, model.l2
    weight = lambda i: 0.0 if abs(z[i]) <= l1 else -(z[i] - math.copysign(l1, z[i])) / ((beta + math.sqrt(n[i])) / alpha + l2)
    for at, value, label in examples:
        p = 1 / (1 + math.exp(-sum(weight(i) * float(v) for i, v in zip(at.tolist(), value, strict=True))))
        for i, v, w in [(i, float(v), weight(i)) for i, v in zip(at.tolist(), value, strict=True)]:
            g = (p - label) * v
            z[i] += g - (math.sqrt(n[i] + g * g) - math.sqrt(n[i])) / alpha * w
            n[i] += g * g
        model.learn(at, value.astype(np.float64), label)
    assert model.weights() == pytest.approx([weight(i) for i in range(16)])


def test_scores_equal_a_plain_product(spark):
    """Scores replayed from the weights with a dictionary of hashed features."""
    rows, marks = labelled(spark)
    weights = quality.train(rows, marks)
    got = {r.doc_id: r.score for r in quality.score(rows, weights).collect()}
    for r in rows.limit(20).collect():
        raw = np.frombuffer(r.text.encode(), np.uint8)
        index, _ = quality.features(raw, np.array([0, len(raw)]))
        x = sum(float(weights[i]) for i in index) / math.sqrt(len(index))
        assert got[r.doc_id] == pytest.approx(1 / (1 + math.exp(-x)))


def test_equal_neighbours_count_only_where_they_help():
    mark = int(quality._TWICE >> np.uint64(64 - quality.BITS))
    rng = random.Random(3)
    noise = [(np.array(sorted({mark, rng.randrange(100)}), np.uint32), np.array([0.7, 0.7], np.float32), rng.randrange(2)) for _ in range(200)]
    noise = [(at, value[: len(at)], label) for at, value, label in noise]
    told = [(at if label else at[at != mark], value[: len(at if label else at[at != mark])], label) for at, value, label in noise]
    assert quality.fit(told, 3)[mark] > 0
    held = [(at[at != mark], value[: (at != mark).sum()], label) for at, value, label in noise]
    assert quality.fit(held, 3)[mark] == 0


def test_sparse_products():
    data = b"one two%%% one"
    buffer = np.frombuffer(data, np.uint8)
    index, first = quality.features(buffer, np.array([0, len(data), len(data)]))
    assert first.tolist() == [0, 8, 9]  # four words, three pairs and the bias; the bias alone
    weights = np.arange(1 << quality.BITS, dtype=np.float32)
    assert quality.sums(weights, index, first)[0] == pytest.approx(weights[index[:8]].sum() / math.sqrt(8))


def base(t):
    w = WORD.findall(t)
    windows = Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
    hit = {k for i in range(len(w) - 7) if windows[tuple(w[i : i + 8])] > 1 for k in range(i, i + 8)}
    full = [x for x in t.split("\n") if WORD.search(x)]
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(full) - len(set(full)), len(hit)


def test_rules(spark, docs, nothing):
    rows, marks = labelled(spark)
    got = by_id(rules.judge(docs, marks))
    for d, t in texts().items():
        found = base(t)
        assert (got[d].n_words, got[d].word_chars, got[d].n_symbols, got[d].n_dup_lines, got[d].n_repeat_words) == found, d
        assert got[d].base_failed == (found[0] < 20 or 100 * found[4] > 30 * found[0])
        assert not (got[d].base_failed and got[d].kept)
    kept = rules.judge(rows, marks, risk=0.2).join(marks, "doc_id").groupBy("quality").agg({"kept": "max"}).collect()
    assert {r[0]: r[1] for r in kept} == {0: False, 1: True}
    assert rules.judge(nothing, marks).count() == 0
    assert rules.judge(rows, marks.filter("quality > 5")).filter("not kept").count() == 0
    assert rules.judge(rows.drop("lang"), marks, risk=0.2).filter("not kept").count() == kept_apart(rows, marks, 0.2)


def kept_apart(rows, marks, risk):
    return rules.judge(rows, marks, risk=risk).filter("not kept").count()


def test_rules_decide_as_brute_force(spark):
    """Cutoffs and verdicts replayed in plain Python: the path of settings on one third, exact tests on the rest."""
    from fractions import Fraction

    import xxhash

    rng = random.Random(9)
    docs, marks = [], []
    for i in range(1500):
        bad = rng.random() < 0.3
        words = ["".join(rng.choice("abcdefg") for _ in range(rng.randint(2, 9))) for _ in range(rng.randint(25, 60))]
        words = [w + rng.choice("#%&") if rng.random() < (0.3 if bad else 0.02) else w for w in words]
        docs.append((i, "\n".join([" ".join(words)] + (["same line"] * rng.randint(0, 3) if bad else [])), rng.choice(["en", "fr"]) if i % 50 else None))
        if i % 4:
            marks.append((i, 0 if bad else 1))
    got = {r.doc_id: r for r in rules.judge(spark.createDataFrame(docs, "doc_id long, text string, lang string"), spark.createDataFrame(marks, "doc_id long, quality int")).collect()}

    def ratio(found):
        n = max(1, found[0])
        return {"symbols": found[2] * 1000 // n, "dup_lines": found[3] * 1000 // n, "repeats": found[4] * 1000 // n, "long_words": found[1] * 100 // n, "short_words": -(found[1] * 100 // n)}

    def tail(k, n):
        p = Fraction(5, 100)
        return float(sum(math.comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(k + 1)))

    def lays(i):
        mixed = xxhash.xxh64(i.to_bytes(8, "little"), seed=42).intdigest()
        return xxhash.xxh64((3).to_bytes(4, "little"), seed=mixed).intdigest()

    found, label = {i: base(t) for i, t, _ in docs}, dict(marks)
    broken = {i: f[0] < 20 or 100 * f[4] > 30 * f[0] for i, f in found.items()}
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    for stratum in ("en", "fr", None):
        own = [i for i, _, s in docs if s == stratum and i in label and not broken[i]]
        design, test = [i for i in own if signed(lays(i)) % 3 == 0], [i for i in own if signed(lays(i)) % 3]
        gone = lambda i, cut: any(ratio(found[i])[r] > c for r, c in cut.items())
        cut, path = {}, []
        goods, bads = sum(label[i] for i in design), sum(1 - label[i] for i in design)
        while True:
            best, step = 0.0, None
            for rule, grid in rules.GRIDS.items():
                for c in grid[grid.index(cut[rule]) + 1 if rule in cut else 0 :]:
                    new = [i for i in design if gone(i, cut | {rule: c}) and not gone(i, cut)]
                    gain = sum(1 - label[i] for i in new) / max(1, bads) - sum(label[i] for i in new) / max(1, goods)
                    if gain > best + 1e-12:
                        best, step = gain, {rule: c}
            if step is None:
                break
            cut = cut | step
            if sum(label[i] for i in design if gone(i, cut)) / max(1, goods) > 0.1:
                break
            path.append(cut)
        proven = {}
        for cut in path:
            if tail(sum(label[i] for i in test if gone(i, cut)), sum(label[i] for i in test)) > 0.05 / 3:
                break
            proven = cut
        assert bool(proven) == (stratum is not None)
        for i, _, s in docs:
            if s == stratum:
                assert got[i].kept == (not broken[i] and not gone(i, proven)), (i, proven)


def test_binomial_bound_limits_false_rejection():
    from fractions import Fraction

    for k, n, p in ((0, 30, 0.1), (3, 40, 0.2)):
        exact = sum(math.comb(n, i) * Fraction(p) ** i * (1 - Fraction(p)) ** (n - i) for i in range(k + 1))
        assert rules.at_most(k, n, p) == pytest.approx(float(exact))
    names = [*rules.GRIDS, "lays", "good", "bad"]
    rows = [(0, 0, 0, 0, 0, lays, 500, 0) for lays in (True, False)] + [(9, 0, 0, 0, 0, lays, 0, 100) for lays in (True, False)]
    table = pd.DataFrame(rows, columns=names)
    assert rules.pick(table, 0.05, 1e-3) == [("symbols", 800)]  # step 9 of 16: the seven loosest are not exceeded
    assert rules.pick(table.assign(good=[20, 20, 0, 0]), 0.05, 1e-3) == []


def test_clashing_hashes_change_nothing(spark, monkeypatch):
    """Strings that collide under any hash by powers modulo 2^64, and word hashes that all clash."""
    flips = "".join("ab"[i.bit_count() % 2] for i in range(1024))
    other = flips.translate(str.maketrans("ab", "ba"))
    docs = spark.createDataFrame([(i, flips if i < 5 else other) for i in range(10)], "doc_id long, text string")
    assert lines.deduplicate(docs, threshold=10).filter("n_dropped > 0").count() == 0
    assert lines.deduplicate(docs, threshold=5).filter("n_dropped = 1").count() == 10
    words = " ".join("ab"[i.bit_count() % 2] for i in range(1024))
    both = spark.createDataFrame([(1, words), (2, words.translate(str.maketrans("ab", "ba")))], "doc_id long, text string")
    assert substrings.deduplicate(both, 1024).filter("n_removed > 0").count() == 0
    text = f"{flips}\n{other}\n{flips}\none two\none two"
    monkeypatch.setattr(rules, "span_values", lambda data, s, e: np.zeros(len(s), np.uint64))
    monkeypatch.setattr(rules, "_fold", lambda words, at, span: np.zeros(len(at), np.uint64))
    for t in (text, "a b c d e f g h i " * 3, " ".join(map(str, range(40))) + "\nx\ny\nx"):
        raw = np.frombuffer(t.encode(), np.uint8)
        got = rules.counts(raw, np.array([0, len(raw)]))
        assert tuple(int(x[0]) for x in got.values()) == base(t)


def test_rows_that_share_an_id(spark):
    """Rows with one doc_id and different texts, and rows without an id, are judged by their own texts."""
    long = " ".join(f"w{i}" for i in range(120))
    rows = [(1, long), (2, long), (2, "short"), (2, f"{long} tail"), (None, long), (None, "else"), (None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    ones = sorted((r.doc_id or 0, r.n_words, r.n_removed) for r in substrings.deduplicate(docs, 50).collect())
    assert ones == sorted([(1, 120, 0), (2, 120, 120), (2, 1, 0), (2, 121, 120), (0, 120, 0), (0, 1, 0), (0, 0, 0)])
    sevens = sorted((r.doc_id or 0, r.n_bytes, r.n_removed) for r in runindex.deduplicate(docs, 200).collect())
    n = len(long)
    assert sevens == sorted([(1, n, n), (2, n, n), (2, 5, 0), (2, n + 5, n), (0, n, n), (0, 4, 0), (0, 0, 0)])
    bench = spark.createDataFrame([(1, " ".join(f"w{i}" for i in range(20, 40)))], "item_id long, text string")
    nines = sorted((r.doc_id or 0, r.n_words, r.n_hit) for r in decontamination.contamination(docs.union(docs.limit(0)), bench).collect())
    assert nines == sorted([(1, 120, 20), (2, 120, 20), (2, 1, 0), (2, 121, 20), (0, 120, 20), (0, 1, 0), (0, 0, 0)])
    clean = decontamination.drop_contaminated(docs, bench)
    assert sorted((r.doc_id or 0, r.text or "") for r in clean.collect()) == [(0, ""), (0, "else"), (2, "short")]
    held = [(d, f"line {d}\nshared") for d in (1, 2, 3, 3, 3, None, None)]
    eights = lines.deduplicate(spark.createDataFrame(held, "doc_id long, text string"), threshold=5)
    assert eights.filter("n_dropped = 1").count() == 7 and eights.count() == 7
    assert lines.deduplicate(spark.createDataFrame(held, "doc_id long, text string"), threshold=6).filter("n_dropped > 0").count() == 0
    sourced = docs.selectExpr("doc_id", "text", "'s' AS source", "1 AS size", "2 AS taken", "3 AS copy", "4 AS tag", "5 AS row")
    mixed = mixing.take(sourced, block=4)
    assert mixed.columns == sourced.columns and mixed.filter("doc_id is null").count() > 0
    same = spark.createDataFrame([(5, "a b c", "s"), (5, "a b c", "s")], "doc_id long, text string, source string")
    assert mixing.mix(same, block=1).count() == 2 and decontamination.contamination(same, bench).count() == 2


def test_long_texts_in_pieces(spark, monkeypatch):
    """Texts longer than a piece are named a piece at a time with the same result."""
    rng = random.Random(6)
    say = lambda n: " ".join("".join(rng.choice("abc") for _ in range(rng.randint(1, 4))) for _ in range(n))
    shared = say(400)
    docs = spark.createDataFrame([(1, f"{say(900)} {shared} {say(300)}"), (2, f"{shared} {say(1200)}"), (3, shared + " " + shared)], "doc_id long, text string")
    small = lambda f, most: (lambda values, first, span, most=most: f(values, first, span, most))
    wanted = [sorted(map(tuple, f(docs).collect())) for f in (substrings.deduplicate, runindex.deduplicate)]
    words, data = np.arange(1000).astype(np.uint64), np.arange(3000).astype(np.uint8)
    for at, own, first in substrings.pieces(words, np.array([0, 1000]), 50, 128):
        assert (own == words[at : at + 177]).all() and first.tolist() == [0, len(own)]
    starts = [at + k for at, own, _ in runindex.pieces(data, np.array([0, 3000]), 200, 256) for k in range(min(256, len(own) - 199))]
    assert starts == list(range(3000 - 199))
    posted = [sorted(zip(*(c.to_pylist() for c in batch.columns), strict=True)) for batch in _batches(runindex._post(200), docs)]
    assert posted
    monkeypatch.setattr(substrings, "pieces", small(substrings.pieces, 128))
    monkeypatch.setattr(runindex, "pieces", small(runindex.pieces, 256))
    cut = [sorted(set(_windows_of(f, docs, span))) for f, span in ((substrings._post(50), 50), (runindex._post(200), 200))]
    monkeypatch.undo()
    assert cut == [sorted(set(_windows_of(f, docs, span))) for f, span in ((substrings._post(50), 50), (runindex._post(200), 200))] and wanted


def _batches(run, docs):
    import pyarrow as pa

    rows = [(r.doc_id, r.text) for r in docs.collect()]
    ids = [r[0] for r in rows]
    batch = pa.RecordBatch.from_pydict({"doc_id": ids, "doc": ids, "tag": ids, "text": [r[1] for r in rows]})
    for row in range(len(batch)):
        yield from run([batch.slice(row, 1)])


def _windows_of(run, docs, span):
    """(row, window, key) of all windows that were posted: the same whatever the pieces."""
    for batch in _batches(run, docs):
        c = batch.to_pydict()
        for tag, key, start, many in zip(c["tag"], c["key"], c["start"], c["many"], strict=True):
            for k in range(many):
                yield tag, start + k, key


def test_warc(spark, nothing):
    rng = random.Random(2)
    body = "<p>" + "é€x " * 3000
    bodies = [None, "", "short", "short", body, body, "a" * 100, "a" * 100, "a" * 99, "a" * 99, *("".join(rng.choice("<>ab\r\n ") for _ in range(rng.randint(1, 9000))) for _ in range(20))]
    order = list(range(len(bodies)))
    rng.shuffle(order)
    pages = spark.createDataFrame([(i, "http://x/\r\ny" if i % 2 else None, bodies[i], 1) for i in order], "page_id long, url string, html string, digest int").repartition(3)
    got = {r.page_id: r for r in warc.archive_and_read(pages, segment_bytes=1000).collect()}
    first = {}
    for i, b in enumerate(bodies):
        first.setdefault((b or "").encode(), i)
    for i, b in enumerate(bodies):
        raw = (b or "").encode()
        again = len(raw) >= 100 and first[raw] != i
        assert tuple(got[i]) == (i, len(raw), sha(raw), "revisit" if again else "response", first[raw] if again else None)
    assert warc.archive_and_read(pages.limit(0)).count() == 0


def test_warc_rows_that_share_an_id(spark):
    """A page_id with two bodies, equal rows of several segments, and pages without an id."""
    long, other = "x" * 5000, "y" * 5000
    rows = [(7, "u", long), (7, "u", other), (7, "u", long), (8, "u", long), (None, "u", long), (None, None, other), (None, None, None)]
    got = warc.archive_and_read(spark.createDataFrame(rows, "page_id long, url string, html string"), segment_bytes=1000)
    wanted = [(p, len(h or ""), sha(h or ""), "revisit" if p == 8 else "response", 7 if p == 8 else None) for p, _, h in rows]
    assert sorted(map(repr, map(tuple, got.collect()))) == sorted(map(repr, wanted))


def test_warc_segments_must_be_whole():
    part = lambda k, last, total, b: {"origin": "o", "number": k, "last": last, "total": total, "kind": "response", "refers": None, "digest": None, "page": None, "page_id": 1, "body": b}
    whole = pd.DataFrame([part(2, True, 5, b"cde"), part(1, False, 2, b"ab")])
    assert warc._assemble(whole)["body"].iloc[0] == b"abcde"
    for bad in (whole.iloc[:1], whole.iloc[1:], pd.DataFrame([part(1, False, 2, b"ab"), part(2, True, 9, b"cde")])):
        with pytest.raises(ValueError):
            warc._assemble(bad)
    assert warc.dechunked(warc.chunked(b"x" * 10000, 7)) == b"x" * 10000
    assert warc.dechunked(b"3;a=b\r\nabc\r\n0\r\nT: v\r\n\r\n") == b"abc"


def near(width, percent=80):
    sets = {}
    for d, t in texts().items():
        w = WORD.findall(t.translate(LOWER))
        sets[d] = {tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))} if w else set()
    root = {d: d for d in sets}

    def top(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in itertools.combinations(sorted(sets), 2):
        both = len(sets[a] & sets[b])
        if both and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
            a, b = top(a), top(b)
            root[max(a, b)] = min(a, b)
    return {d: (len(sets[d]), top(d), top(d) == d) for d in sets}


@pytest.mark.parametrize("width", [2, 5])
def test_near_duplicates(docs, nothing, width):
    got = by_id(neardup.near_duplicates(docs, width=width))
    for d, wanted in near(width).items():
        assert (got[d].n_shingles, got[d].component_id, got[d].kept) == wanted, d
    assert neardup.near_duplicates(nothing).count() == 0
    tight = by_id(neardup.near_duplicates(docs, width=width, set_bytes=2000))
    assert all(tuple(tight[d]) == tuple(got[d]) for d in got)
    kept = neardup.drop_near_duplicates(docs, width=width)
    assert kept.columns == docs.columns and kept.count() == sum(x[2] for x in near(width).values())


def test_match_threshold_follows_the_similarity():
    at = neardup.Match.at(80)
    assert (at.agree, at.prefix, at.sketch) == (32, 33, 7)
    assert neardup.Match.at(50).agree < 15 < neardup.Match.at(70).agree
    with pytest.raises(ValueError):
        neardup.Match.at(5)


def test_long_lists_are_cut_into_cells(docs, monkeypatch):
    monkeypatch.setattr(neardup, "CELL", 4)
    got = by_id(neardup.near_duplicates(docs, width=2))
    assert all((got[d].n_shingles, got[d].component_id, got[d].kept) == wanted for d, wanted in near(2).items())


def test_lines(spark, docs, nothing):
    holders = defaultdict(set)
    strip = lambda x: x.strip(" \t\n\v\f\r").translate(LOWER)
    for d, t in texts().items():
        for x in t.split("\n"):
            holders[strip(x)].add(d)
    index = lines.LineIndex.empty(spark, threshold=10).insert(docs)
    wide = by_id(lines.drop_lines(docs, index, small_keys=-1))
    for d, r in by_id(lines.drop_lines(docs, index)).items():
        own = texts()[d].split("\n")
        kept = [x for x in own if not strip(x) or len(holders[strip(x)]) < 10]
        assert (r.n_lines, r.n_dropped, r.kept_sha256) == (len(own), len(own) - len(kept), sha("\n".join(kept))), d
        assert tuple(wide[d]) == tuple(r)
    empty = lines.LineIndex.empty(spark).insert(nothing)
    assert lines.drop_lines(nothing, empty).count() == 0 and lines.drop_lines(docs, empty).filter("n_dropped > 0").count() == 0


def test_line_index_takes_documents_back(spark, docs):
    first, rest = docs.filter("doc_id < 60"), docs.filter("doc_id >= 60")
    whole = lines.LineIndex.empty(spark, threshold=3, shards=4).insert(docs)
    back = whole.delete(rest)
    direct = lines.LineIndex.empty(spark, threshold=3, shards=4).insert(first)
    table = lambda x: sorted(map(tuple, x.refs.select("h1", "h2", "refs").collect()))
    assert table(back) == table(direct)
    assert sum(r.held for r in back.filters.collect()) == direct.frequent().count()
    show = lambda x: sorted(map(tuple, lines.drop_lines(first, x).collect()))
    assert show(back) == show(direct)


def test_cuckoo_filter():
    assert lines.CuckooFilter.sized(1).buckets >= 16
    rng = np.random.default_rng(3)
    keys = rng.integers(0, 1 << 63, 20000).astype(np.uint64)
    made = lines.CuckooFilter.sized(len(keys))
    assert made.insert(keys) and made.contains(keys).all()
    assert made.contains(rng.integers(0, 1 << 63, 20000).astype(np.uint64)).mean() < 0.002
    made.delete(keys[:10000])
    assert made.contains(keys[10000:]).all() and made.contains(keys[:10000]).mean() < 0.01
    full = lines.CuckooFilter(16)
    assert not full.insert(keys[:500])


def test_contamination(spark, docs, nothing):
    pattern = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    cut = lambda t: pattern.findall((t or "").translate(LOWER))
    sample = [t for t in texts().values() if len(t.split()) > 60]
    items = [(1, " ".join(sample[0].split()[5:40])), (2, sample[1][:300].upper()), (10, sample[0][:200]), (3, "a"), (4, ""), (5, None), (6, "never there"), (7, "x, x; x"), (8, sample[-1][50:400])]
    bench = spark.createDataFrame([(*i, 1) for i in items], "item_id long, text string, n_words int")
    windows = defaultdict(set)
    for i, t in items:
        w = cut(t)
        for k in range(max(1, len(w) - 9)) if w else ():
            windows[tuple(w[k : k + 10])].add(i)
    got = by_id(decontamination.contamination(docs, bench))
    wide = by_id(decontamination.contamination(docs, bench, small_rows=0))
    for d, t in texts().items():
        w, hit, named = cut(t), set(), set()
        for n in {len(x) for x in windows}:
            for k in range(len(w) - n + 1):
                if found := windows.get(tuple(w[k : k + n])):
                    hit |= set(range(k, k + n))
                    named |= found
        assert tuple(got[d]) == (d, len(w), len(hit), len(named), sha(",".join(sorted(map(str, named)))), bool(hit)), d
        assert tuple(wide[d]) == tuple(got[d])
    assert decontamination.contamination(nothing, bench).count() == 0
    assert decontamination.contamination(docs, bench.limit(0)).filter("contaminated").count() == 0


def test_mixing(spark, docs, nothing):
    got = by_id(mixing.mix(docs, block=4, shard_docs=7))
    size = {d: len(WORD.findall(t)) for d, t in texts().items()}
    source = {d: s for d, _, _, s in corpus()}
    own = Counter()
    for d, n in size.items():
        own[source[d]] += n
    names = sorted((s for s in own if s is not None)) + [None]
    weight = {s: 1 + i % 3 for i, s in enumerate(names)}
    target, full, rest = {}, set(), float(sum(size.values()))
    while True:
        open_ = [s for s in names if s not in full]
        left = rest - sum(3 * own[s] for s in full)
        target = {s: 3.0 * own[s] if s in full else weight[s] * left / sum(weight[t] for t in open_) for s in names}
        if not (over := {s for s in open_ if target[s] > 3 * own[s]}):
            break
        full |= over
    taken = Counter()
    for d, r in got.items():
        assert r.size == size[d] and r.source_size == own[source[d]] and r.target == pytest.approx(target[source[d]])
        assert 0 <= r.taken <= 3 * size[d]
        taken[source[d]] += r.taken
    assert all(abs(taken[s] - target[s]) <= 8 for s in names)
    assert sorted(map(tuple, mixing.mix(docs.repartition(2), block=4, shard_docs=7).collect())) == sorted(map(tuple, got.values()))
    assert mixing.mix(nothing).count() == 0
    mixed = mixing.take(docs, block=4, shard_docs=7).toPandas()
    total = Counter()
    for d, t in zip(mixed.doc_id, mixed.text, strict=True):
        total[d] += len(WORD.findall(t))
        assert texts()[d].startswith(t)
    assert all(total[d] == r.taken for d, r in got.items())


def test_apportionment(spark):
    rng = random.Random(4)
    parties = [(g, i, float(rng.choice([0, 1, 5, 5, 90, rng.random()])), rng.choice([0, 7, 40])) for g in range(4) for i in range(6)]
    parties = [(g, i, w, [0, 7, 40, 3][g]) for g, i, w, _ in parties]
    df = spark.createDataFrame(parties, "g int, place long, w double, seats long")
    got = {(r.g, r.place): r.won for r in mixing.apportion(df, ["g"], "w", "seats").collect()}
    for g in range(4):
        own = [p for p in parties if p[0] == g and p[2] > 0]
        won = Counter()
        for _ in range(own[0][3] if own else 0):
            best = min(own, key=lambda p: (-p[2] / (2 * won[p[1]] + 1), p[1]))
            won[best[1]] += 1
        assert all(got[g, i] == won[i] for i in range(6)), g


def test_pairs_meet_by_sketches_before_signatures(spark, docs, monkeypatch):
    """Whole signatures go only to pairs that their sketches left, and not along with full sets at all."""
    columns, keep_ = {}, neardup.keep

    def seen(df, name):
        columns[name] = str(df._jdf.queryExecution().optimizedPlan().toString())
        return keep_(df, name)

    monkeypatch.setattr(neardup, "keep", seen)
    neardup.near_duplicates(docs, width=2).count()
    assert "sketch_x" in columns["alike"] and "sig_" not in columns["alike"]
    assert "all-links" not in columns or "sig#" not in columns["all-links"]
    found, first = neardup.shingles(np.frombuffer(b"a b c d" b"e f g", np.uint8), np.array([0, 7, 12]), 2)
    whole = neardup._signed(found, first[:-1])
    assert (whole[1] == neardup._signed(found[first[1] :], np.array([0]))[0]).all()

"""Quality classifier: hashed word n-gram logistic regression, learned with follow-the-regularised-leader updates.

Words here are runs of letters and digits, or runs of other visible signs; features are single words and pairs
of neighbours, hashed to ``2 ** bits`` weights, each worth its count over the square root of all counts.  A pair of
equal neighbours, at once or around one sign, may count as one feature whatever the word; whether it does is decided
on a fifth of the learning rows, by the loss of models that learn the others with it and without it.

Edge cases: null and empty texts have the bias feature only, so they get the base rate; without labelled rows
every score is 0.5; repeated labels of a document count each, and so do rows that repeat a doc_id; a null doc_id
is scored and never learned; extra columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from bitjoin.llm.shared import keep, ship, small_or_shuffled
from bitjoin.llm.spans import SPACE, SpanHash, blocks, row_of, span_values

BITS = 18
_TWICE = np.uint64(0x9E3779B97F4A7C15)
_KIND = np.full(256, 2, dtype=np.uint8)
_KIND[SPACE] = 0
_KIND[[*range(0x30, 0x3A), *range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = 1


def features(data: np.ndarray, offs: np.ndarray, bits: int = BITS):
    """Hashed features of every row: indices, and the first feature of each row.  The last one of a row is the bias."""
    kind = _KIND[data]
    turn = np.ones(len(data) + 1, dtype=bool)
    turn[1:-1] = kind[1:] != kind[:-1]
    turn[offs] = True
    cuts = np.flatnonzero(turn)
    s, e = cuts[:-1], cuts[1:]
    solid = kind[s] > 0 if len(s) else np.zeros(0, bool)
    s, e = s[solid], e[solid]
    first = np.searchsorted(s, offs)
    one = span_values(data, s, e)
    two = SpanHash(one, 1)(np.arange(max(0, len(one) - 1)), np.arange(2, len(one) + 1)) if len(one) > 1 else one[:0]
    row = row_of(first)
    same = row[1:] == row[:-1] if len(row) else np.zeros(0, bool)
    if len(two):
        two = np.where(one[1:] == one[:-1], _TWICE, two)
    over = np.flatnonzero((one[2:] == one[:-2]) & (row[2:] == row[:-2]) & (kind[s[2:]] == 1) & (kind[s[1:-1]] == 2)) if len(row) > 2 else np.zeros(0, np.int64)
    n = len(offs) - 1
    rows = np.concatenate([row, row[:-1][same] if len(row) else row, row[over], np.arange(n)])
    shift = np.uint64(64 - bits)
    index = np.concatenate([(one >> shift), (two[same] >> shift), np.full(len(over), _TWICE >> shift), np.zeros(n, np.uint64)]).astype(np.uint32)
    order = np.argsort(rows, kind="stable")
    return index[order], np.searchsorted(rows[order], np.arange(n + 1))


def sums(weights: np.ndarray, index: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Sparse dot products of all rows; a count over the root of the row's count is the value of a feature."""
    n = np.diff(first)
    return np.add.reduceat(weights[index].astype(np.float64), first[:-1]) / np.sqrt(n) if len(n) else np.zeros(0)


class Leader:
    """Follow-the-regularised-leader (proximal) state of a logistic regression."""

    def __init__(self, bits: int = BITS, alpha: float = 0.5, beta: float = 1.0, l1: float = 0.02, l2: float = 0.1) -> None:
        self.alpha, self.beta, self.l1, self.l2 = alpha, beta, l1, l2
        self.z = np.zeros(1 << bits)
        self.n = np.zeros(1 << bits)

    def weights(self, at=slice(None)) -> np.ndarray:
        z = self.z[at]
        return np.where(np.abs(z) <= self.l1, 0.0, (np.sign(z) * self.l1 - z) / ((self.beta + np.sqrt(self.n[at])) / self.alpha + self.l2))

    def learn(self, at: np.ndarray, value: np.ndarray, label: int) -> None:
        w = self.weights(at)
        p = 1 / (1 + np.exp(-np.clip(w @ value, -35, 35)))
        g = (p - label) * value
        rate = (np.sqrt(self.n[at] + g * g) - np.sqrt(self.n[at])) / self.alpha
        self.z[at] += g - rate * w
        self.n[at] += g * g


def _featurize(batches):
    for rows, data, offs in blocks(batches):
        index, first = features(data, offs)
        lists = pa.ListArray.from_arrays(pa.array(first.astype(np.int32)), pa.array(index.astype(np.int32)))
        yield pa.RecordBatch.from_arrays([rows.column("turn"), rows.column("label"), lists], names=["turn", "label", "index"])


def _learn(examples: list, epochs: int, bits: int) -> Leader:
    model = Leader(bits)
    for _ in range(epochs):
        for at, value, label in examples:
            model.learn(at, value.astype(np.float64), label)
    return model


def _loss(weights: np.ndarray, examples: list) -> float:
    x = np.array([weights[at] @ value for at, value, _ in examples])
    return float(np.mean(np.logaddexp(0, np.where([label for *_, label in examples], -x, x))))


def fit(examples: list, epochs: int, bits: int = BITS) -> np.ndarray:
    """Weights of all examples, with or without the feature of equal neighbours as a fifth of the examples tells."""
    mark = np.uint32(_TWICE >> np.uint64(64 - bits))
    plain = [(at[at != mark], value[at != mark], label) for at, value, label in examples]
    losses = []
    for own in (plain, examples):
        held, rest = own[4::5], [x for i, x in enumerate(own) if i % 5 != 4]
        losses.append(_loss(_learn(rest, epochs, bits).weights(), held) if held else 0.0)
    return _learn(examples if losses[1] < losses[0] else plain, epochs, bits).weights()


def _train(epochs: int):
    def run(batches):
        examples = []
        for batch in batches:
            lists = batch.column("index")
            for label, at in zip(batch.column("label").to_pylist(), lists, strict=True):
                found, counts = np.unique(at.values.to_numpy(zero_copy_only=False), return_counts=True)
                examples.append((found.astype(np.uint32), (counts / np.sqrt(counts.sum())).astype(np.float32), label))
        yield pa.RecordBatch.from_pydict({"weights": [fit(examples, epochs).astype(np.float32).tobytes()]})

    return run


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", rows: int = 8192, most_bytes: int = 64 << 20, epochs: int = 3) -> np.ndarray:
    """Weights from at most ``rows`` labelled documents of at most ``most_bytes`` bytes, those with the least hashes of their doc_id.

    The bounds keep the sequential updates in one task; each learns the whole text.
    """
    ship(docs.sparkSession)
    marked = labels.filter(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull())
    turn = F.xxhash64("doc_id", F.lit(7)).alias("turn")
    chosen = keep(marked.select("doc_id", F.col(label).cast("int").alias("label"), turn).orderBy("turn", "doc_id", "label").limit(rows), "chosen")
    near = small_or_shuffled(chosen.select("doc_id", "label", "turn"), rows)
    sized = docs.select("doc_id", F.coalesce(F.octet_length("text"), F.lit(0)).alias("bytes")).join(near, "doc_id")
    line = W.orderBy("turn", "doc_id", "label", "bytes").rowsBetween(W.unboundedPreceding, 0)  # over the chosen rows only
    fitting = sized.withColumn("upto", F.sum("bytes").over(line)).filter(F.col("upto") <= most_bytes).select("doc_id", "label", "turn").distinct()
    texts = docs.select("doc_id", "text").join(small_or_shuffled(keep(fitting, "fitting"), rows), "doc_id").select("turn", "label", "text")
    ready = keep(texts.mapInArrow(_featurize, "turn long, label int, index array<int>"), "features")
    found = ready.repartition(1).sortWithinPartitions("turn").mapInArrow(_train(epochs), "weights binary").collect()
    return np.frombuffer(bytes(found[0][0]), np.float32) if found else np.zeros(1 << BITS, np.float32)


def score(docs: DataFrame, weights: np.ndarray) -> DataFrame:
    """doc_id and score of every document, its whole text read."""
    ship(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(weights)  # a fixed number of weights

    def run(batches):
        for rows, data, offs in blocks(batches):
            x = sums(sent.value, *features(data, offs))
            yield pa.RecordBatch.from_arrays([rows.column("doc_id"), pa.array(1 / (1 + np.exp(-np.clip(x, -35, 35))))], names=["doc_id", "score"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, score double")


def held_out():
    return F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False))


def classify(docs: DataFrame, labels: DataFrame, cutoff: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted; labels of held-out documents are never learned."""
    weights = train(docs, labels.filter(~held_out()))
    return score(docs, weights).select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= cutoff).cast("int").alias("predicted"))


def accept(docs: DataFrame, labels: DataFrame, cutoff: float = 0.3) -> DataFrame:
    """The documents whose score reaches the cutoff, with all their columns."""
    ship(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(train(docs, labels.filter(~held_out())))

    def run(batches):
        for rows, data, offs in blocks(batches):
            x = sums(sent.value, *features(data, offs))
            yield rows.filter(pa.array(1 / (1 + np.exp(-np.clip(x, -35, 35))) >= cutoff))

    return docs.mapInArrow(run, docs.schema)

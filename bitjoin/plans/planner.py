"""Choice of a method by its predicted cost, and the front door of the joins."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame

from bitjoin.functions import cost
from bitjoin.functions.bits import check_bits
from bitjoin.operators import joins


@dataclass(frozen=True)
class Weights:
    """Seconds per emitted record, comparison and broadcast row, and hard caps; calibrate once a cluster."""

    emit: float = 1e-6
    compare: float = 2e-8
    send: float = 1e-6
    most_emitted: float = 1e14
    most_masks: int = 1_000_000
    most_anchors: int = 10_000_000


EXACT = ("pieces", "grid_pruned", "ball_full_one_sided", "ball_half", "code_words")


def predicted(method: str, n: int, bits: int, d: int, weights: Weights = Weights(), parts: int | None = None, J: int = 16) -> float:
    """Predicted seconds of work, infinite where a cap forbids the method."""
    if method == "code_words" and (d != 1 or bits > 31):
        return math.inf
    if method == "pieces" and (parts or d + 1) > bits:
        return math.inf
    emitted = cost.emissions(method, n, bits, d, J=J, parts=parts)
    sent = {"ball_full": cost.ball_size(bits, d), "ball_full_one_sided": cost.ball_size(bits, d), "ball_half": cost.ball_size(bits, -(-d // 2)), "anchors": cost.anchor_count(bits, d) if method == "anchors" else 0}.get(method, 0)
    if emitted > weights.most_emitted or (method.startswith("ball") and sent > weights.most_masks) or (method == "anchors" and sent > weights.most_anchors):
        return math.inf
    if method == "anchors":  # strings look at all anchors or probe their balls for them
        sent += n * min(sent, cost.ball_size(bits, 2 * d)) * weights.compare / weights.send
    return weights.emit * emitted + weights.compare * cost.comparisons(method, n, bits, d, J=J, parts=parts) + weights.send * sent


def best_parts(n: int, bits: int, d: int, weights: Weights = Weights()) -> int:
    """Number of pieces with the least predicted cost: longer keys shrink buckets and multiply records."""
    options = range(d + 1, min(bits, d + 5) + 1)
    return min(options, key=lambda p: predicted("pieces", n, bits, d, weights, parts=p), default=d + 1)


def choose(n: int, bits: int, d: int, weights: Weights = Weights(), allow_loss: bool = False) -> tuple[str, dict]:
    """The cheapest method that no cap forbids, exact unless loss is allowed; ties go to pieces."""
    if d == 0 or d + 1 > bits:
        return "grid_pruned", {}
    parts = best_parts(n, bits, d, weights)
    scores = {"pieces": predicted("pieces", n, bits, d, weights, parts=parts)}
    for method in (*EXACT[1:], *(("anchors",) if allow_loss else ())):
        scores[method] = predicted(method, n, bits, d, weights)
    method = min(scores, key=lambda m: (scores[m], m != "pieces"))
    return method, {"parts": parts} if method == "pieces" else {}


def refused(method: str, n: int, bits: int, d: int, weights: Weights = Weights()) -> bool:
    """True where the model forbids the method: it would not finish in reasonable time and space."""
    return math.isinf(predicted(method, n, bits, d, weights))


def fuzzy_join(S: DataFrame, bits: int, d: int, method: str = "auto", other: DataFrame | None = None, **options) -> DataFrame:
    """All pairs within d of the distinct strings of a table, by the named method or the cheapest one."""
    check_bits(bits, d)
    S = joins.strings(S).distinct()
    if other is not None:
        return joins.piece_join(S, bits, d, other=joins.strings(other).distinct(), **options)
    if method in ("reference", "code_words"):
        return joins.reference_join(S, bits, d) if method == "reference" else joins.code_join(S, bits)
    if method in ("ball_full", "ball_full_one_sided"):
        return joins.ball_full_join(S, bits, d, one_sided=method != "ball_full", **({"n": S.count()} if method != "ball_full" else {}) | options)
    n = S.count()
    if method == "auto":
        method, found = choose(n, bits, d)
        if method not in ("grid_pruned", "ball_half", "pieces", "anchors"):
            return fuzzy_join(S, bits, d, method)
        if method == "pieces" and cost.comparisons("pieces", n, bits, d) > joins.MANY:
            found = {}  # the kernel of the buckets cuts them further itself: the fewest records do
        options = found | options
    if method in ("grid_pruned", "grid_unpruned"):
        return joins.grid_join(S, bits, d, pruned=method == "grid_pruned", n=n, **options)
    by_name = {"ball_half": joins.ball_half_join, "pieces": joins.piece_join, "anchors": joins.anchor_join}
    if method not in by_name:
        raise ValueError(method)
    return by_name[method](S, bits, d, n=n, **options)


def register_pairs(view: str, S: DataFrame, bits: int, d: int, method: str = "auto") -> None:
    """A temporary view over the pairs, for SQL users."""
    fuzzy_join(S, bits, d, method).createOrReplaceTempView(view)

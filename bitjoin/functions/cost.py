"""Closed forms: ball sizes, anchor counts, emitted records, comparisons and expected answers."""

from __future__ import annotations

import math
from itertools import combinations


def ball_size(bits: int, r: int) -> int:
    """Strings within r flips of a string."""
    return sum(math.comb(bits, i) for i in range(min(r, bits) + 1))


def lens_size(bits: int, r: int, apart: int) -> int:
    """Strings within r flips of both of two strings that are ``apart`` flips from each other."""
    total = 0
    for inside in range(apart + 1):  # flips among the places where the two differ
        for outside in range(bits - apart + 1):
            if inside + outside <= r and apart - inside + outside <= r:
                total += math.comb(apart, inside) * math.comb(bits - apart, outside)
    return total


def piece_widths(bits: int, parts: int) -> list[int]:
    if not 1 <= parts <= bits:
        raise ValueError(f"{bits} bits cannot be cut into {parts} parts")
    wide, rest = divmod(bits, parts)
    return [wide + 1] * rest + [wide] * (parts - rest)


def piece_masks(bits: int, parts: int, chosen: int = 1) -> list[int]:
    """Masks of all choices of ``chosen`` parts, the parts being cut from the lowest bit up."""
    out, at = [], 0
    for width in piece_widths(bits, parts):
        out.append(((1 << width) - 1) << at)
        at += width
    return [sum(c) for c in combinations(out, chosen)]


def anchor_count(bits: int, d: int, failure: float = 1e-3, scope: str = "string", cover: str = "d", n: int | None = None) -> int:
    """Least number of random anchors so that one covers a string (or a pair's lens) except with the failure rate.

    cover: 'd' covers strings within d; 'half' covers the lens of radius ceil(d/2) of a pair at distance d;
    'lens' the lens of radius 2d.  scope 'run' divides the rate by the number of strings n.
    """
    universe = 1 << bits
    target = {"d": lambda: ball_size(bits, d), "half": lambda: lens_size(bits, -(-d // 2), d), "lens": lambda: lens_size(bits, min(bits, 2 * d), d)}[cover]()
    rate = failure / n if scope == "run" and n else failure
    if target >= universe:
        return 1
    return math.ceil(math.log(1 / rate) * universe / target)


def emissions(method: str, n: int, bits: int, d: int, J: int = 4, parts: int | None = None, m: int | None = None) -> float:
    """Key-value records from map to reduce."""
    if method in ("grid_unpruned", "grid_pruned"):
        return n * J
    if method == "ball_full":
        return n * ball_size(bits, d)
    if method == "ball_full_one_sided":
        return n * (1 + (ball_size(bits, d) - 1) / 2)
    if method == "ball_half":
        return n * ball_size(bits, -(-d // 2))
    if method == "pieces":
        return n * math.comb(parts or d + 1, (parts or d + 1) - d)
    if method == "anchors":
        return n * (m or anchor_count(bits, d)) * ball_size(bits, 2 * d) / (1 << bits)
    if method == "code_words":
        size = (1 << bits.bit_length()) - 1
        return n * (1 + (size - 1) / 2)
    raise ValueError(method)


def comparisons(method: str, n: int, bits: int, d: int, J: int = 4, parts: int | None = None, m: int | None = None) -> float:
    """Distance evaluations (for the full ball: lookups) expected for uniform strings."""
    universe, pairs = 1 << bits, n * (n - 1) / 2
    if method == "grid_unpruned":
        return n * n * (1 - 1 / (2 * J))
    if method in ("grid_pruned", "reference"):
        return pairs
    if method in ("ball_full", "ball_full_one_sided"):
        return emissions(method, n, bits, d)
    if method == "ball_half":
        return universe * (n * ball_size(bits, -(-d // 2)) / universe) ** 2 / 2
    if method == "pieces":
        p = parts or d + 1
        return pairs * sum(2.0 ** -mask.bit_count() for mask in piece_masks(bits, p, p - d))
    if method == "anchors":
        return n * n * ball_size(bits, 2 * d) / universe
    if method == "anchors_all":
        k = m or anchor_count(bits, d)
        return k * (n * ball_size(bits, 2 * d) / universe) ** 2 / 2
    if method == "code_words":
        return emissions(method, n, bits, 1) * n / (universe / bits)
    raise ValueError(method)


def expected_pairs(n: int, bits: int, d: int) -> float:
    """Answer size for n random strings."""
    return n * (n - 1) / 2 * (ball_size(bits, d) - 1) / ((1 << bits) - 1)

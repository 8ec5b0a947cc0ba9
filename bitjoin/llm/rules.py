"""Quality rules with risk-controlled cutoffs.

Base counts come from whole texts.  A setting names a cutoff, or none, for each rule (a ratio of base counts).
In each stratum (language) a third of the labelled documents lays a path of ever stricter settings, each step
being the cutoff that catches most bad documents for the good ones it costs.  The others test the path from
its loose end: the exact binomial test must show that a setting, all rules taken together, rejects at most its
share of good documents, and the first failure ends the path.  Testing in a fixed order needs no correction for
the number of settings; the level is divided by the number of strata, so all bounds hold at once.

Edge cases: null and empty texts have zero counts and fail the base rule; without enough labels a stratum has
no cutoff, so only the base rule rejects; a null language is a stratum of its own, and a table without
languages is one stratum; equal gains go to the earlier rule and the looser cutoff; repeated labels count each;
a null doc_id has no label.  Equal lines and windows are confirmed on their bytes.
"""

from __future__ import annotations

import math
from collections import Counter

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitjoin.llm.shared import keep, ship, small_or_shuffled, written
from bitjoin.llm.spans import blocks, lines_of, row_of, span_values, word_numbers, words_of

#: Fixed value: the symbols of the contract.
SYMBOLS = np.zeros(256, dtype=bool)
SYMBOLS[list(b"#*$%&|<>")] = True
#: Grids of cutoffs, loosest first: a document is rejected when the ratio is above (or for the last one, below) it.
GRIDS: dict[str, list[int]] = {
    "symbols": [4000, 3000, 2500, 2000, 1500, 1200, 1000, 800, 600, 400, 300, 200, 150, 100, 60, 30],
    "dup_lines": [500, 300, 200, 150, 100, 70, 50, 30, 20, 10],
    "repeats": [290, 250, 200, 150, 120, 100, 80, 60, 40, 20],
    "long_words": [2000, 1500, 1300, 1200, 1100, 1000, 950, 900, 850, 800],
    "short_words": [-150, -200, -250, -300, -350, -400, -425, -450],
}


def _repeats(words: np.ndarray, first: np.ndarray, span: int) -> np.ndarray:
    """Words of each row that lie in a window of ``span`` words found twice or more in the row; words are numbers."""
    n = len(words)
    row = row_of(first)
    marks = np.zeros(n + 1, dtype=np.int64)
    if n >= span:
        at = np.arange(n - span + 1)
        at = at[row[at] == row[at + span - 1]]
        key = _fold(words, at, span)
        order = np.lexsort((key, row[at]))
        a, b = at[order][:-1], at[order][1:]
        same = (key[order][1:] == key[order][:-1]) & (row[a] == row[b])
        sure = same.copy()
        for k in range(span):
            sure &= words[np.minimum(a + k, n - 1)] == words[np.minimum(b + k, n - 1)]
        twice = np.zeros(len(at), bool)
        twice[order[1:][sure]] = True
        twice[order[:-1][sure]] = True
        for r in np.unique(row[b[same & ~sure]]).tolist():  # different windows under one key: the row is done word by word
            own = np.flatnonzero(row[at] == r)
            windows = [tuple(words[i : i + span].tolist()) for i in at[own].tolist()]
            many = Counter(windows)
            twice[own] = [many[w] > 1 for w in windows]
        np.add.at(marks, at[twice], 1)
        np.add.at(marks, at[twice] + span, -1)
    total = np.concatenate([[0], np.cumsum(np.cumsum(marks[:-1]) > 0)])
    return total[first[1:]] - total[first[:-1]]


def _fold(words: np.ndarray, at: np.ndarray, span: int) -> np.ndarray:
    key = np.zeros(len(at), np.uint64)
    for k in range(span):
        key = key * np.uint64(0x9E3779B97F4A7C15) + words[at + k].astype(np.uint64)
        key ^= key >> np.uint64(29)
    return key


def _equal_lines(raw: bytes, s: np.ndarray, e: np.ndarray, row: np.ndarray, rows: int, key: np.ndarray) -> np.ndarray:
    """Lines of each row that equal an earlier one of the row; those that one key brings together are compared."""
    order = np.lexsort((key, row))
    again = np.append(False, (key[order][1:] == key[order][:-1]) & (row[order][1:] == row[order][:-1])) if len(row) else np.zeros(0, bool)
    bad = {int(row[order[i]]) for i in np.flatnonzero(again) if raw[s[order[i]] : e[order[i]]] != raw[s[order[i - 1]] : e[order[i - 1]]]}
    found = np.bincount(row[order][again], minlength=rows).astype(np.int64) if len(row) else np.zeros(rows, np.int64)
    for r in bad:  # different lines under one key
        own = [raw[a:b] for a, b in zip(s[row == r].tolist(), e[row == r].tolist(), strict=True)]
        found[r] = len(own) - len(set(own))
    return found


def counts(data: np.ndarray, offs: np.ndarray, span: int = 8) -> dict[str, np.ndarray]:
    """The base counts of every row."""
    s, e, first = words_of(data, offs)
    upto = lambda flags: np.concatenate([[0], np.cumsum(flags, dtype=np.int64)])
    heads, signs = upto((data & 0xC0) != 0x80), upto(SYMBOLS[data])
    chars = upto(heads[e] - heads[s])
    ls, le, line_first = lines_of(data, offs)
    row = row_of(line_first)
    filled = np.searchsorted(s, le) > np.searchsorted(s, ls)
    ls, le, row = ls[filled], le[filled], row[filled]
    return {
        "n_words": np.diff(first).astype(np.int64),
        "word_chars": chars[first[1:]] - chars[first[:-1]],
        "n_symbols": signs[offs[1:]] - signs[offs[:-1]],
        "n_dup_lines": _equal_lines(data.tobytes(), ls, le, row, len(offs) - 1, span_values(data, ls, le)),
        "n_repeat_words": _repeats(word_numbers(data, s, e, offs), first, span).astype(np.int64),
    }


def base_counts(docs: DataFrame, stratum: str = "lang") -> DataFrame:
    """doc_id, stratum (null where the table has no such column) and the base counts of every row."""
    ship(docs.sparkSession)
    own = F.col(stratum).cast("string") if stratum in docs.columns else F.lit(None).cast("string")

    def run(batches):
        for rows, data, offs in blocks(batches):
            found = counts(data, offs)
            yield pa.RecordBatch.from_arrays([rows.column("doc_id"), rows.column("stratum"), *map(pa.array, found.values())], names=["doc_id", "stratum", *found])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", own.alias("stratum"), "text").mapInArrow(run, f"doc_id {kind}, stratum string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long")


def ratios() -> dict:
    words = F.greatest(F.col("n_words"), F.lit(1))
    whole = lambda top: F.floor(top / words).cast("long")
    return {
        "symbols": whole(F.col("n_symbols") * 1000),
        "dup_lines": whole(F.col("n_dup_lines") * 1000),
        "repeats": whole(F.col("n_repeat_words") * 1000),
        "long_words": whole(F.col("word_chars") * 100),
        "short_words": -whole(F.col("word_chars") * 100),
    }


def at_most(k: int, n: int, p: float) -> float:
    """Chance of k or fewer in n draws of chance p: the exact binomial tail."""
    if k >= n:
        return 1.0
    base = math.lgamma(n + 1)
    return math.fsum(math.exp(base - math.lgamma(i + 1) - math.lgamma(n - i + 1) + i * math.log(p) + (n - i) * math.log1p(-p)) for i in range(k + 1))


def rejected(steps: np.ndarray, setting: dict[str, int]) -> np.ndarray:
    """Rows that a setting rejects: a rule at notch k rejects what exceeds its k loosest cutoff."""
    out = np.zeros(len(steps), bool)
    for i, (rule, grid) in enumerate(GRIDS.items()):
        if setting.get(rule):
            out |= steps[:, i] > len(grid) - setting[rule]
    return out


def lay_path(steps: np.ndarray, good: np.ndarray, bad: np.ndarray, most: float) -> list[dict[str, int]]:
    """Ever stricter settings by their gain on the given counts, until no cutoff gains or too many good ones are lost."""
    path, setting = [], dict.fromkeys(GRIDS, 0)
    goods, bads = max(1, good.sum()), max(1, bad.sum())
    while True:
        gone = rejected(steps, setting)
        best, step = 0.0, None
        for rule, grid in GRIDS.items():
            for notch in range(setting[rule] + 1, len(grid) + 1):
                new = rejected(steps, setting | {rule: notch}) & ~gone
                caught, lost = bad[new].sum() / bads, good[new].sum() / goods
                if caught - lost > best + 1e-12:
                    best, step = caught - lost, {rule: notch}
        if step is None:
            return path
        setting = setting | step
        if good[rejected(steps, setting)].sum() / goods > most:
            return path
        path.append(setting)


def last_proven(path: list[dict[str, int]], steps: np.ndarray, good: np.ndarray, risk: float, level: float) -> dict[str, int]:
    """The strictest setting of the path up to which every test holds on the given counts."""
    proven: dict[str, int] = {}
    for setting in path:
        if at_most(int(good[rejected(steps, setting)].sum()), int(good.sum()), risk) > level:
            break
        proven = setting
    return proven


def pick(table: pd.DataFrame, risk: float, level: float) -> list[tuple[str, int]]:
    """(rule, cutoff) of one stratum from its counts: a column of steps a rule, lays (whether to lay the path with), good, bad."""
    lays = table["lays"].to_numpy(bool)
    steps, good, bad = table[list(GRIDS)].to_numpy(np.int64), table["good"].to_numpy(), table["bad"].to_numpy()
    path = lay_path(steps[lays], good[lays], bad[lays], 2 * risk)
    proven = last_proven(path, steps[~lays], good[~lays], risk, level)
    return [(rule, GRIDS[rule][notch - 1]) for rule, notch in proven.items() if notch]


def lays():
    """A third of the documents, by a hash of their id, lay the path; the others test it."""
    return F.pmod(F.xxhash64("doc_id", F.lit(3)), F.lit(3)) == 0


def cutoffs(counted: DataFrame, labels: DataFrame, label: str = "quality", risk: float = 0.05, error: float = 0.05) -> DataFrame:
    """One row per stratum and rule that has a cutoff: stratum, rule, cutoff.

    In every stratum at most the share ``risk`` of good documents is rejected, in all of them at once with
    chance 1 - ``error``.  A stratum reaches one task as counts by steps, fewer than the product of the grids.
    """
    passed = counted.filter(~base_failed())
    steps = [sum(((value > F.lit(c)).cast("int") for c in GRIDS[rule]), F.lit(0)).alias(rule) for rule, value in ratios().items()]
    marked = labels.filter(F.col(label).isin(0, 1)).select("doc_id", F.col(label).alias("_label"))
    seen = passed.join(marked, "doc_id").select("stratum", lays().alias("lays"), "_label", *steps)
    marks = [F.sum(F.when(F.col("_label") == value, 1).otherwise(0)).alias(name) for name, value in (("good", 1), ("bad", 0))]
    met = keep(seen.groupBy("stratum", "lays", *GRIDS).agg(*marks), "met")
    level = error / max(1, met.select("stratum").distinct().count())

    def choose(table: pd.DataFrame) -> pd.DataFrame:
        ordered = table.sort_values(["lays", *GRIDS], kind="stable")
        found = pick(ordered, risk, level)
        return pd.DataFrame({"stratum": pd.Series([table["stratum"].iloc[0]] * len(found), dtype=object), "rule": pd.Series([r for r, _ in found], dtype=object), "cutoff": pd.Series([c for _, c in found], dtype="int64")})

    return keep(met.groupBy("stratum").applyInPandas(choose, "stratum string, rule string, cutoff long"), "cutoffs")


def base_failed():
    return (F.col("n_words") < 20) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 30)


@written("rules")
def judge(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """doc_id, n_words, the base counts, base_failed and kept."""
    counted = keep(base_counts(docs), "counted")
    chosen = cutoffs(counted, labels, **options)
    wide = keep(chosen.groupBy("stratum").agg(*(F.max(F.when(F.col("rule") == rule, F.col("cutoff"))).alias(f"_{rule}") for rule in GRIDS)), "wide")
    near = small_or_shuffled(wide, 100_000)
    met = counted.join(near, counted["stratum"].eqNullSafe(near["stratum"]), "left")
    broken = sum((F.coalesce(value > F.col(f"_{rule}"), F.lit(False)).cast("int") for rule, value in ratios().items()), F.lit(0)) > 0
    return met.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", base_failed().alias("base_failed"), (~base_failed() & ~broken).alias("kept"))

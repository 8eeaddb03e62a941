"""Quality rules: a decision list learned from labelled statistics.

Sequential covering: a conjunction of thresholds is grown by information gain on some folds of the labelled
rows, pruned and judged on the fold left out, kept if it is precise there, and the rows it covers are removed
before the next.  The list is emitted as one ordered Spark conditional expression over the columns of ``textstats``.

Defined results: null and empty texts have zero statistics and fail the base rule; a text may be as long as a row can
be and is counted whole; with too few labels the list is empty and only the base rule judges; of equally good
conditions the first feature's lowest threshold wins, and of rows labelled twice one label; repeated rows are judged
alike; an empty table gives an empty result; extra columns are ignored by ``judge`` and kept by ``reject``.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, functions as F

from .textstats import COUNTS, FEATURES, feature_columns, matrix, midpoints, training_counts, with_counts

TRAINING_ROWS = 20_000


@dataclass(frozen=True)
class Rule:
    """Rejects a document that meets every condition: (feature, '<=' or '>', threshold).  Judged on rows kept out of growing."""

    conditions: tuple[tuple[str, str, float], ...]
    precision: float
    covered: int

    def covers(self, x: np.ndarray) -> np.ndarray:
        return _covers(self.conditions, x)

    def column(self) -> Column:
        at, out = feature_columns(), F.lit(True)
        for name, op, value in self.conditions:
            out = out & (at[name] <= value if op == "<=" else at[name] > value)
        return out

    def __str__(self) -> str:
        return " and ".join(f"{n} {op} {v:.6g}" for n, op, v in self.conditions)


def _covers(conditions, x: np.ndarray) -> np.ndarray:
    out = np.ones(len(x), bool)
    for name, op, value in conditions:
        column = x[:, FEATURES.index(name)]
        out &= column <= value if op == "<=" else column > value
    return out


def _best_condition(x: np.ndarray, bad: np.ndarray, thresholds: list[np.ndarray], feature: int) -> tuple[float, tuple[str, str, float] | None]:
    """The condition on one feature with the most information gained on bad rows, and that gain."""
    n, n_bad, at = len(x), bad.sum(), thresholds[feature]
    best = 1e-9, None
    if not len(at) or not n_bad:
        return best
    before = np.log2(n_bad / n)
    slots = np.searchsorted(at, x[:, feature], "left")
    below, below_bad = (np.bincount(slots, w, len(at) + 1).cumsum()[:-1] for w in (None, bad))
    for op, count, good in (("<=", below, below_bad), (">", n - below, n_bad - below_bad)):
        gain = np.where(good > 0, good * (np.log2(np.maximum(good, 1) / np.maximum(count, 1)) - before), 0)
        k = int(gain.argmax())
        if gain[k] > best[0]:
            best = float(gain[k]), (FEATURES[feature], op, float(at[k]))
    return best


def _grow(x: np.ndarray, bad: np.ndarray, thresholds: list[np.ndarray], longest: int, first: int | None = None) -> list[tuple[str, str, float]]:
    """Conditions added one by one by information gain; the first one on feature ``first`` if given."""
    conditions: list[tuple[str, str, float]] = []
    while len(conditions) < longest and bad.any() and not bad.all():
        features = [first] if first is not None and not conditions else range(len(FEATURES))
        found = max((_best_condition(x, bad, thresholds, f) for f in features), key=lambda r: r[0])[1]
        if found is None:
            break
        conditions.append(found)
        inside = _covers([found], x)
        x, bad = x[inside], bad[inside]
    return conditions


def learn(x: np.ndarray, bad: np.ndarray, fold: np.ndarray, precise: float = 0.9, least: int = 5, longest: int = 4, most: int = 12, starts: int = 6) -> list[Rule]:
    """Rules for rows marked bad.

    A round tries one candidate per starting feature, the ``starts`` most informative.  A candidate is grown once per
    fold on the other folds and judged on that fold at every length, so all rows judge rules that never saw them; the
    length that covers most bad rows beyond good ones wins (pruning).  Candidates with fewer than ``least`` such rows
    or a precision under ``precise`` are passed over; the round's best is grown again on all rows, and what it covers
    is removed.  A round without any ends the list.
    """
    thresholds = [midpoints(c, 64) for c in x.T]
    left, rules = np.ones(len(x), bool), []
    while len(rules) < most and bad[left].any():
        gains = [_best_condition(x[left], bad[left], thresholds, f)[0] for f in range(len(FEATURES))]
        best = None
        for first in np.argsort(gains, kind="stable")[::-1][:starts].tolist():
            if gains[first] <= 1e-9:
                continue
            grown = [(left & (fold == k), _grow(x[left & (fold != k)], bad[left & (fold != k)], thresholds, longest, first)) for k in np.unique(fold)]
            for length in range(1, longest + 1):
                n = good = 0
                for judge_on, conditions in grown:
                    if conditions:
                        hit = _covers(conditions[:length], x[judge_on])
                        n, good = n + int(hit.sum()), good + int(bad[judge_on][hit].sum())
                if n >= least and good >= precise * n and (best is None or (2 * good - n, -length) > best[0]):
                    best = (2 * good - n, -length), first, length, good / n, n
        if best is None:
            break
        conditions = _grow(x[left], bad[left], thresholds, best[2], best[1])
        covered = left & _covers(conditions, x)
        if not covered.any():
            break
        rules.append(Rule(tuple(conditions), best[3], best[4]))
        left &= ~covered
    return rules


def learn_from(docs: DataFrame, labels: DataFrame, most: int = TRAINING_ROWS) -> list[Rule]:
    """Rules from the labelled rows that pass the base rule, as only those ever reach the list."""
    counts, y, _ = training_counts(docs, labels, most)
    n_words, repeats = counts[:, COUNTS.index("n_words")], counts[:, COUNTS.index("n_repeat_words")]
    passed = (n_words >= 50) & (100 * repeats <= 50 * n_words)
    counts, y = counts[passed], y[passed]
    return learn(matrix(counts), y == 0, np.arange(len(y)) % 3)


def verdict(rules: list[Rule]) -> Column:
    """True unless a rule of the list rejects; the first that fits decides."""
    if not rules:
        return F.lit(True)
    out = F.when(rules[0].column(), False)
    for rule in rules[1:]:
        out = out.when(rule.column(), False)
    return out.otherwise(True)


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def judge(docs: DataFrame, labels: DataFrame, most: int = TRAINING_ROWS) -> DataFrame:
    """doc_id, the base statistics, base_failed and kept of every document."""
    rules = learn_from(docs, labels, most)
    judged = with_counts(docs.select("doc_id", "text")).withColumn("base_failed", base_failed())
    return judged.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & verdict(rules)).alias("kept"),
    )


def reject(docs: DataFrame, labels: DataFrame, most: int = TRAINING_ROWS) -> DataFrame:
    """The documents that pass, with their own columns."""
    rules = learn_from(docs, labels, most)
    packed = docs.select(F.struct("*").alias("row_of"), F.col("text").cast("string").alias("text"))
    return with_counts(packed).where(~base_failed() & verdict(rules)).select("row_of.*")

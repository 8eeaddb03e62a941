"""Quality classifier: histogram gradient-boosted trees over document statistics.

Trees are grown on binned features with logistic loss, and flattened into three arrays in which the
children of node i are 2i+1 and 2i+2, so numpy walks all rows of a batch through a tree level by level.

A forest may also see the shares of a bounded number of words, those that tell its label best in the training sample.

Defined results: null and empty texts are scored from their zero statistics; a text may be as long as a row can be and
is counted whole; with no labelled row the score is 0.5, with one class it is that class's smoothed share; of equal
gains the first feature's lowest threshold is taken; repeated rows score alike; an empty table gives an empty result;
extra columns are ignored by ``judge`` and kept by ``accept``, and ``score`` replaces a column named like its output.
Labels, lang, source and doc_id are never inputs.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from .textstats import COUNTS, count_rows, count_texts, inputs, midpoints, telling_terms, training_counts

PREDICT_AT = 0.7
#: The classifier is fitted on at most so many labelled rows.
TRAINING_ROWS = 20_000


@dataclass(frozen=True)
class Forest:
    start: float
    feature: np.ndarray  # trees x inner nodes
    threshold: np.ndarray
    value: np.ndarray  # trees x leaves
    terms: tuple[str, ...] = ()

    def score(self, x: np.ndarray) -> np.ndarray:
        margin = np.full(len(x), self.start)
        rows, inner = np.arange(len(x)), self.feature.shape[1]
        for feature, threshold, value in zip(self.feature, self.threshold, self.value, strict=True):
            node = np.zeros(len(x), np.int64)
            while len(node) and node[0] < inner:
                node = 2 * node + 1 + (x[rows, feature[node]] > threshold[node])
            margin += value[node - inner]
        return 1 / (1 + np.exp(-margin))


def fit(x: np.ndarray, y: np.ndarray, trees: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 64, ridge: float = 1.0, least: int = 10) -> Forest:
    inner = 2**depth - 1
    share = (y.sum() + 0.5) / (len(y) + 1)
    start = float(np.log(share / (1 - share)))
    if not trees or len(y) < 2 * least or y.min() == y.max():
        return Forest(start, np.zeros((0, inner), np.int64), np.zeros((0, inner)), np.zeros((0, inner + 1)))
    edges = [midpoints(c, bins) for c in x.T]
    binned = [np.searchsorted(e, c, "left") for e, c in zip(edges, x.T, strict=True)]  # bin b holds values <= edges[b]
    margin, grown = np.full(len(y), start), []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-margin))
        gradient, weight = y - p, p * (1 - p)
        node = np.zeros(len(y), np.int64)
        feature, threshold = np.zeros(inner, np.int64), np.full(inner, np.inf)
        for level in range(depth):
            first, width = 2**level - 1, 2**level
            local = node - first
            best = np.full(width, 1e-9)
            for f, (b, e) in enumerate(zip(binned, edges, strict=True)):
                if not len(e):
                    continue
                slot, n = local * (len(e) + 1) + b, width * (len(e) + 1)
                g, h, c = (np.bincount(slot, w, n).reshape(width, -1).cumsum(1) for w in (gradient, weight, None))
                left_g, left_h, left_n = g[:, :-1], h[:, :-1], c[:, :-1]
                all_g, all_h, all_n = g[:, -1:], h[:, -1:], c[:, -1:]
                gain = left_g**2 / (left_h + ridge) + (all_g - left_g) ** 2 / (all_h - left_h + ridge) - all_g**2 / (all_h + ridge)
                gain[(left_n < least) | (all_n - left_n < least)] = 0
                at = gain.argmax(1)
                top = gain[np.arange(width), at]
                for k in np.nonzero(top > best)[0]:
                    best[k], feature[first + k], threshold[first + k] = top[k], f, e[at[k]]
            node = 2 * node + 1 + (x[np.arange(len(y)), feature[node]] > threshold[node])
        leaf = node - inner
        value = rate * np.bincount(leaf, gradient, inner + 1) / (np.bincount(leaf, weight, inner + 1) + ridge)
        margin += value[leaf]
        grown.append((feature, threshold, value))
    return Forest(start, *map(np.array, zip(*grown, strict=True)))


def train(docs: DataFrame, labels: DataFrame, most: int = TRAINING_ROWS, label: str = "quality", terms: int = 0) -> Forest:
    """A forest for a column of ``labels``; its score tells how likely label 1 is.

    One that is to see ``terms`` words, and finds none that tell, has no trees: its score is label 1's share.
    """
    words = telling_terms(docs, labels, most, label, terms) if terms else ()
    x, y, _ = training_counts(docs, labels, most, label, words)
    return replace(fit(inputs(x), y.astype(float), trees=0 if terms and not words else 60), terms=words)


def _seen_by(forests: dict[str, Forest]) -> tuple[tuple[str, ...], dict[str, list[int]]]:
    """The terms of all forests, and which counts each of them sees."""
    terms = tuple(dict.fromkeys(t for f in forests.values() for t in f.terms))
    return terms, {name: [*range(len(COUNTS)), *(len(COUNTS) + terms.index(t) for t in f.terms)] for name, f in forests.items()}


def score_all(docs: DataFrame, forests: dict[str, Forest]) -> DataFrame:
    """All columns of docs and a score column per forest (columns of those names are replaced); texts are read once."""
    kept = docs.drop(*forests)
    names = kept.columns
    terms, columns = _seen_by(forests)

    def run(batches):
        for batch in batches:
            rows = count_rows(batch, terms=terms)
            scores = [pa.array(f.score(inputs(rows[:, columns[name]])), pa.float64()) for name, f in forests.items()]
            yield pa.RecordBatch.from_arrays([*batch.columns, *scores], [*names, *forests])

    return kept.mapInArrow(run, kept.withColumns({name: F.lit(0.0) for name in forests}).schema)


def score(docs: DataFrame, forest: Forest, out: str = "score") -> DataFrame:
    """All columns of docs and a score column (one of that name is replaced)."""
    return score_all(docs, {out: forest})


def accept(docs: DataFrame, forest: Forest, least: float, refuse: tuple[Forest, float] | None = None) -> DataFrame:
    """The documents that score at least ``least``, and under ``refuse``'s bound by its forest, with their own columns.

    Only texts go to Python, once, and only verdicts come back: rows stay where Spark can spill them.
    """
    forests = {"score": forest} | ({"refused": refuse[0]} if refuse else {})
    terms, columns = _seen_by(forests)

    def verdicts(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for texts in batches:
            rows = count_texts(texts, terms)
            scores = {name: f.score(inputs(rows[:, columns[name]])) for name, f in forests.items()}
            yield pa.array((scores["score"] >= least) & ((scores["refused"] < refuse[1]) if refuse else True))

    return docs.where(F.arrow_udf(verdicts, "boolean")(F.col("text").cast("string")))


def judge(docs: DataFrame, labels: DataFrame, most: int = TRAINING_ROWS) -> DataFrame:
    """doc_id, held_out, score, predicted of every document."""
    scored = score(docs.select("doc_id", "text"), train(docs, labels, most)).select("doc_id", "score")
    return scored.select(
        "doc_id", F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 4 == 2, F.lit(False)).alias("held_out"), "score",
        (F.col("score") >= PREDICT_AT).cast("int").alias("predicted"),
    )

"""Statistics of whole texts, shared by the quality operators.

Words are runs of characters other than space and U+0009 to U+000D.  Null and empty texts have zeros.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.types import LongType, StructField, StructType

COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_digits", "n_exclaim", "n_bars", "n_distinct", "n_wide", "n_punct"]
#: Ratios that models see: name, numerator, denominator.  A zero denominator gives zero.
RATIOS = [
    ("word_length", "word_chars", "n_words"), ("symbol_share", "n_symbols", "word_chars"), ("dup_line_share", "n_dup_lines", "n_lines"),
    ("repeat_share", "n_repeat_words", "n_words"), ("upper_share", "n_upper", "word_chars"), ("digit_share", "n_digits", "word_chars"),
    ("exclaim_share", "n_exclaim", "n_words"), ("bar_share", "n_bars", "n_words"), ("distinct_share", "n_distinct", "n_words"),
    ("line_share", "n_lines", "n_words"), ("wide_share", "n_wide", "word_chars"), ("punct_share", "n_punct", "word_chars"),
]
FEATURES = ["n_words", *(name for name, _, _ in RATIOS)]
_SYMBOLS = np.frombuffer(b"#*$%&|<>", np.uint8)
_SPACES = np.array([32, 9, 10, 11, 12, 13])
_PUNCT = np.frombuffer(b".,;:?", np.uint8)


def repeated_words(words: list[bytes]) -> tuple[int, int]:
    """How many words lie in a 3-word window found at least twice, and how many distinct words there are."""
    index: dict[bytes, int] = {}
    codes = np.fromiter((index.setdefault(w, len(index)) for w in words), np.int64, len(words))
    if len(words) < 4:
        return 0, len(index)
    pairs, m = codes[:-1] * len(index) + codes[1:], len(index)
    if m > 2_000_000:  # three codes no longer fit 63 bits
        pairs = np.unique(pairs, return_inverse=True)[1]
    windows = pairs[:-1] * m + codes[2:]
    _, at, found = np.unique(windows, return_inverse=True, return_counts=True)
    twice = found[at] >= 2
    marked = np.zeros(len(words), bool)
    for k in range(3):
        marked[k : k + len(twice)] |= twice
    return int(marked.sum()), m


def counts(text: str | None) -> tuple[int, ...]:
    """In the order of COUNTS."""
    data = (text or "").encode()
    seen = np.bincount(np.frombuffer(data, np.uint8), minlength=256)
    points = len(data) - int(seen[0x80:0xC0].sum())
    words = data.split()
    lines = [x for x in data.split(b"\n") if x.strip()]
    repeats, distinct = repeated_words(words)
    return (
        len(words), points - int(seen[_SPACES].sum()), int(seen[_SYMBOLS].sum()), len(lines) - len(set(lines)), repeats, len(lines),
        int(seen[65:91].sum()), int(seen[48:58].sum()), int(seen[33]), int(seen[124]), distinct, int(seen[0xC0:].sum()), int(seen[_PUNCT].sum()),
    )


def term_counts(text: str | None, index: dict[str, int]) -> list[int]:
    """How often each term of ``index`` is a word of the text; A-Z are lower-cased."""
    out = [0] * len(index)
    words = (text or "").encode().lower().split()
    for word in filter({t.encode(): None for t in index}.__contains__, words):
        out[index[word.decode()]] += 1
    return out


def matrix(rows: np.ndarray) -> np.ndarray:
    """Counts (rows x COUNTS) to model inputs (rows x FEATURES)."""
    at = {name: rows[:, i].astype(float) for i, name in enumerate(COUNTS)}
    return np.column_stack([at["n_words"], *(np.divide(at[a], at[b], out=np.zeros(len(rows)), where=at[b] > 0) for _, a, b in RATIOS)])


def inputs(rows: np.ndarray) -> np.ndarray:
    """Counts and, behind them, term counts to model inputs: the ratios, then the terms' shares of all words."""
    n = rows[:, COUNTS.index("n_words")].astype(float)[:, None]
    terms = rows[:, len(COUNTS) :].astype(float)
    return np.hstack([matrix(rows), np.divide(terms, n, out=np.zeros(terms.shape), where=n > 0)])


def midpoints(column: np.ndarray, bins: int) -> np.ndarray:
    """Thresholds near the quantiles, halfway to the next value seen, so that none sits on a value."""
    seen = np.unique(column)
    if len(seen) < 2:
        return np.zeros(0)
    at = np.searchsorted(seen, np.unique(np.quantile(column, np.linspace(0, 1, bins + 1)[1:-1], method="lower")))
    at = np.minimum(at, len(seen) - 2)
    return np.unique((seen[at] + seen[at + 1]) / 2)


def feature_columns() -> dict:
    """The model inputs as Spark expressions over the columns of COUNTS."""
    return {"n_words": F.col("n_words").cast("double")} | {n: F.when(F.col(b) > 0, F.col(a).cast("double") / F.col(b)).otherwise(0.0) for n, a, b in RATIOS}


def count_texts(texts: pa.Array, terms: tuple[str, ...] = ()) -> np.ndarray:
    index = {t: i for i, t in enumerate(terms)}
    rows = [(*counts(t), *(term_counts(t, index) if terms else ())) for t in (x.as_py() for x in texts)]
    return np.array(rows, np.int64).reshape(-1, len(COUNTS) + len(terms))


def count_rows(batch: pa.RecordBatch, name: str = "text", terms: tuple[str, ...] = ()) -> np.ndarray:
    return count_texts(batch.column(batch.schema.get_field_index(name)), terms)


def with_counts(docs: DataFrame, text: str = "text", terms: tuple[str, ...] = ()) -> DataFrame:
    """All columns but the text, then COUNTS, then term_0, term_1 ..."""
    names = [*COUNTS, *(f"term_{i}" for i in range(len(terms)))]
    kept = [c for c in docs.columns if c != text and c not in names]
    schema = StructType([*(f for f in docs.schema if f.name in kept), *(StructField(c, LongType()) for c in names)])

    def run(batches):
        for batch in batches:
            rows = count_rows(batch, text, terms)
            yield pa.RecordBatch.from_arrays([*(batch.column(batch.schema.get_field_index(c)) for c in kept), *(pa.array(x) for x in rows.T)], [*kept, *names])

    return docs.select(*(F.col(f"`{c}`") for c in kept), text).mapInArrow(run, schema)


def training_sample(labels: DataFrame, most: int, label: str = "quality") -> DataFrame:
    """doc_id and label of at most ``most`` labelled rows outside the held-out fold, in order of a hash of doc_id."""
    fold = F.crc32(F.col("doc_id").cast("string")) % 4
    known = labels.where((fold != 2) & F.col(label).isNotNull()).select("doc_id", F.col(label).cast("int").alias("label")).dropDuplicates(["doc_id"])
    return known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)


def training_counts(docs: DataFrame, labels: DataFrame, most: int, label: str = "quality", terms: tuple[str, ...] = ()) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Counts and term counts, labels and doc_ids of the training sample."""
    sample = training_sample(labels, most, label)
    rows = with_counts(docs.select("doc_id", "text").join(F.broadcast(sample), "doc_id").select("doc_id", "label", "text"), terms=terms).toArrow()  # at most `most` ids are broadcast
    names = [*COUNTS, *(f"term_{i}" for i in range(len(terms)))]
    x = np.column_stack([rows[c].to_numpy() for c in names]) if rows.num_rows else np.zeros((0, len(names)), np.int64)
    order = np.argsort(rows["doc_id"].to_numpy(), kind="stable")
    return x[order], rows["label"].to_numpy()[order], rows["doc_id"].to_numpy()[order]


def telling_terms(docs: DataFrame, labels: DataFrame, most: int, label: str, terms: int, least: int = 5, telling: float = 40.0) -> tuple[str, ...]:
    """The words whose presence in the training sample's texts tells label 1 best, by their chi-squared statistic.

    ``telling``: the statistic below which a word may be there by chance, among as many as a language has.
    """
    sample = training_sample(labels, most, label)
    lower = F.translate(F.coalesce("text", F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    texts = docs.select("doc_id", "text").join(F.broadcast(sample), "doc_id").select("label", F.array_distinct(F.split(lower, r"[\x20\x09-\x0D]+")).alias("words"))  # at most `most` ids are broadcast
    total, positive = texts.agg(F.count("*"), F.coalesce(F.sum("label"), F.lit(0))).first()
    if not positive or positive == total:
        return ()
    seen = texts.select("label", F.explode("words").alias("word")).where("word != ''").groupBy("word").agg(F.count("*").alias("n"), F.sum("label").alias("hits"))
    expected = F.col("n") * (positive / total)
    chi = (F.col("hits") - expected) ** 2 / (expected * (1 - positive / total))
    found = seen.where((F.col("n") >= least) & (F.col("hits") > expected) & (chi >= telling)).orderBy(F.desc(F.round(chi, 6)), "word").limit(terms)
    return tuple(r["word"] for r in found.select("word").collect())  # at most `terms` words

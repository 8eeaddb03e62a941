"""Documents to packed training sequences in five stages; each stage's rows are written and reread by the next."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]
#: A document is rejected by the classifier below this score, where its own verdict is 0, and from this score of the one for toxic text.
REJECTS_BELOW, REJECTS_TOXIC_FROM = 0.7, 0.5
#: The classifier for toxic text also sees the shares of so many words.
TERMS = 32


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that neither the base rule nor the learned decision list rejects.

    Null and empty texts fail the base rule and go; equal rows are judged alike; no documents give none; all columns stay.
    """
    from setplan.llm import decision_list

    return decision_list.reject(docs, _table(spark, sf_dir, "labels"))


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the boosted trees find good enough, and that the trees for toxic text do not reject.

    Both forests learn from the labelled rows, outside the held-out fold, of the whole table and not only of what the
    stage before left.  Null and empty texts are scored from zero statistics; equal rows are judged alike; no documents
    give none; all columns stay, whatever their names.
    """
    from setplan.llm import boosting

    known, labels = _table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels")
    toxic = boosting.train(known, labels, label="toxic", terms=TERMS)
    return boosting.accept(docs, boosting.train(known, labels), REJECTS_BELOW, (toxic, REJECTS_TOXIC_FROM))


def exact_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of equal texts: the longest, then the smallest doc_id.

    Null counts as empty; of repeated rows one stays; no documents give none; all columns stay, whatever their names.
    """
    from setplan.llm import exact_dedup

    return exact_dedup.deduplicate(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, the smallest doc_id, of each group linked by five-word shingles at 0.8.

    Documents without words all stay; of repeated rows one stays; no documents give none; all columns stay.
    """
    from setplan.llm import near_dedup

    return near_dedup.representatives(docs, size=5, percent=80)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their places in sequences of 2048 tokens.

    Null counts as empty, which is the end id alone; repeated rows are packed each; no documents give no pieces.
    """
    from setplan import _tokenizer_assets

    from setplan.llm import packing

    return packing.pack_documents(docs, _tokenizer_assets.path("byte_bpe_50k.json"), end_id=0, capacity=2048)


STAGES: list[tuple[str, Stage]] = [
    ("quality_rules", quality_rules),
    ("quality_classifier", quality_classifier),
    ("exact_dedup", exact_duplicates),
    ("near_dedup", near_duplicates),
    ("best_fit_packing", pack_sequences),
]

#: The learned stages cannot be written in SQL; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    from setplan.scratch import staged

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = staged(stage(spark, docs, sf_dir), name)
    return docs

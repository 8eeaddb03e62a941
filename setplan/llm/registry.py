"""Queries of the ten operators and of the pipeline, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import boosting, bpe, chat_format, decision_list, exact_dedup, license_scan, near_dedup, packing, token_store, url_rules
from .scratch import new_path, staged


def _tokenizer(name: str) -> str:
    from setplan import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    store = new_path(spark, "tokens")
    token_store.write(_table(spark, sf_dir, "documents"), store, _tokenizer("word_bpe_49k.json"), end_id=1)
    return token_store.summarize(spark, store)


def op2_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_rules.judge(_table(spark, sf_dir, "pages"), url_rules.rule_table(spark, url_rules.RULES))


def op3_tree_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip_digests(_table(spark, sf_dir, "documents"), _tokenizer("word_bpe_49k.json"))


def op4_quality_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return boosting.judge(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op5_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.scan(_table(spark, sf_dir, "documents"), license_scan.template_table(spark))


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.judge(_table(spark, sf_dir, "documents"))


def op7_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    said = "</s>[INST] ok [/INST]"
    extra = spark.createDataFrame([(-1, 0, "user", said), (-1, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    rows = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(extra)
    return chat_format.read_back(staged(chat_format.format_chats(rows), "chats"))


def op8_decision_list(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decision_list.judge(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op9_best_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(_table(spark, sf_dir, "documents"), _tokenizer("byte_bpe_50k.json"), end_id=0, capacity=2048)


def op10_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.judge(_table(spark, sf_dir, "documents"), size=4, percent=80)


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    steps = [op1_token_store, op2_url_rules, op3_tree_bpe, op4_quality_forest, op5_license_scan, op6_exact_dedup, op7_chat_format, op8_decision_list, op9_best_fit, op10_near_dedup, pipeline]
    return {f.__name__: f for f in steps}


def oracle_sql() -> dict[str, str]:
    return {"op2_url_rules": url_rules.SQL, "op6_exact_dedup": exact_dedup.SQL}

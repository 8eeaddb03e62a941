import corpus_pipeline
from setplan.llm import boosting
from setplan.llm.scratch import staged


def test_second_stage_rejects_what_the_classifier_predicts_bad(spark, sf):
    """At the operator's own verdict, by a forest that learned from the whole table."""
    assert corpus_pipeline.REJECTS_BELOW == boosting.PREDICT_AT
    whole = spark.read.parquet(f"{sf}/documents.parquet")
    docs = staged(corpus_pipeline.quality_rules(spark, whole, sf), "ruled")
    judged = boosting.judge(whole, spark.read.parquet(f"{sf}/labels.parquet")).where("predicted = 0").collect()
    kept = {r["doc_id"] for r in corpus_pipeline.quality_classifier(spark, docs, sf).collect()}
    assert not kept & {r["doc_id"] for r in judged}

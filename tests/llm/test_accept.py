"""The pipeline's classifier moves texts once, and rows not at all."""

import contextlib
import io

from pyspark.sql import functions as F

from setplan.llm import boosting


def test_accept_keeps_rows_in_spark(spark, sf):
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    odd = docs.limit(1).select(F.lit(-1).cast("long").alias("doc_id"), F.lit(None).cast("string").alias("text"), "lang", "source", "n_chars")
    docs = docs.unionByName(odd).withColumn("score", F.lit("own")).withColumnRenamed("source", "row_of")
    good, toxic = boosting.train(docs, labels), boosting.train(docs, labels, label="toxic", terms=8)
    kept = boosting.accept(docs, good, 0.7, (toxic, 0.5))
    with contextlib.redirect_stdout(said := io.StringIO()):
        kept.explain()
    assert "MapInArrow" not in said.getvalue()
    scored = boosting.score_all(docs.select("doc_id", "text"), {"good": good, "toxic": toxic}).where("good >= 0.7 and toxic < 0.5").select("doc_id")
    assert kept.columns == docs.columns
    assert sorted(map(tuple, kept.collect())) == sorted(map(tuple, docs.join(scored, "doc_id").select(*docs.columns).collect()))
    assert boosting.accept(docs, good, 0.7).count() >= kept.count() and kept.count() > 0

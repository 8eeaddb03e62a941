import numpy as np

import corpus_pipeline
from setplan.llm import boosting, decision_list, textstats
from setplan.llm.scratch import staged


def test_stages_keep_the_schema_and_take_effect(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, before = docs.columns, docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = staged(stage(spark, docs, sf), name)
        assert docs.columns == columns
        after = docs.count()
        assert 0 < after <= before
        before = after
    pieces = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert pieces.select("doc_id").distinct().count() == before
    assert pieces.groupBy("sequence_id").agg({"length": "sum"}).where("`sum(length)` > 2048").count() == 0


def test_run_equals_brute_force(spark, sf):
    """The stages again, one after another, in plain Python over the same learned models."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    rows = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    rules = decision_list.learn_from(docs, labels)

    def stats(texts):
        return textstats.matrix(np.array([textstats.counts(t) for t in texts]))

    x = stats(rows.values())
    good = []
    for i, (doc, text) in enumerate(rows.items()):
        c = textstats.counts(text)
        if c[0] >= 50 and 100 * c[4] <= 50 * c[0] and not any(r.covers(x[i : i + 1])[0] for r in rules):
            good.append(doc)
    scores = boosting.train(docs, labels).score(stats([rows[d] for d in good]))
    toxic = boosting.train(docs, labels, label="toxic", terms=corpus_pipeline.TERMS)
    shares = [[rows[d].lower().split().count(t) / max(1, len(rows[d].split())) for t in toxic.terms] for d in good]
    refused = toxic.score(np.hstack([stats([rows[d] for d in good]), np.array(shares).reshape(len(good), -1)]))
    good = [d for d, s, t in zip(good, scores, refused, strict=True) if s >= corpus_pipeline.REJECTS_BELOW and t < corpus_pipeline.REJECTS_TOXIC_FROM]
    best = {}
    for d in good:
        key = "".join(rows[d].translate(dict.fromkeys(b" \t\n\x0b\x0c\r")))
        if key not in best or (-len(rows[d]), d) < (-len(rows[best[key]]), best[key]):
            best[key] = d
    good = sorted(best.values())
    sets = {}
    for d in good:
        w = rows[d].encode().lower().split()
        sets[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)}
    up = {d: d for d in good}

    def root(d):
        while up[d] != d:
            d = up[d]
        return d

    for i, a in enumerate(good):
        for b in good[:i]:
            if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                p, q = root(a), root(b)
                up[max(p, q)] = min(p, q)
    want = {d for d in good if root(d) == d}
    assert {r["doc_id"] for r in corpus_pipeline.run(spark, sf).collect()} == want


def test_stages_take_hard_rows(spark, sf, edge, nothing):
    for docs in (edge, nothing):
        for _, stage in corpus_pipeline.STAGES[:-1]:
            assert stage(spark, docs, sf).columns == docs.columns
        assert corpus_pipeline.STAGES[-1][1](spark, docs, sf).count() >= docs.count()


def test_every_filter_removes_rows_and_keeps_clean_ones(spark):
    sf = "/root/testdata/sf0.01"
    labels = {r["doc_id"]: r for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    before = {r["doc_id"] for r in docs.select("doc_id").collect()}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = staged(stage(spark, docs, sf), name)
        kept = {r["doc_id"] for r in docs.select("doc_id").collect()}
        assert kept < before, name
        lost = [labels[d] for d in before - kept if d in labels]
        if name == "quality_classifier":
            assert lost and not [r for r in lost if r["quality"] and not r["toxic"]]
            toxic = [d for d in before if d in labels and labels[d]["toxic"]]
            assert len([d for d in toxic if d not in kept]) > 0.7 * len(toxic)
        before = kept

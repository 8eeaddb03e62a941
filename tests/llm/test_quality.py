import random
import re
from collections import Counter

import numpy as np
import pytest

from setplan.llm import boosting, decision_list, textstats

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def _reference(text):
    words = WORD.findall(text or "")
    lines, seen, dup = (text or "").split("\n"), set(), 0
    for line in lines:
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    windows = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
    inside = set()
    for i in range(len(words) - 2):
        if windows[tuple(words[i : i + 3])] >= 2:
            inside |= {i, i + 1, i + 2}
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text or "")), dup, len(inside)


def test_counts_equal_the_definition(edge):
    rng = random.Random(1)
    texts = [r["text"] for r in edge.collect()]
    texts += ["".join(rng.choice(["a", "bé", " ", "\n", "\t", "#", "|", "漢", "a b c ", "\x0b", "\x85"]) for _ in range(rng.randint(0, 120))) for _ in range(300)]
    for t in texts:
        assert textstats.counts(t)[:5] == _reference(t)


@pytest.fixture(scope="session")
def corpus(spark):
    rng = random.Random(3)
    rows, labels = [], []
    for i in range(900):
        bad = i % 5 == 0
        words = [rng.choice("alpha beta gamma delta epsilon zeta eta theta".split()) + str(rng.randint(0, 99)) for _ in range(rng.randint(60, 200))]
        if bad:
            words = [w + rng.choice("#$%") if rng.random() < 0.5 else w for w in words]
        rows.append((i, " ".join(words)))
        labels.append((i, int(not bad)))
    return spark.createDataFrame(rows, "doc_id long, text string").repartition(3), spark.createDataFrame(labels, "doc_id long, quality int")


def test_classifier_on_held_out_rows(corpus):
    docs, labels = corpus
    rows = boosting.judge(docs, labels).join(labels, "doc_id").where("held_out").collect()
    assert len(rows) > 150 and np.mean([r["predicted"] == r["quality"] for r in rows]) > 0.97
    again = boosting.train(docs.repartition(5), labels)
    first = boosting.train(docs, labels)
    assert np.array_equal(first.threshold, again.threshold) and np.array_equal(first.feature, again.feature)


def test_flat_trees_equal_a_walk(corpus):
    docs, labels = corpus
    forest = boosting.train(docs, labels)
    x = textstats.matrix(np.array([textstats.counts(t) for t in ("a b c", "x# y# z#", "")]))
    for row, score in zip(x, forest.score(x), strict=True):
        margin = forest.start
        for f, t, v in zip(forest.feature, forest.threshold, forest.value, strict=True):
            node = 0
            while node < len(f):
                node = 2 * node + (2 if row[f[node]] > t[node] else 1)
            margin += v[node - len(f)]
        assert abs(1 / (1 + np.exp(-margin)) - score) < 1e-12


def test_decision_list(corpus):
    docs, labels = corpus
    rules = decision_list.learn_from(docs, labels)
    assert rules and all(r.precision >= 0.9 for r in rules)
    rows = decision_list.judge(docs, labels).join(labels, "doc_id").collect()
    x = textstats.matrix(np.array([textstats.counts(r["text"]) for r in docs.orderBy("doc_id").collect()]))
    rejected = np.zeros(len(x), bool)
    for rule in rules:
        rejected |= rule.covers(x)
    for r in rows:
        assert r["kept"] == (not r["base_failed"] and not rejected[r["doc_id"]])
    assert np.mean([r["kept"] == bool(r["quality"]) for r in rows]) > 0.97


def test_edges(spark, edge, nothing, corpus):
    _, labels = corpus
    none = spark.createDataFrame([], "doc_id long, quality int")
    for docs, known in ((edge, labels), (edge, none), (nothing, none)):
        scored = boosting.judge(docs, known)
        assert scored.count() == docs.count() and scored.where("score is null or score < 0 or score > 1").count() == 0
        assert decision_list.judge(docs, known).count() == docs.count()
        kept = decision_list.reject(docs, known)
        assert kept.columns == docs.columns
        assert boosting.accept(docs, boosting.train(docs, known), 0.0).columns == docs.columns
    assert sorted(boosting.score(edge.drop("score"), boosting.train(edge, labels)).columns) == sorted(edge.columns)
    assert decision_list.reject(edge, none).count() == 0


def test_fit_takes_the_best_split():
    """A tree of one level against every split of every feature on the raw values."""
    rng = np.random.default_rng(4)
    for seed in range(5):
        x = rng.normal(size=(120, 3)).round(1)
        y = (x[:, seed % 3] + rng.normal(size=120) > 0.4).astype(float)
        forest = boosting.fit(x, y, trees=1, depth=1, rate=1.0, bins=10_000, ridge=1.0, least=10)
        p = 1 / (1 + np.exp(-forest.start))
        assert np.isclose(p, (y.sum() + 0.5) / 121)
        g, h, best = y - p, p * (1 - p), None
        part = lambda rows: g[rows].sum() ** 2 / (h * rows.sum() + 1.0)
        for f in range(3):
            for a, b in zip(np.unique(x[:, f])[:-1], np.unique(x[:, f])[1:], strict=True):
                left = x[:, f] <= a
                if left.sum() >= 10 and (~left).sum() >= 10:
                    gain = part(left) + part(~left)
                    if best is None or gain > best[0] + 1e-12:
                        best = gain, f, (a + b) / 2
        assert forest.feature[0, 0] == best[1] and np.isclose(forest.threshold[0, 0], best[2])
        left = x[:, best[1]] <= best[2]
        assert np.allclose(forest.value[0], [g[left].sum() / (h * left.sum() + 1), g[~left].sum() / (h * (~left).sum() + 1)])


def test_growing_takes_the_best_condition():
    """Each condition against every threshold of every feature on the rows that the conditions before it leave."""
    rng = np.random.default_rng(5)
    for _ in range(5):
        x = np.zeros((150, len(textstats.FEATURES)))
        x[:, :4] = rng.normal(size=(150, 4)).round(1)
        bad = (x[:, 1] > 0.5) & (x[:, 2] < 0.3) | (rng.random(150) < 0.05)
        thresholds = [textstats.midpoints(c, 10_000) for c in x.T]
        inside, conditions = np.ones(150, bool), decision_list._grow(x, bad, thresholds, 3)
        assert conditions
        for name, op, value in conditions:
            n, k = inside.sum(), bad[inside].sum()
            found = []
            for f in range(4):
                for t in thresholds[f]:
                    for o in ("<=", ">"):
                        hit = inside & (x[:, f] <= t if o == "<=" else x[:, f] > t)
                        if bad[hit].sum():
                            found.append((bad[hit].sum() * (np.log2(bad[hit].sum() / hit.sum()) - np.log2(k / n)), textstats.FEATURES[f], o, t))
            top = max(f[0] for f in found)
            assert any(np.isclose(f[0], top) and f[1:] == (name, op, value) for f in found)
            inside &= decision_list._covers([(name, op, value)], x)


def test_a_list_that_passes_over_candidates():
    """Two kinds of bad rows behind one noisy feature: both are found, the noisy feature's rule is not taken."""
    rng = np.random.default_rng(6)
    n = 300
    x = np.zeros((n, len(textstats.FEATURES)))
    x[:, :3] = rng.random((n, 3))
    first, second = np.arange(n) % 15 == 0, np.arange(n) % 15 == 1
    x[first, 0] += 2
    x[second, 1] += 2
    x[np.arange(n) % 15 < 4, 2] += 2
    rules = decision_list.learn(x, first | second, np.arange(n) // 15 % 3)
    covered = np.zeros(n, bool)
    for rule in rules:
        assert rule.precision >= 0.9 and rule.covered >= 5
        covered |= rule.covers(x)
    bad = first | second  # thresholds lie at 64 quantiles, so a rule may be a row or two off
    assert covered[bad].sum() >= 36 and covered[~bad].sum() <= 4
    assert decision_list.learn(x, rng.random(n) < 0.1, np.arange(n) % 3) == []


def test_telling_terms(spark):
    rows = [(i, ("Scum and villainy " if i % 4 == 0 else "plain words ") + f"w{i % 7} w{i}") for i in range(200)]
    docs = spark.createDataFrame([*rows, (500, None), (501, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(200)], "doc_id long, toxic int")
    assert set(textstats.telling_terms(docs, labels, 1000, "toxic", 8)) == {"scum", "and", "villainy"}
    forest = boosting.train(docs, labels, label="toxic", terms=8)
    scores = {r["doc_id"]: r["score"] for r in boosting.score(docs, forest).collect()}
    assert all((scores[i] > 0.5) == (i % 4 == 0) for i in range(200)) and len(scores) == 202
    none = boosting.train(docs, labels.where("toxic = 0"), label="toxic", terms=8)
    assert none.terms == () and none.feature.shape[0] == 0
    for text in ("Scum scum, SCUM", None, ""):
        assert textstats.term_counts(text, {"scum": 0, "x": 1}) == [(text or "").lower().split().count("scum"), 0]

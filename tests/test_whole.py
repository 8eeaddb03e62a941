"""Whole jobs against brute force: what the queries cut to fit their SQL leave out."""

import itertools
import re

from setplan import registry

LONG = "donaudampfschifffahrt"


def _word_sets(rows) -> dict:
    """itemset -> (share in de, share in en), every subset of every document counted."""
    held = {"de": [], "en": []}
    for lang, text in rows:
        words = sorted(set(re.findall("[a-z]+", (text or "").lower())))
        if words and lang in held:
            held[lang].append(words)
    counts: dict = {}
    for lang, docs in held.items():
        for words in docs:
            for n in range(1, len(words) + 1):
                for s in itertools.combinations(words, n):
                    counts.setdefault("|".join(s), {"de": 0, "en": 0})[lang] += 1
    return {s: (c["de"] / len(held["de"]), c["en"] / len(held["en"])) for s, c in counts.items()}


def test_text_question_is_whole(spark, tmp_path):
    rows = [
        ("en", f"The cat and a {LONG} sat on it"), ("en", f"a cat sat and {LONG}; the dog too"), ("en", f"the cat sat, a {LONG}"), ("en", "nothing here"), ("en", "the cat sat and a dog"),
        ("de", f"die katze und das {LONG}"), ("de", "a hund"), ("de", "die katze"), ("de", "der hund"), ("de", "das haus"), ("de", "the end"), ("fr", "le chat"), ("en", None), ("de", "123"),
    ]
    spark.createDataFrame([(i, t, x) for i, (x, t) in enumerate(rows)], "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    want = {s: v for s, v in _word_sets(rows).items() if 2 * v[1] >= 1 and 5 * v[0] < 1}
    got = {r["itemset"]: (r["supp_de"], r["supp_en"]) for r in registry.queries()["ask_text_lang_whole"](spark, str(tmp_path)).collect()}
    assert got == want
    assert f"a|cat|{LONG}|sat|the" in got and "a" in got

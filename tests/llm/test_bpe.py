import hashlib
import json
import random
import zlib

import numpy as np
import pytest
from hypothesis import given, settings, strategies as st

from setplan.llm import bpe, packing, token_store
from setplan.llm.scratch import new_path

tokenizers = pytest.importorskip("setplan._tokenizer_assets")
WORD, BYTE = tokenizers.path("word_bpe_49k.json"), tokenizers.path("byte_bpe_50k.json")
OPEN = {p: (bpe.open_tokenizer(p), bpe.Encoder(p, leaf=24)) for p in (WORD, BYTE)}
MARKS = ["\u0301", "\u0323", "\u0308", "\u030c", "\u1100", "\u1161", "\u11a8", "J", "T", "W", "\uac00", "\u0323\u0301" * 9]
PIECES = [*MARKS, "a", "the", "ing", "'s", "'t", "'", "!", "!!", "é", "e\u0301", "\u0301", "Σ", "İ", " ", "\n", "\t", "  ", "\x1c", "\x85", "\xa0", "9", "ſ", "<|endoftext|>", "<|", "😀", "漢字", "\u200b", "ß", "A", "ª", "x" * 40]
texts = st.lists(st.sampled_from(PIECES), max_size=120).map("".join) | st.text(max_size=80)


@pytest.mark.parametrize("path", [WORD, BYTE])
@settings(max_examples=150, deadline=None)
@given(text=texts)
def test_encoding_equals_the_library(path, text):
    library, encoder = OPEN[path]
    want = library.encode(text, add_special_tokens=False).ids
    assert np.frombuffer(encoder.packed(text), "<u4").tolist() == want
    assert np.frombuffer(encoder.tree(text)[0], "<u4").tolist() == want
    assert bpe.tree_encode(encoder.rules, text, leaf=8, window=2) == want


@settings(max_examples=60, deadline=None)
@given(text=texts)
def test_decoding_equals_the_library(text):
    for path in (WORD, BYTE):
        library, _ = OPEN[path]
        ids = library.encode(text, add_special_tokens=False).ids
        assert bpe.Decoder(path).text(ids) == library.decode(ids, skip_special_tokens=False)


def test_long_unsplit_text():
    library, encoder = OPEN[WORD]
    text = "".join(chr(97 + i * i % 26) for i in range(20_000))
    assert np.frombuffer(encoder.packed(text), "<u4").tolist() == library.encode(text, add_special_tokens=False).ids


@pytest.mark.parametrize("path", [WORD, BYTE])
def test_composed_marks_across_cuts(path):
    """Long runs without white space whose letters and marks compose, reorder and change case across every cut."""
    library, _ = OPEN[path]
    encoder, rng = bpe.Encoder(path, leaf=1024), random.Random(7)
    for _ in range(25):
        letters = rng.choice(["aeioujJTW\u0130\u03a3\u017f", "\uac00\ub098\u1100", "abc"])
        text = "".join(rng.choice(letters) + "".join(rng.choices(MARKS, k=rng.choice([0, 0, 1, 2, 5]))) for _ in range(rng.randint(600, 2500)))
        want = library.encode(text, add_special_tokens=False).ids
        assert bpe.tree_encode(encoder.rules, text, leaf=1024) == want
        assert np.frombuffer(encoder.packed(text), "<u4").tolist() == want
        ids, leaves = encoder.tree(text)
        assert np.frombuffer(ids, "<u4").tolist() == want and leaves > 1


@pytest.mark.parametrize("path", [WORD, BYTE])
def test_documents_go_through_the_tree(spark, sf, path):
    library, _ = OPEN[path]
    encoder, leaves = bpe.Encoder(path, leaf=512), []
    for r in spark.read.parquet(f"{sf}/documents.parquet").collect():
        ids, n = encoder.tree(r["text"])
        assert np.frombuffer(ids, "<u4").tolist() == library.encode(r["text"] or "", add_special_tokens=False).ids
        assert (n > 1) == (len(r["text"] or "") > 512)
        leaves.append(n)
    assert sum(n > 1 for n in leaves) > 100 and max(leaves) > 16


def test_joins_that_disagree_widen_their_window():
    """A seam inside white space or inside a word changes its neighbours' tokens."""
    for path, text in ((BYTE, "a b" + " " * 50 + "c d\n\n\n \n e's 'll"), (WORD, "it's we'll ab''s c1234 d" * 9)):
        library, _ = OPEN[path]
        encoder = bpe.Encoder(path, leaf=6)
        assert np.frombuffer(encoder.tree(text)[0], "<u4").tolist() == library.encode(text, add_special_tokens=False).ids


def test_other_rules_go_to_the_library_whole(tmp_path):
    """A file with another word pattern, which could hold white space, is never cut."""
    rules = json.loads(OPEN[BYTE][0].to_str())
    rules["pre_tokenizer"] = {"type": "Sequence", "pretokenizers": [{"type": "Split", "pattern": {"Regex": "[a-z ]+"}, "behavior": "Isolated", "invert": False}, {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False}]}
    path = tmp_path / "other.json"
    path.write_text(json.dumps(rules))
    encoder, library = bpe.Encoder(str(path), leaf=8), bpe.open_tokenizer(str(path))
    assert encoder.style is None
    for text in ("of the people by the people", "x" * 40, "", "A b C"):
        want = library.encode(text, add_special_tokens=False).ids
        assert np.frombuffer(encoder.packed(text), "<u4").tolist() == want == np.frombuffer(encoder.tree(text)[0], "<u4").tolist()


def test_round_trip_query(spark, edge, nothing):
    library, _ = OPEN[WORD]
    rows = bpe.round_trip_digests(edge, WORD).collect()
    want = []
    for r in edge.collect():
        ids = library.encode(r["text"] or "", add_special_tokens=False).ids
        digest = lambda s: hashlib.sha256(s.encode()).hexdigest()
        want.append((r["doc_id"], len(ids), digest(" ".join(map(str, ids))), digest(library.decode(ids, skip_special_tokens=False))))
    assert any(r["tree_leaves"] > 1 for r in rows)
    assert sorted(repr(tuple(r)[:4]) for r in rows) == sorted(map(repr, want))
    assert bpe.round_trip_digests(nothing, WORD).count() == 0


def test_encode_then_decode_keeps_columns(edge):
    out = bpe.decode(bpe.encode(edge, BYTE), BYTE)
    assert [c for c in out.columns if c in edge.columns] == edge.columns
    assert {(r["text"] or "") == r["decoded"] for r in out.collect()} == {True}


def test_token_store(spark, edge, nothing):
    library, _ = OPEN[WORD]
    store = new_path(spark, "t")
    token_store.write(edge, store, WORD, shard_bytes=200)
    at, want = 0, []
    rows = sorted(edge.collect(), key=lambda r: (r["doc_id"] is not None, r["doc_id"] or 0, r["text"] or ""))
    for r in rows:
        ids = np.array([*library.encode(r["text"] or "", add_special_tokens=False).ids, 1], "<u4")
        want.append((r["doc_id"], at, len(ids), zlib.crc32(ids.tobytes())))
        at += len(ids)
    got = token_store.summarize(spark, store).select("doc_id", "start", "n_tokens", "ids_crc32").orderBy("start").collect()
    assert [tuple(r) for r in got] == want
    assert token_store.read_ids(spark, store, [7]).collect()[0]["ids"] == [*library.encode("one two", add_special_tokens=False).ids, 1]
    empty = new_path(spark, "t")
    token_store.write(nothing, empty, WORD)
    assert token_store.summarize(spark, empty).count() == 0


@settings(max_examples=40, deadline=None)
@given(lengths=st.lists(st.integers(1, 64), max_size=300), open_bins=st.integers(1, 20))
def test_best_fit_places_everything_without_gaps(lengths, open_bins):
    packer, bins = packing.BestFit(64, open_bins), {}
    for n in lengths:
        number, offset = packer.add(n)
        assert offset == bins.get(number, 0)
        bins[number] = offset + n
        assert bins[number] <= 64 and packer.n_open <= open_bins
    assert sum(bins.values()) == sum(lengths)


def test_packing(spark, edge, nothing):
    library, _ = OPEN[BYTE]
    got = packing.pack_documents(edge, BYTE, capacity=64).collect()
    seen = {}
    for r in got:
        seen.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in seen.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 64
    want = []
    for r in edge.collect():
        ids = np.array([*library.encode(r["text"] or "", add_special_tokens=False).ids, 0], "<u4")
        head = len(ids) % 64
        starts = ([0] if head else []) + list(range(head, len(ids), 64))
        for k, (a, b) in enumerate(zip(starts, [*starts[1:], len(ids)], strict=True)):
            want.append((r["doc_id"], k, a, b - a, zlib.crc32(ids[a:b].tobytes())))
    assert sorted(repr((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"])) for r in got) == sorted(map(repr, want))
    assert packing.pack_documents(nothing, BYTE).count() == 0
    named = edge.where("doc_id in (1, 7, 9)")
    full = packing.sequences(named, packing.pack_documents(named, BYTE, capacity=64), BYTE)
    assert full.selectExpr("max(size(ids))").first()[0] <= 64

"""BPE encoding and decoding with the tokenizers library.

Tree concatenation: a text longer than ``leaf`` is halved until no piece is longer; the pieces are encoded on
their own, all in one batch, and neighbours are joined in a binary tree.  At each join a window around the seam
is encoded anew, and grows until its tokens and their spans agree with both sides.  Pieces and short texts are
encoded through a cache of chunks: a chunk starts in front of white space, where a cut cannot change a token, and
each distinct one is encoded once per task.  Runs without white space that are longer than a piece, and texts that
need Unicode normalisation, are joined token by token; normalisation comes first and sees the whole text.

Defined results: null text counts as empty; an empty text has no ids; a text may be as long as a row can be, as
trees hold one row's tokens only; rows are independent, so ties, repeated rows, null ids and extra columns pass
through unchanged; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import itertools
import json
import re
import struct
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

_WITH_SPACE = re.compile(r"\s*\S+|\s+")
#: White space to Python's split() but not to the tokenizers' patterns.
_ODD = re.compile("[\x1c-\x1f]")
#: White space in front of a space, which then does not start a chunk.
_SPACE_BEHIND, _ASCII_BEHIND = re.compile(r"\s "), [f"{c} " for c in " \n\t\r\x0b\x0c"]


def _space_behind(text: str) -> bool:
    return any(x in text for x in _ASCII_BEHIND) or (not text.isascii() and _SPACE_BEHIND.search(text) is not None)

AGREE = 3
GUARD = 2


def open_tokenizer(path: str):
    from tokenizers import Tokenizer

    found = Tokenizer.from_file(path)
    found.no_truncation()
    found.no_padding()
    return found


class _Node:
    """Tokens of text[low:high]: ids, spans in the whole text and word starts."""

    __slots__ = ("high", "ids", "low", "marks")

    def __init__(self, low, high, ids, marks):
        self.low, self.high, self.ids, self.marks = low, high, ids, marks


def _node(low: int, high: int, encoding) -> _Node:
    words = encoding.word_ids
    marks = [
        (token, low + start, low + end, i == 0 or word != words[i - 1])
        for i, (token, (start, end), word) in enumerate(zip(encoding.ids, encoding.offsets, words, strict=True))
    ]
    return _Node(low, high, encoding.ids, marks)


def _same(a: tuple, b: tuple, first: bool) -> bool:
    return a == b or (first and a[:3] == b[:3])


def _join(tokenizer, text: str, left: _Node, right: _Node, window: int) -> _Node:
    n_left, n_right = len(left.marks), len(right.marks)
    while True:
        a, b = max(0, n_left - window), min(n_right, window)
        while a and left.marks[a][1] < left.marks[a - 1][2]:
            a -= 1  # not inside a character of several tokens
        while b < n_right and right.marks[b][1] < right.marks[b - 1][2]:
            b += 1
        low = left.marks[a][1] if a else left.low
        high = right.marks[b - 1][2] if b < n_right else right.high
        seen = _node(low, high, tokenizer.encode(text[low:high], add_special_tokens=False)).marks
        fits = not a or (
            len(seen) >= AGREE and all(_same(seen[i], left.marks[a + i], i == 0) for i in range(min(AGREE, n_left - a)))
        )
        splice = None
        if fits and b < n_right:
            at = {mark[1:3] + mark[:1]: i for i, mark in enumerate(right.marks[:b])}
            for s in range(len(seen) - AGREE - GUARD + 1):
                r = at.get(seen[s][1:3] + seen[s][:1])
                if r is not None and r + AGREE <= b and all(_same(seen[s + i], right.marks[r + i], i == 0) for i in range(AGREE)):
                    splice = s, r
                    break
        elif fits:
            splice = len(seen), n_right
        if splice:
            s, r = splice
            if a:
                seen[0] = left.marks[a]
            marks = left.marks[:a] + seen[:s] + right.marks[r:]
            if s < len(seen):
                marks[a + s] = seen[s]
            return _Node(left.low, right.high, None, marks)
        if not a and b == n_right:
            return _Node(left.low, right.high, None, seen)
        window *= 2


class Rules:
    """A vocabulary file: the library's tokenizer, and what this module knows about its rules.

    ``style`` names the normaliser and word pattern if they are ones that cut a text at white space and keep no state
    across words (compared whole with the fixed values below); for any other file it is None, and whole texts go to the library.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = open_tokenizer(path)
        rules = json.loads(self.tokenizer.to_str())
        added = rules["added_tokens"]
        plain = all(not (t["single_word"] or t["lstrip"] or t["rstrip"] or t["normalized"]) and not t["content"].isspace() for t in added)
        word_end = bool(rules["model"].get("end_of_word_suffix"))
        known = rules["model"]["type"] == "BPE" and not any(rules["model"].get(k) for k in ("dropout", "unk_token", "byte_fallback", "ignore_merges", "continuing_subword_prefix"))
        self.style = None
        if plain and known and rules.get("post_processor") is None:
            self.style = next((k for k, v in _STYLES.items() if (rules["normalizer"], rules["pre_tokenizer"]) == v and (k == "word") == word_end), None)
        self.added = {t["content"]: t["id"] for t in added}
        self.find_added = re.compile("|".join(map(re.escape, sorted(self.added, key=len, reverse=True))) or r"(?!)")
        #: The same words and merges on text that is normalised already and holds no added token.
        self.bare = Tokenizer.from_str(json.dumps(rules | {"normalizer": None, "added_tokens": [], "truncation": None, "padding": None}))

    def normal(self, text: str) -> str:
        return self.tokenizer.normalizer.normalize_str(text) if self.tokenizer.normalizer else text

    def parts(self, text: str) -> Iterator[tuple[int | None, str]]:
        """(id, "") of an added token, or (None, text) of what stands between two."""
        at = 0
        for m in self.find_added.finditer(text):
            if m.start() > at:
                yield None, text[at : m.start()]
            yield self.added[m[0]], ""
            at = m.end()
        if at < len(text):
            yield None, text[at:]


_rules: dict[str, Rules] = {}


def rules_of(path: str) -> Rules:
    """One per worker process and vocabulary file."""
    if path not in _rules:
        _rules[path] = Rules(path)
    return _rules[path]


def tree_encode(rules: Rules, text: str, leaf: int = 1024, window: int = 16) -> list[int]:
    """Ids of the whole text, from pieces of at most ``leaf`` characters joined in a binary tree.

    Added tokens are taken out first, as the library does, and the text between two is normalised as a whole before it
    is cut: composition, reordering of marks and letter case never see a cut.
    """
    if len(text) <= leaf or not rules.style:
        return rules.tokenizer.encode(text, add_special_tokens=False).ids
    out: list[int] = []
    for token, part in rules.parts(text):
        out += [token] if token is not None else _tree(rules.bare, rules.normal(part), leaf, window)
    return out


def _halves(n: int, leaf: int) -> list[tuple[int, int]]:
    """Spans of a text of n characters, halved until none is longer than ``leaf``."""
    parts = 1
    while n > leaf * parts:
        parts *= 2
    return list(itertools.pairwise(sorted({n * i // parts for i in range(parts + 1)})))


def _tree(bare, text: str, leaf: int, window: int) -> list[int]:
    if not text:
        return []
    spans = _halves(len(text), leaf)
    leaves = bare.encode_batch([text[a:b] for a, b in spans], add_special_tokens=False)
    nodes = [_node(a, b, e) for (a, b), e in zip(spans, leaves, strict=True)]
    while len(nodes) > 1:
        nodes = [_join(bare, text, *nodes[i : i + 2], window) if i + 1 < len(nodes) else nodes[i] for i in range(0, len(nodes), 2)]
    return [mark[0] for mark in nodes[0].marks]


#: The normalisers and word patterns of the two public vocabularies.
_STYLES = {
    "word": (
        {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]},
        {"type": "Sequence", "pretokenizers": [
            {"type": "Split", "pattern": {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}, "behavior": "Removed", "invert": True},
            {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
        ]},
    ),
    "byte": (None, {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": True}),
}
#: Texts of these characters need no Unicode normalisation and have one lower-case form per letter.
_EASY = re.compile(r"[\t\n\r\x20-\x7eÀ-ÖØ-öø-ÿ]*").fullmatch
#: Those patterns on easy text.
_PIECES = {
    "word": re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^\sa-z0-9ß-öø-ÿ]+").findall,
    "byte": re.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?[A-Za-zÀ-ÖØ-öø-ÿ]+| ?[0-9]+| ?[^\sA-Za-z0-9À-ÖØ-öø-ÿ]+|\s+(?!\S)|\s+").findall,
}
_shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
#: Byte -> the printable character that stands for it in byte-level vocabularies.
_BYTE_LEVEL = {b: b for b in _shown} | {b: 256 + i for i, b in enumerate(x for x in range(256) if x not in _shown)}
#: Chunks longer than this are not kept.
_LONG = 64


def _packed(ids: list[int]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


class _Cache(dict):
    """Key -> packed ids; what is missing is encoded, and kept unless it is long."""

    def __init__(self, encode: Callable[[str], bytes]):
        super().__init__()
        self.encode = encode

    def __missing__(self, key: str) -> bytes:
        found = self.encode(key)
        if len(key) <= _LONG:
            self[key] = found
        return found


class Encoder:
    """Encodes texts chunk by chunk; about ``most`` chunks are kept, packed as little-endian unsigned 32-bit integers."""

    def __init__(self, path: str, leaf: int = 2048, most: int = 300_000):
        self.rules, self.leaf, self.most = rules_of(path), leaf, most
        self.tokenizer, self.style = self.rules.tokenizer, self.rules.style
        self.tokenize, self.cut = self.tokenizer.model.tokenize, _PIECES.get(self.style)
        self.one = [struct.pack("<I", i) for i in range(self.tokenizer.get_vocab_size(with_added_tokens=True))]
        self.plain = _Cache(self._word_chunk if self.style == "word" else self._byte_chunk)
        #: Byte style: what follows a space that stands behind no white space.
        self.spaced = _Cache(lambda rest: self._byte_chunk(f" {rest}"))

    def clear(self) -> None:
        self.plain.clear()
        self.spaced.clear()

    def _model(self, shown: str) -> bytes:
        """The library's BPE model on one word as its pattern cuts it, in byte-level characters."""
        one = self.one
        return b"".join([one[t.id] for t in self.tokenize(shown)])

    def _library(self, chunk: str) -> bytes:
        return np.asarray(tree_encode(self.rules, chunk, self.leaf), "<u4").tobytes()

    def _plain(self, chunk: str) -> bool:
        return len(chunk) <= self.leaf and _EASY(chunk) is not None and not ("<" in chunk and self.rules.find_added.search(chunk))

    def _word_chunk(self, chunk: str) -> bytes:
        key = chunk.lower()
        if chunk.isascii() and chunk.isalpha() and len(chunk) <= self.leaf:
            return self._model(key) if key == chunk else self.plain[key]
        if not self._plain(chunk):
            return self._library(chunk)
        pieces = self.cut(key)
        if len(pieces) == 1 and pieces[0] == chunk:
            return self._model(chunk.encode().decode("latin-1").translate(_BYTE_LEVEL))
        return b"".join([self.plain[p] for p in pieces])

    def _byte_chunk(self, chunk: str) -> bytes:
        if chunk[:1] == " " and chunk[1:].isalpha() and chunk.isascii() and len(chunk) <= self.leaf:
            return self._model(f"\u0120{chunk[1:]}")
        if not self._plain(chunk):
            return self._library(chunk)
        pieces = self.cut(chunk)
        if len(pieces) == 1:
            return self._model(chunk.encode().decode("latin-1").translate(_BYTE_LEVEL))
        return b"".join([self.spaced[p[1:]] if p[0] == " " and len(p) > 1 and p[1] != " " else self.plain[p] for p in pieces])

    def packed(self, text: str | None) -> bytes:
        """The ids of a whole text, packed."""
        if not text:
            return b""
        if not self.style or _ODD.search(text):
            return self._library(text)
        if len(self.plain) + len(self.spaced) > self.most:
            self.clear()
        if self.style == "word":
            return b"".join(map(self.plain.__getitem__, text.split()))
        if _space_behind(text):
            return b"".join(map(self.plain.__getitem__, _WITH_SPACE.findall(text)))
        first, *rest = text.split(" ")
        return (self.plain[first] if first else b"") + b"".join(map(self.spaced.__getitem__, rest))

    def tree(self, text: str | None) -> tuple[bytes, int]:
        """The packed ids of a whole text by tree concatenation, and the number of leaves.

        Every text longer than ``leaf`` is halved down to leaves.  Leaves are encoded chunk by chunk through the cache;
        then neighbours are joined, each join encoding a window of chunks around the seam with the library, wider until
        its outermost chunks have the tokens and the bounds that both sides gave them.  A text with an unsplit run
        longer than a leaf, or with characters that need normalising, is joined token by token instead.
        """
        if not text or len(text) <= self.leaf or not self.style:
            return (self.packed(text) if text else b""), 1
        out, leaves = [], 0
        for token, part in self.rules.parts(text):
            if token is not None:
                out.append(_packed([token]))
                continue
            easy = _EASY(part)
            part = " ".join(part.lower().split()) if easy and self.style == "word" else self.rules.normal(part)
            if not part:
                continue
            spans = _halves(len(part), self.leaf)
            leaves += len(spans)
            if easy and max(map(len, part.split()), default=0) <= self.leaf:
                out.append(self._joined([part[a:b] for a, b in spans]))
            else:
                out.append(np.asarray(_tree(self.rules.bare, part, self.leaf, 16), "<u4").tobytes())
        return b"".join(out), leaves

    def _joined(self, leaves: list[str]) -> bytes:
        if len(self.plain) + len(self.spaced) > self.most:
            self.clear()
        cut = [s.split(" ") if self.style == "word" else _WITH_SPACE.findall(s) for s in leaves]
        nodes = [(chunks, [self.plain[c] if c else b"" for c in chunks]) for chunks in cut]
        while len(nodes) > 1:
            nodes = [self._join(*nodes[i], *nodes[i + 1]) if i + 1 < len(nodes) else nodes[i] for i in range(0, len(nodes), 2)]
        return b"".join(nodes[0][1])

    def _join(self, left: list[str], left_ids: list[bytes], right: list[str], right_ids: list[bytes], width: int = 2):
        between = " " if self.style == "word" else ""
        while True:
            k, m = min(width, len(left)), min(width, len(right))
            first, last = left[-k], right[m - 1]
            window = between.join(left[-k:]) + between.join(right[:m])
            seen = self.rules.bare.encode(window, add_special_tokens=False)
            ids, spans = seen.ids, seen.offsets
            a = sum(1 for _, end in spans if end <= len(first)) if k < len(left) else 0
            b = sum(1 for start, _ in spans if start >= len(window) - len(last)) if m < len(right) else 0
            fits_left = k == len(left) or (_packed(ids[:a]) == left_ids[-k] and (a == len(ids) or spans[a][0] >= len(first)))
            fits_right = m == len(right) or (_packed(ids[len(ids) - b :]) == right_ids[m - 1] and (b == len(ids) or spans[len(ids) - b - 1][1] <= len(window) - len(last)))
            if fits_left and fits_right:
                return [*left[:-k], window, *right[m:]], [*left_ids[:-k], _packed(ids), *right_ids[m:]]
            width *= 2


_open: dict[tuple, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One per worker process and vocabulary file.  A task clears it at its end, as workers go on to other operators."""
    if path not in _open:
        _open[path] = Encoder(path)
    return _open[path]


class Decoder:
    """Ids back to text as the library's decode() does; without a decoder in the file that is its tokens joined by a space."""

    def __init__(self, path: str):
        self.tokenizer = open_tokenizer(path)
        self.plain = self.tokenizer.decoder is None
        size = self.tokenizer.get_vocab_size(with_added_tokens=True)
        self.tokens = [self.tokenizer.id_to_token(i) or "" for i in range(size)] if self.plain else []

    def text(self, ids: list[int]) -> str:
        if self.plain:
            return " ".join(map(self.tokens.__getitem__, ids))
        return self.tokenizer.decode(ids, skip_special_tokens=False)


_decoders: dict[str, Decoder] = {}


def decoder(path: str) -> Decoder:
    """One per worker process and vocabulary file."""
    if path not in _decoders:
        _decoders[path] = Decoder(path)
    return _decoders[path]


def strings(batch: pa.RecordBatch, name: str) -> Iterator[str | None]:
    return (x.as_py() for x in batch.column(batch.schema.get_field_index(name)))


def encode(docs: DataFrame, path: str, text: str = "text", out: str = "ids") -> DataFrame:
    """All columns of ``docs`` and an array<int> of ids (a column named like ``out`` is replaced)."""
    schema = docs.drop(out).withColumn(out, F.array().cast("array<int>")).schema

    def run(batches):
        enc = encoder(path)
        for batch in batches:
            ids = pa.array([np.frombuffer(enc.tree(t)[0], "<u4").astype(np.int32) for t in strings(batch, text)], pa.list_(pa.int32()))
            kept = batch.drop_columns([out]) if out in batch.schema.names else batch
            yield pa.RecordBatch.from_arrays([*kept.columns, ids], [*kept.schema.names, out])
        enc.clear()

    return docs.mapInArrow(run, schema)


def decode(frame: DataFrame, path: str, ids: str = "ids", out: str = "decoded") -> DataFrame:
    """All columns and the decoded text (null ids: empty)."""
    schema = frame.drop(out).withColumn(out, F.lit("").cast("string")).schema

    def run(batches):
        dec = decoder(path)
        for batch in batches:
            texts = pa.array([dec.text(x or []) for x in strings(batch, ids)], pa.string())
            kept = batch.drop_columns([out]) if out in batch.schema.names else batch
            yield pa.RecordBatch.from_arrays([*kept.columns, texts], [*kept.schema.names, out])

    return frame.mapInArrow(run, schema)


def round_trip_digests(docs: DataFrame, path: str) -> DataFrame:
    """Per document: number of ids, digest of the ids and of what they decode to, and the leaves of its tree (1: a short text)."""

    def run(batches):
        enc, dec = encoder(path), decoder(path)
        decimal = [b"%d" % i for i in range(enc.tokenizer.get_vocab_size(with_added_tokens=True))]
        for batch in batches:
            sizes, of_ids, of_text, leaves = [], [], [], []
            for t in strings(batch, "text"):
                packed, parts = enc.tree(t)
                ids = np.frombuffer(packed, "<u4").tolist()
                leaves.append(parts)
                sizes.append(len(ids))
                of_ids.append(hashlib.sha256(b" ".join(map(decimal.__getitem__, ids))).hexdigest())
                of_text.append(hashlib.sha256(dec.text(ids).encode()).hexdigest())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(sizes, pa.int64()), pa.array(of_ids, pa.string()), pa.array(of_text, pa.string()), pa.array(leaves, pa.int64())],
                ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "tree_leaves"],
            )
        enc.clear()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, tree_leaves long")

"""Token-id files: shards of separately compressed documents with one trained dictionary.

Layout of a store (a folder that Spark writes):

* ``dictionary``: one row with the zstandard dictionary, its SHA-256 and the bytes per id;
* ``shards``: rows in ascending document order.  A shard has the number of
  tokens before it in its range partition, the dictionary's hash, the documents' ids, the offset index (document i's frame is payload[offset[i]:offset[i+1]]), the token counts and the payload.

A document is one zstandard frame over its little-endian ids (2 bytes each where the vocabulary allows,
else 4), so a short document is read by decompressing its own frame only.  The dictionary is fitted on a
bounded sample (``sample_documents``, ``sample_bytes``) of whole id arrays; every document is stored.  Where the sample
is too small for the trainer, the dictionary is empty and frames are compressed without one; readers need not know.

Defined results: null text counts as empty and stores the end id alone; null ids sort first; equal ids keep
all their rows, ordered by text; a text may be as long as a row can be, and one longer than a shard is a shard alone;
an empty table gives a store without shards; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import itertools
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, functions as F

from .bpe import encoder, strings

_SHARD = "part long, shard long, before long, dictionary_sha256 string, id_bytes int, doc_ids array<long>, offsets array<long>, counts array<long>, payload binary"


def _ids(packed: bytes, end_id: int) -> np.ndarray:
    return np.append(np.frombuffer(packed, "<u4"), np.uint32(end_id))


def train_dictionary(docs: DataFrame, path: str, end_id: int, id_bytes: int, sample_documents: int = 1000, sample_bytes: int = 8 << 20, size: int = 112_640) -> bytes:
    """A dictionary fitted in one task on at most ``sample_documents`` rows and ``sample_bytes`` of ids.

    The sample is the rows with the smallest hashes of doc_id of the whole table, so it does not depend on the files' order.
    """

    def fit(batches):
        import zstandard

        enc, samples, left = encoder(path), [], sample_bytes
        for batch in batches:
            for t in batch.column(0):
                data = _ids(enc.packed(t.as_py()), end_id).astype(f"<u{id_bytes}").tobytes()
                for i in range(0, min(len(data), left), 4096):
                    samples.append(data[i : i + 4096])
                left -= len(data)
            if left <= 0:
                break
        enc.clear()
        try:
            found = zstandard.train_dictionary(min(size, max(1024, sum(map(len, samples)) // 8)), samples).as_bytes()
        except (zstandard.ZstdError, ValueError):
            found = b""  # too little to learn from: frames without a dictionary
        yield pa.RecordBatch.from_arrays([pa.array([found], pa.binary())], ["dictionary"])

    drawn = F.xxhash64("doc_id").alias("drawn")
    upto = docs.select(drawn).orderBy("drawn").limit(sample_documents).agg(F.max("drawn")).first()[0]
    if upto is None:
        return b""
    sample = docs.select(drawn, "text").where(F.col("text").isNotNull() & (F.col("drawn") <= upto)).orderBy("drawn", "text").limit(sample_documents)
    rows = sample.select("text").coalesce(1).mapInArrow(fit, "dictionary binary").collect()
    return bytes(rows[0][0]) if rows else b""


def _compressor(dictionary: bytes):
    import zstandard

    return zstandard.ZstdCompressor(level=3, dict_data=zstandard.ZstdCompressionDict(dictionary)) if dictionary else zstandard.ZstdCompressor(level=3)


def _decompressor(dictionary: bytes):
    import zstandard

    return zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(dictionary)) if dictionary else zstandard.ZstdDecompressor()


def write(docs: DataFrame, store: str, path: str, end_id: int = 1, shard_bytes: int = 4 << 20) -> None:
    """Encode every whole text and write the store, documents in ascending order of doc_id."""
    from .bpe import open_tokenizer

    spark = docs.sparkSession
    id_bytes = 2 if max(open_tokenizer(path).get_vocab_size(with_added_tokens=True), end_id + 1) <= 1 << 16 else 4
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    dictionary = train_dictionary(docs, path, end_id, id_bytes)
    digest = hashlib.sha256(dictionary).hexdigest()
    spark.createDataFrame([(digest, bytearray(dictionary), id_bytes)], "sha256 string, dictionary binary, id_bytes int").coalesce(1).write.parquet(f"{store}/dictionary")

    def pack(batches):
        enc, pressed, part, number = encoder(path), _compressor(dictionary), TaskContext.get().partitionId(), itertools.count()
        ids, counts, frames, held, before = [], [], [], 0, 0

        def shard():
            offsets = np.cumsum([0, *map(len, frames)])
            columns = [[part], [next(number)], [before], [digest], [id_bytes], [ids], [offsets], [counts], [b"".join(frames)]]
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int32(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], [x.split()[0] for x in _SHARD.split(", ")])

        for batch in batches:
            for doc, packed in zip(batch.column(0).to_pylist(), map(enc.packed, strings(batch, "text")), strict=True):
                data = _ids(packed, end_id)
                frames.append(pressed.compress(data.astype(f"<u{id_bytes}").tobytes()))
                ids.append(doc)
                counts.append(len(data))
                held += len(frames[-1])
                if held >= shard_bytes:
                    yield shard()
                    before += sum(counts)
                    ids, counts, frames, held = [], [], [], 0
        if ids:
            yield shard()
        enc.clear()

    ordered = docs.repartitionByRange(F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    ordered.mapInArrow(pack, _SHARD).write.parquet(f"{store}/shards")


def open_store(spark: SparkSession, store: str) -> tuple[DataFrame, bytes]:
    """The shards and the dictionary that they name."""
    row = spark.read.parquet(f"{store}/dictionary").first()
    dictionary = bytes(row["dictionary"])
    if hashlib.sha256(dictionary).hexdigest() != row["sha256"]:
        raise ValueError("the dictionary does not match its hash")
    return spark.read.schema(_SHARD).parquet(f"{store}/shards"), dictionary


def _documents(batch: pa.RecordBatch, opened, digest: str) -> Iterator[tuple[dict, int, int | None, np.ndarray]]:
    for k in range(batch.num_rows):
        row = batch.slice(k, 1).to_pylist()[0]
        if row["dictionary_sha256"] != digest:
            raise ValueError("a shard names another dictionary")
        for i, doc in enumerate(row["doc_ids"]):
            a, b = row["offsets"][i : i + 2]
            yield row, i, doc, np.frombuffer(opened.decompress(row["payload"][a:b]), f"<u{row['id_bytes']}").astype("<u4")


def read_ids(spark: SparkSession, store: str, doc_ids: list[int]) -> DataFrame:
    """doc_id and ids of the named documents: only their own frames are decompressed."""
    shards, dictionary = open_store(spark, store)
    wanted = sorted(set(doc_ids))

    def pick(batches):
        opened, keep = _decompressor(dictionary), set(wanted)
        for batch in batches:
            for k in range(batch.num_rows):
                row = batch.slice(k, 1).to_pylist()[0]
                for i, doc in enumerate(row["doc_ids"]):
                    if doc in keep:
                        frame = row["payload"][row["offsets"][i] : row["offsets"][i + 1]]
                        ids = np.frombuffer(opened.decompress(frame), f"<u{row['id_bytes']}").astype(np.int64)
                        yield pa.RecordBatch.from_arrays([pa.array([doc], pa.int64()), pa.array([ids], pa.list_(pa.int64()))], ["doc_id", "ids"])

    return shards.where(F.arrays_overlap("doc_ids", F.array(*map(F.lit, wanted)).cast("array<long>"))).mapInArrow(pick, "doc_id long, ids array<long>")


def summarize(spark: SparkSession, store: str) -> DataFrame:
    """Per document, from the files: doc_id, start, n_tokens, ids_crc32 and compressed bytes."""
    shards, dictionary = open_store(spark, store)
    digest = hashlib.sha256(dictionary).hexdigest()
    # The driver gets one row per range partition.
    tokens = F.aggregate("counts", F.lit(0).cast("long"), lambda a, x: a + x)
    totals = shards.groupBy("part").agg(F.sum(tokens).alias("tokens")).orderBy("part").collect()
    starts = dict(zip((r["part"] for r in totals), itertools.accumulate((r["tokens"] for r in totals), initial=0)))

    def read(batches):
        opened = _decompressor(dictionary)
        for batch in batches:
            out, last, at = [], None, 0
            for row, i, doc, ids in _documents(batch, opened, digest):
                if row is not last:
                    last, at = row, starts[row["part"]] + row["before"]
                out.append((doc, at, len(ids), zlib.crc32(ids.tobytes()), row["offsets"][i + 1] - row["offsets"][i]))
                at += len(ids)
            columns = list(zip(*out, strict=True)) if out else [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], ["doc_id", "start", "n_tokens", "ids_crc32", "stored_bytes"])

    return shards.mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long, stored_bytes long")


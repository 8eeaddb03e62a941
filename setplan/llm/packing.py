"""Packing documents into sequences: bounded-space online best fit.

A task takes pieces as they come and holds a fixed number of open sequences in a bitset keyed by free space.
A piece goes where it leaves least room; if it fits nowhere a new sequence opens, and when too many are open
the fullest closes first.  Only documents longer than a sequence are cut, the remainder in front.

Defined results: null text counts as empty and is the end id alone; repeated rows are packed each; ties go to
the sequence opened last; an empty table packs into nothing; other columns are ignored.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, functions as F

from .bpe import encoder, strings
from .scratch import staged

_PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def cut(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces: full ones, with the remainder first."""
    head = n % capacity
    return ([(0, head)] if head else []) + [(a, capacity) for a in range(head, n, capacity)]


class BestFit:
    """Online packer of pieces of 1 to ``capacity`` tokens with at most ``open_bins`` open sequences."""

    def __init__(self, capacity: int, open_bins: int = 256):
        self.capacity, self.open_bins = capacity, open_bins
        self.free_bits, self.by_free, self.n_open, self.opened = 0, [[] for _ in range(capacity + 1)], 0, 0

    def _put(self, number: int, free: int) -> None:
        if free:  # a full sequence closes at once
            self.by_free[free].append(number)
            self.free_bits |= 1 << free
            self.n_open += 1
            if self.n_open > self.open_bins:
                self._take((self.free_bits & -self.free_bits).bit_length() - 1)

    def _take(self, free: int) -> int:
        number = self.by_free[free].pop()
        if not self.by_free[free]:
            self.free_bits &= ~(1 << free)
        self.n_open -= 1
        return number

    def add(self, length: int) -> tuple[int, int]:
        """(sequence, offset) for the next piece."""
        fitting = self.free_bits >> length
        if fitting:
            free = length + (fitting & -fitting).bit_length() - 1
            number = self._take(free)
        else:
            number, free = self.opened, self.capacity
            self.opened += 1
        self._put(number, free - length)
        return number, self.capacity - free


def pieces(docs: DataFrame, path: str, end_id: int = 0, capacity: int = 2048) -> DataFrame:
    """doc_id, piece, start, length and ids_crc32 of every piece."""

    def run(batches):
        enc, tail = encoder(path), np.array([end_id], "<u4").tobytes()
        for batch in batches:
            out = []
            for doc, packed in zip(batch.column(0).to_pylist(), map(enc.packed, strings(batch, "text")), strict=True):
                data = packed + tail
                out += [(doc, k, a, n, zlib.crc32(data[4 * a : 4 * (a + n)])) for k, (a, n) in enumerate(cut(len(data) // 4, capacity))]
            columns = list(zip(*out, strict=True)) if out else [[]] * 5
            kinds = [pa.int64(), pa.int32(), *[pa.int64()] * 3]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32"])
        enc.clear()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, _PIECES)


def pack(found: DataFrame, capacity: int = 2048, open_bins: int = 256, pieces_per_task: int = 200_000) -> DataFrame:
    """The rows of ``found`` (with a length column) with sequence_id and offset.

    Each task packs about ``pieces_per_task`` pieces on its own, whatever the table's size; its sequences are numbered
    from its partition's number shifted by 40 bits.
    """
    parts = max(1, -(-found.count() // pieces_per_task))
    schema = found.drop("sequence_id", "offset").withColumns({"sequence_id": F.lit(0).cast("long"), "offset": F.lit(0).cast("long")}).schema

    def run(batches):
        packer, base = BestFit(capacity, open_bins), TaskContext.get().partitionId() << 40
        for batch in batches:
            placed = [packer.add(n) for n in batch.column(batch.schema.get_field_index("length")).to_pylist()]
            numbers, offsets = zip(*placed, strict=True) if placed else ((), ())
            arrays = [*batch.columns, pa.array([base + n for n in numbers], pa.int64()), pa.array(offsets, pa.int64())]
            yield pa.RecordBatch.from_arrays(arrays, [*batch.schema.names, "sequence_id", "offset"])

    return found.drop("sequence_id", "offset").repartition(parts).mapInArrow(run, schema)


def pack_documents(docs: DataFrame, path: str, end_id: int = 0, capacity: int = 2048, open_bins: int = 256) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id and offset of every piece."""
    return pack(staged(pieces(docs, path, end_id, capacity), "pieces"), capacity, open_bins)


def sequences(docs: DataFrame, packed: DataFrame, path: str, end_id: int = 0) -> DataFrame:
    """sequence_id and its token ids, for writing: pieces meet their documents and are laid out by offset."""
    from .bpe import encode

    ids = encode(docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")), path).select("doc_id", F.concat("ids", F.array(F.lit(end_id))).alias("ids"))
    placed = packed.join(ids, packed.doc_id.eqNullSafe(ids.doc_id)).select("sequence_id", "offset", F.expr("slice(ids, cast(start + 1 as int), cast(length as int))").alias("part"))
    return placed.groupBy("sequence_id").agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("offset", "part"))), lambda x: x["part"])).alias("ids"))

"""Counting many candidate itemsets in one scan.

A batch of baskets becomes one bit row per wanted item; a candidate's count is the population count of the AND of
its items' rows, shared along common prefixes.  A task keeps one counter per candidate and shuffles those that are
not zero.  Which datasets a scan serves, and which candidates each of them has, is free: one job counts all.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F

Itemset = tuple[str, ...]


def _bits(flags: np.ndarray) -> np.ndarray:
    packed = np.packbits(flags, axis=-1)
    return np.pad(packed, [(0, 0)] * (packed.ndim - 1) + [(0, -packed.shape[-1] % 8)]).view(np.uint64)


class Bitmaps:
    """One batch of baskets: bit rows per item, per dataset, and per binary digit of the weights."""

    def __init__(self, batch: pa.RecordBatch, items: pa.Array):
        at = {n: batch.column(i) for i, n in enumerate(batch.schema.names)}
        baskets, n = at["items"], batch.num_rows
        lengths = pc.fill_null(pc.list_value_length(baskets), 0).to_numpy(zero_copy_only=False)
        codes = pc.fill_null(pc.index_in(baskets.flatten(), items), -1).to_numpy(zero_copy_only=False)
        flags = np.zeros((len(items), n), bool)
        rows = np.repeat(np.arange(n), lengths)
        flags[codes[codes >= 0], rows[codes >= 0]] = True
        self.items = _bits(flags)
        names = at["dataset"].to_numpy(zero_copy_only=False)
        self.datasets = {d: _bits(names == d) for d in set(names.tolist())}
        self.planes = None
        if "weight" in at:
            weights = at["weight"].to_numpy(zero_copy_only=False)
            self.planes = [(k, _bits((weights >> k & 1).astype(bool))) for k in range(int(weights.max()).bit_length() if n else 0)]

    @classmethod
    def of_bits(cls, dataset: str, n: int, own: pa.Array, bits: np.ndarray, items: pa.Array) -> Bitmaps:
        """From a packed row, whose bit rows are those of the items ``own``; wanted items that it lacks are in none of its baskets."""
        out, none = cls.__new__(cls), np.zeros(bits.shape[1], np.uint64)
        out.items = [none if k is None else bits[k] for k in pc.index_in(items, own).to_pylist()]
        out.datasets, out.planes = {dataset: _bits(np.ones(n, bool))}, None
        return out

    def count(self, rows: np.ndarray) -> int:
        if self.planes is None:
            return int(np.bitwise_count(rows).sum())
        return sum(int(np.bitwise_count(rows & plane).sum()) << k for k, plane in self.planes)

    def add_counts(self, dataset: str, candidates: list[tuple[int, ...]], into: np.ndarray) -> None:
        """candidates in lexicographic order: neighbours share the AND of their common prefix."""
        root = self.datasets.get(dataset)
        if root is None:
            return
        stack, held = [root], ()
        for i, c in enumerate(candidates):
            k = 0
            while k < len(held) and k < len(c) and held[k] == c[k]:
                k += 1
            del stack[k + 1 :]
            for item in c[k:]:
                stack.append(stack[-1] & self.items[item])
            held = c
            into[i] += self.count(stack[-1])

    def frequent(self, dataset: str, least: int, longest: int) -> list[tuple[int, ...]]:
        """All itemsets of at least ``least`` of the batch's baskets, depth first."""
        root, out = self.datasets[dataset], []

        def extend(prefix, rows, tail):
            alive = [(i, x) for i in tail if self.count(x := rows & self.items[i]) >= least]
            for k, (i, x) in enumerate(alive):
                out.append((*prefix, i))
                if len(prefix) + 1 < longest:
                    extend((*prefix, i), x, [j for j, _ in alive[k + 1 :]])

        extend((), root, range(len(self.items)))
        return out


def gathered(batches, rows: int = 1 << 18):
    """Batches put together to about ``rows`` baskets, so that a candidate costs one AND for all of them."""
    held, n = [], 0
    for batch in batches:
        held.append(batch)
        n += batch.num_rows
        if n >= rows:
            yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]
            held, n = [], 0
    if n:
        yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]


PACKED = "dataset string, n long, items array<string>, counts array<long>, bits binary"
_PARTIAL = 1_000_000  # partial counts that the driver adds up itself


def pack(baskets: DataFrame, rows: int = 1 << 16) -> DataFrame:
    """Baskets as bit rows: a row holds some baskets of one dataset, with a bit row and the count of every item in them.

    For datasets of few items: a row takes an eighth of a byte for each of its baskets and items, at most 32 MB.
    """

    def run(batches):
        for batch in gathered(batches, rows):
            at = {n: batch.column(i) for i, n in enumerate(batch.schema.names)}
            for d in at["dataset"].unique().to_pylist():
                own = batch.filter(pc.equal(at["dataset"], d))
                items = own.column(own.schema.get_field_index("items")).flatten().unique().drop_null().sort()
                size = max(1, (1 << 28) // max(1, len(items)))
                for part in (own.slice(k, size) for k in range(0, own.num_rows, size)):
                    bits = Bitmaps(part, items).items
                    counts = np.bitwise_count(bits).sum(1, dtype=np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array([d]), pa.array([part.num_rows], pa.int64()), pa.array([items], pa.list_(pa.string())), pa.array([counts], pa.list_(pa.int64())), pa.array([bits.tobytes()], pa.binary())], ["dataset", "n", "items", "counts", "bits"])

    return baskets.select("dataset", "items").mapInArrow(run, PACKED)


def _maps(batch: pa.RecordBatch, items: pa.Array):
    """Bit rows of a batch of baskets, or of each packed row."""
    if "bits" not in batch.schema.names:
        yield Bitmaps(batch, items)
        return
    at = {n: batch.column(i) for i, n in enumerate(batch.schema.names)}
    for d, n, own, bits in zip(at["dataset"].to_pylist(), at["n"].to_pylist(), at["items"], at["bits"], strict=True):
        if len(own):
            yield Bitmaps.of_bits(d, n, own.values, np.frombuffer(bits.as_buffer(), np.uint64).reshape(len(own), -1), items)


def count_itemsets(baskets: DataFrame, wanted: dict[str, list[Itemset]], tasks: int | None = None) -> dict[tuple[str, Itemset], int]:
    """Counts (zeros included) of each dataset's candidates, in one job.  What returns is bounded by the candidates.

    ``baskets`` may be packed.  ``tasks``: how many there are at most; where they have few candidates, their counts take no shuffle.
    """
    wanted = {d: sorted(set(c)) for d, c in wanted.items() if c}
    out = {(d, c): 0 for d, cs in wanted.items() for c in cs}
    if not wanted:
        return out
    names = sorted({x for cs in wanted.values() for c in cs for x in c})
    number = {x: i for i, x in enumerate(names)}
    coded = {d: [tuple(number[x] for x in c) for c in cs] for d, cs in wanted.items()}
    shared = baskets.sparkSession.sparkContext.broadcast((names, coded))  # as large as the candidates, which mining bounds
    packed = "bits" in baskets.columns

    def run(batches):
        names, coded = shared.value
        items = pa.array(names, pa.string())
        totals = {d: np.zeros(len(cs), np.int64) for d, cs in coded.items()}
        for batch in batches if packed else gathered(batches, max(10_000, (1 << 28) // max(1, len(names)))):  # at most 256 MB of flags
            for maps in _maps(batch, items):
                for d in coded.keys() & maps.datasets.keys():
                    maps.add_counts(d, coded[d], totals[d])
        for d, found in totals.items():
            some = np.nonzero(found)[0]
            yield pa.RecordBatch.from_arrays([pa.array([d] * len(some), pa.string()), pa.array(some, pa.int64()), pa.array(found[some])], ["dataset", "candidate", "cnt"])

    columns = [c for c in (("dataset", "n", "items", "bits") if packed else ("dataset", "items", "weight")) if c in baskets.columns]
    rows = baskets if packed else baskets.where(F.col("dataset").isin(*wanted))  # packed rows of other datasets are passed over
    counted = rows.select(*columns).mapInArrow(run, "dataset string, candidate long, cnt long")
    if tasks is None or tasks * len(out) > _PARTIAL:
        counted = counted.groupBy("dataset", "candidate").agg(F.sum("cnt").alias("cnt"))
    found = counted.toArrow()
    for d, i, n in zip(*(c.to_pylist() for c in found.columns), strict=True):
        out[d, wanted[d][i]] += n
    shared.unpersist()
    return out

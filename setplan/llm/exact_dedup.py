"""Exact deduplication: tree-merge of sorted digest runs.

Every partition makes a sorted run with one entry per digest: how many rows have it and which row would stay.
Runs then merge in binomial rounds.  In a round each run is dealt out among ``fan_in`` partners by the next digit of
the digests' bucket, and every partner merges the sorted parts it got, keeping the verified best row.  After the last
round each digest has one entry, in a partition that holds nothing but its own bucket: no root gathers all entries,
and a group of copies is one entry per run from the start, however large it is.

Two texts are equal when their SHA-256 and their lengths agree after deleting space and U+0009 to U+000D.  Of equal
texts the row with the most code points stays, then the smallest doc_id.

Defined results: null counts as empty, and all such texts are equal; a text may be as long as a row can be; null ids sort last; of repeated rows one stays;
an empty table gives an empty result; extra columns are kept by ``deduplicate`` whatever their names.
"""

from __future__ import annotations

import hashlib
import itertools

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.types import BinaryType, LongType, StructField, StructType

from .scratch import staged

_DELETED = b" \t\n\x0b\x0c\r"
_ENTRY = "run long, digest binary, length long, points long, doc_id long, row long, copies long"
_NAMES = [x.split()[0] for x in _ENTRY.split(", ")]


def with_digests(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """The rows as a struct, with doc_id, a number for the row, its digest, normalised length and code points."""
    frame = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row_of"), F.col(key).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    return _digested(frame, True)


def _digested(frame: DataFrame, keep_row: bool) -> DataFrame:
    digested = [StructField(n, BinaryType() if n == "digest" else LongType()) for n in ("doc_id", "row", "digest", "length", "points")]
    schema = StructType([frame.schema["row_of"], *digested] if keep_row else digested)

    def run(batches):
        first, number = TaskContext.get().partitionId() << 40, itertools.count()
        for batch in batches:
            texts = batch.column(batch.schema.get_field_index("text"))
            points = pc.fill_null(pc.utf8_length(texts), 0).cast(pa.int64())
            digests, lengths = [], []
            for t in texts.cast(pa.large_binary() if pa.types.is_large_string(texts.type) else pa.binary()):
                bare = (t.as_py() or b"").translate(None, _DELETED)
                digests.append(hashlib.sha256(bare).digest())
                lengths.append(len(bare))
            rows = pa.array([first + next(number) for _ in digests], pa.int64())
            columns = [batch.column(batch.schema.get_field_index("doc_id")), rows, pa.array(digests, pa.binary()), pa.array(lengths, pa.int64()), points]
            kept = [batch.column(batch.schema.get_field_index("row_of"))] if keep_row else []
            yield pa.RecordBatch.from_arrays([*kept, *columns], [*["row_of"] * keep_row, "doc_id", "row", "digest", "length", "points"])

    return frame.mapInArrow(run, schema)


def _merge(batches):
    """Sorted entries in, one per digest out: the first is the best row, copies are summed."""
    held = None
    for batch in batches:
        rows = pa.Table.from_batches([*([held] if held else []), pa.RecordBatch.from_arrays([batch.column(n) for n in _NAMES], _NAMES)]).combine_chunks()
        if not rows.num_rows:
            continue
        rows = rows.to_batches()[0]
        same = np.zeros(rows.num_rows, bool)
        if rows.num_rows > 1:
            pairs = [pc.equal(rows.column(i)[1:], rows.column(i)[:-1]) for i in range(3)]
            same[1:] = pc.and_(pc.and_(pairs[0], pairs[1]), pairs[2]).to_numpy(zero_copy_only=False)
        firsts = np.nonzero(~same)[0]
        copies = np.add.reduceat(rows.column(6).to_numpy(), firsts)
        merged = rows.take(pa.array(firsts))
        merged = pa.RecordBatch.from_arrays([*merged.columns[:6], pa.array(copies, pa.int64())], _NAMES)
        held = merged.slice(merged.num_rows - 1)
        if merged.num_rows > 1:
            yield merged.slice(0, merged.num_rows - 1)
    if held:
        yield held



def _sorted(frame: DataFrame) -> DataFrame:
    return frame.sortWithinPartitions("run", "digest", "length", F.desc("points"), F.asc_nulls_last("doc_id"), "row")


def merge_runs(digests: DataFrame, runs: int | None = None, fan_in: int = 16) -> DataFrame:
    """digest, length, points, doc_id and row of the row that stays, and copies, one row per digest."""
    spark = digests.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    runs = runs or parts
    rounds = 1
    while fan_in**rounds < runs:
        rounds += 1
    width = fan_in**rounds
    entries = digests.select(
        (F.spark_partition_id().cast("long") % width).alias("run"), "digest", "length", "points", "doc_id", "row", F.lit(1).cast("long").alias("copies")
    )
    entries = _sorted(entries).mapInArrow(_merge, _ENTRY)
    bucket = F.conv(F.hex(F.substring("digest", 1, 6)), 16, 10).cast("long") % width
    for k in range(rounds):
        digit = fan_in**k
        partner = F.col("run") - (F.floor(F.col("run") / digit) % fan_in) * digit + (F.floor(bucket / digit) % fan_in) * digit
        entries = _sorted(entries.withColumn("run", partner.cast("long")).repartition(min(width, parts), "run")).mapInArrow(_merge, _ENTRY)
    return entries.drop("run")


def judge(docs: DataFrame) -> DataFrame:
    """doc_id, keep_id, group_size, kept and text_sha256, a row per document."""
    frame = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    digests = staged(_digested(frame, False), "digests")
    # A table of its own, so that the rows of one large group can be dealt among tasks when they are joined to it.
    groups = staged(merge_runs(digests).where("copies > 1").select("digest", "length", F.col("doc_id").alias("keep_id"), F.col("row").alias("keep_row"), "copies"), "copies")
    return digests.join(groups, ["digest", "length"], "left").select(
        "doc_id", F.when(F.col("copies").isNull(), F.col("doc_id")).otherwise(F.col("keep_id")).alias("keep_id"), F.coalesce("copies", F.lit(1)).cast("long").alias("group_size"),
        F.coalesce(F.col("row") == F.col("keep_row"), F.lit(True)).alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"),
    )


def deduplicate(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """One row of each group of equal texts, with all its own columns."""
    rows = staged(with_digests(docs, text, key), "digested")
    digests = rows.select("doc_id", "row", "digest", "length", "points")
    groups = staged(merge_runs(digests).where("copies > 1").select("digest", "length", F.col("row").alias("keep_row")), "copies")
    lost = digests.join(groups, ["digest", "length"]).where("row != keep_row").select("row")
    return rows.join(lost, "row", "left_anti").select("row_of.*")


SQL = r"""
WITH t AS (
  SELECT doc_id, length(coalesce(text, '')) AS points, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS text_sha256 FROM documents
), k AS (
  SELECT *, first_value(doc_id) OVER (PARTITION BY text_sha256 ORDER BY points DESC, doc_id) AS keep_id, count(*) OVER (PARTITION BY text_sha256) AS group_size FROM t
)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM k
"""

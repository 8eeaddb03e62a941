"""Staged tables have small row groups: what a task holds of a table does not grow with the table."""

from pathlib import Path

import pyarrow.parquet as pq
from pyspark.sql import functions as F

from setplan import scratch


def test_row_groups_are_small(spark):
    text = F.concat_ws(" ", *(F.sha2(F.concat("id", F.lit(f"-{k}")), 512) for k in range(200)))  # 26 kB that do not repeat
    frame = spark.range(0, 1200, 1, 1).select("id", text.alias("text"))
    kept = scratch.staged(frame, "rows")
    metas = [pq.ParquetFile(Path(f.removeprefix("file://"))).metadata for f in kept.inputFiles()]
    sizes = [m.row_group(i).total_byte_size for m in metas for i in range(m.num_row_groups)]
    assert sum(sizes) > 25e6 and max(sizes) < 1.5 * scratch.ROW_GROUP_BYTES
    assert kept.count() == 1200 and kept.exceptAll(frame).isEmpty()
    scratch.drop(spark, kept)

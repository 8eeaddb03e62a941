"""Tables written between steps, in the folder that all executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: list[str] = []
#: A task holds the row group that it writes and the one that it reads, whole and on the heap, and so do all tasks of an executor at once.
ROW_GROUP_BYTES = 8 << 20


def shared_folder(spark: SparkSession) -> str:
    """The session's spark.checkpoint.dir; a temporary folder only where that is unset (local tests)."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir is unset, and a cluster's machines share no temporary folder")
    if not _own:
        _own.append(tempfile.mkdtemp(prefix="setplan-"))
        atexit.register(shutil.rmtree, _own[0], ignore_errors=True)
    return f"file://{_own[0]}"


def new_path(spark: SparkSession, label: str) -> str:
    return f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"


def staged(frame: DataFrame, label: str) -> DataFrame:
    """Write the frame once and return a reader of what was written.

    Later jobs start from the files, so a lost executor costs a reread and never the steps before.  Row groups are
    small, whatever those of the input are.
    """
    spark = frame.sparkSession
    path = new_path(spark, label)
    frame.write.option("parquet.block.size", ROW_GROUP_BYTES).parquet(path)
    return spark.read.schema(frame.schema).parquet(path)


def drop(spark: SparkSession, frame_or_path) -> None:
    """Remove a staged table that nothing reads any more."""
    paths = [frame_or_path] if isinstance(frame_or_path, str) else {f.rpartition("/")[0] for f in frame_or_path.inputFiles()}
    for path in paths:
        target = spark._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)

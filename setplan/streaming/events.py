"""Per-period statistics kept up from an event stream; mining itself stays batch, as levels need complete counts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, max_files: int = 1) -> DataFrame:
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", max_files).parquet(folder)


def _items(events: DataFrame) -> DataFrame:
    k = F.get_json_object("props", "$.k").cast("int")
    items = F.array(F.col("event_type"), F.concat(F.lit("k"), F.floor(k / 10).cast("string")), F.concat(F.lit("h"), F.floor(F.hour("ts") / 6).cast("string")))
    return events.select("ts", "user_id", items.alias("items"))


def weekly_counts(events: DataFrame, watermark: str = "1 day", slide: str | None = None, length: str = "7 days") -> DataFrame:
    """start, item, cnt of events per window that starts on a Monday; rows later than the watermark are dropped."""
    rows = _items(events).withWatermark("ts", watermark).select("ts", F.explode("items").alias("item"))
    window = F.window("ts", length, slide or length, "4 days")  # the epoch was a Thursday
    return rows.groupBy(window.alias("w"), "item").agg(F.count("*").alias("cnt")).select(F.col("w.start").alias("start"), "item", "cnt")


def session_baskets(events: DataFrame, gap: str = "30 minutes", watermark: str = "1 day") -> DataFrame:
    """start, user_id and the distinct items of each session."""
    rows = _items(events).withWatermark("ts", watermark)
    return rows.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items")).select(F.col("w.start").alias("start"), "user_id", "items")


def run_available(frame: DataFrame, out: str, checkpoint: str) -> DataFrame:
    """Everything there is through an append sink, then the sink's rows."""
    query = frame.writeStream.outputMode("append").format("parquet").option("path", out).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return frame.sparkSession.read.schema(frame.schema).parquet(out)


def keep_ledger(events: DataFrame, path: str, checkpoint: str) -> None:
    """Append each micro-batch's user-day item counts to a ledger, in place of rescanning the past."""

    def write(batch: DataFrame, epoch: int) -> None:
        days = _items(batch).select("user_id", F.to_date("ts").alias("day"), F.explode("items").alias("item")).distinct()
        days.groupBy("day", "item").agg(F.count("*").alias("cnt")).write.mode("overwrite").parquet(f"{path}/epoch={epoch}")  # a repeated batch replaces itself

    events.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()

"""Reading and writing: the given tables, basket text, attribute records, inline rows, stores and reports."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession, functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_basket_text(spark: SparkSession, path: str, dataset: str, separator: str = r"\s+") -> DataFrame:
    """One transaction per line."""
    lines = spark.read.text(path).where("trim(value) != ''")
    return lines.select(F.lit(dataset).alias("dataset"), F.array_sort(F.array_distinct(F.split(F.trim("value"), separator))).alias("items"))


def read_records(spark: SparkSession, path: str, schema: str, form: str = "csv", header: bool = True) -> DataFrame:
    """Rows of attributes, with an explicit schema."""
    reader = spark.read.schema(schema)
    return reader.option("header", header).csv(path) if form == "csv" else reader.json(path)


def write_store(frame: DataFrame, path: str, by: str = "dataset") -> None:
    """Baskets or a ledger, partitioned so that a question about one dataset reads that dataset only."""
    frame.write.mode("overwrite").partitionBy(by).parquet(path)


def write_report(path: str, rows: list[dict]) -> None:
    with open(path, "w") as out:
        json.dump(rows, out, indent=1, default=str)


#: The worked example's transactions.
TOY = {
    "a1": ["1 2 4 5", "2 4", "1 2 5", "1 3 4", "2 3 4", "1 3 4", "1 2", "1 2 3 4 5"],
    "a2": ["1 2 4 5", "2 3 5", "1 2 5", "1 2 3", "1 3", "3 4"],
}


def toy(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(d, line.split()) for d, lines in TOY.items() for line in lines], "dataset string, items array<string>")

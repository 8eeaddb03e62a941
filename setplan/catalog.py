"""Registered datasets, their sizes and profiles."""

from __future__ import annotations

import threading
from dataclasses import dataclass, field
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession, functions as F

from .scratch import staged


_TASK_BYTES = 8 << 20  # of bit rows: ANDs over so few take less time than a task does to begin


@dataclass
class Catalog:
    """Named datasets of one family.  ``baskets``: dataset, items (sorted, distinct), optionally weight."""

    spark: SparkSession
    baskets: DataFrame
    sizes: dict[str, int] = field(default_factory=dict)
    counted: dict | None = None  # exact counts by (dataset, itemset), if they are kept
    singles: dict = field(default_factory=dict)  # likewise dataset -> (least count asked for, counts by item)
    bits: DataFrame | None = None  # the baskets as bit rows, if scans are to read those
    tasks: int | None = None  # of a scan of the bit rows
    entries: int = 0  # items of all packed rows
    picked: dict = field(default_factory=dict)
    counting: threading.RLock = field(default_factory=threading.RLock, repr=False)  # held while kept counts are looked up and added

    @classmethod
    def of(cls, baskets: DataFrame, keep: bool = True) -> Catalog:
        """keep: hold the baskets on executors' disks and memory while the catalog is used; they are rebuilt if lost."""
        if keep:
            baskets = baskets.persist()
        out = cls(baskets.sparkSession, baskets)
        weight = F.sum("weight") if "weight" in baskets.columns else F.count("*")
        out.sizes = {r[0]: r[1] for r in baskets.groupBy("dataset").agg(weight).collect()}  # a row per dataset
        return out

    def register(self, name: str, frame: DataFrame, items: str = "items") -> Catalog:
        """A catalog with one more dataset, from rows that hold an array of items."""
        rows = frame.select(F.lit(name).alias("dataset"), F.array_sort(F.array_distinct(F.col(items).cast("array<string>"))).alias("items")).where(F.size("items") > 0)
        if rows.isEmpty():
            raise ValueError(f"{name} has no transaction, so it has no supports")
        return Catalog.of(self.baskets.select("dataset", "items").unionByName(rows))

    def only(self, *names: str) -> DataFrame:
        return self.baskets.where(F.col("dataset").isin(*names))

    def remembering(self) -> Catalog:
        """The same baskets, of which no itemset is counted twice; what is kept grows with the candidates of all calls."""
        return Catalog(self.spark, self.baskets, dict(self.sizes), counted={}, bits=self.bits, tasks=self.tasks, entries=self.entries)

    def packed(self) -> Catalog:
        """The same baskets, dealt out to all cores and kept as bit rows too, which scans then read: for many questions over few items."""
        if "weight" in self.baskets.columns:
            raise ValueError("weighted baskets have no bit rows")
        from .operators.counting import pack

        dealt = max(self.spark.sparkContext.defaultParallelism, self.baskets.rdd.getNumPartitions())
        # Read from files, the bit rows have a short plan.  Spark keeps a text of the plan of each of its last thousand queries.
        baskets = staged(self.baskets.repartition(dealt), "baskets")
        rows = staged(pack(baskets), "bits")
        entries, size = rows.select(F.sum(F.size("items")), F.sum(F.length("bits"))).first()
        tasks = min(dealt, 1 + (size or 0) // _TASK_BYTES)
        bits = rows.coalesce(tasks).persist()
        return Catalog(self.spark, baskets, dict(self.sizes), bits=bits, tasks=tasks, entries=entries or 0)

    def side_by_side(self) -> int:
        """How many scans of the bit rows the cores take at once; baskets are scanned by all cores."""
        return max(1, self.spark.sparkContext.defaultParallelism // self.tasks) if self.tasks else 1

    def bits_of(self, datasets: list[str]) -> DataFrame:
        """The packed rows of some datasets; every question asks for few such choices, each many times."""
        key = tuple(sorted(datasets))
        if key not in self.picked:
            self.picked[key] = self.bits.where(F.col("dataset").isin(*key))
        return self.picked[key]

    def collapsed(self) -> Catalog:
        """Equal baskets as one row with a weight."""
        weight = F.sum("weight") if "weight" in self.baskets.columns else F.count("*")
        return Catalog(self.spark, self.baskets.groupBy("dataset", "items").agg(weight.alias("weight")), dict(self.sizes))

    def least_count(self, dataset: str, threshold: Fraction) -> int:
        """The smallest count whose support reaches the threshold."""
        n = self.sizes[dataset] * threshold
        return max(1 if threshold > 0 else 0, -(-n.numerator // n.denominator))

    def restricted(self, items: list[str]) -> Catalog:
        """Only these items: pushes a constraint that holds for an itemset when it holds for each of its items.  Sizes stay."""
        kept = self.baskets.withColumn("items", F.filter("items", lambda x: x.isin(items)))
        return Catalog(self.spark, kept, dict(self.sizes))

    def profile(self) -> DataFrame:
        """dataset, n, mean_len, n_items: the factors of the cost model, but density."""
        rows = self.baskets.select("dataset", "items")
        sizes = rows.groupBy("dataset").agg(F.count("*").alias("n"), F.avg(F.size("items")).alias("mean_len"))
        items = rows.select("dataset", F.explode("items").alias("item")).distinct().groupBy("dataset").agg(F.count("*").alias("n_items"))
        return sizes.join(items, "dataset")


def pair_counts(catalog: Catalog) -> DataFrame:
    """dataset, pair, cnt for every pair of items seen together."""
    pairs = F.flatten(F.transform("items", lambda x, i: F.transform(F.expr("slice(items, 1, size(items))"), lambda y: F.when(x < y, F.concat_ws("|", x, y)))))
    rows = catalog.baskets.select("dataset", F.explode(F.filter(pairs, lambda p: p.isNotNull())).alias("pair"))
    return rows.groupBy("dataset", "pair").agg(F.count("*").alias("cnt"))


def pair_density(catalog: Catalog, supports: list[float], pair_probability: str = "share", truth: str = "frequency") -> DataFrame:
    """dataset, s, density: the entropy of item pairs, counting only those more frequent than s.

    A pair's probability is its share of all pair occurrences, or its relative frequency; the test against s uses the
    frequency (or, as a variant, the probability).
    """
    pairs = pair_counts(catalog)
    n = catalog.spark.createDataFrame(list(catalog.sizes.items()), "dataset string, n long")
    total = pairs.groupBy("dataset").agg(F.sum("cnt").alias("total"))
    s = catalog.spark.createDataFrame([(float(x),) for x in supports], "s double")
    rows = pairs.join(F.broadcast(n), "dataset").join(F.broadcast(total), "dataset").crossJoin(F.broadcast(s))  # a few sampled supports
    f = F.col("cnt") / F.col("n")
    p = F.col("cnt") / (F.col("total") if pair_probability == "share" else F.col("n"))
    term = F.when((f if truth == "frequency" else p) > F.col("s"), -p * F.log(p)).otherwise(0.0)
    return rows.groupBy("dataset", "s").agg(F.sum(term).alias("density"))


def mean_density(catalog: Catalog, supports: list[float]) -> DataFrame:
    return pair_density(catalog, supports).groupBy("dataset").agg(F.avg("density").alias("density"))


def profiles(catalog: Catalog, supports: tuple[float, ...] = (0.05, 0.1, 0.2)) -> dict[str, dict]:
    """Per dataset n, mean_len, density: what the regression needs."""
    rows = catalog.profile().join(mean_density(catalog, list(supports)), "dataset", "left").collect()  # a row per dataset
    return {r["dataset"]: {"n": r["n"], "mean_len": r["mean_len"], "density": r["density"] or 0.0, "n_items": r["n_items"]} for r in rows}

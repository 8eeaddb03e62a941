"""Views of the ledger and the algebra over them.

A ledger is (dataset, itemset string, size, cnt): items sorted, joined by "|".  A frame has an itemset column and one
count column ``cnt_<dataset>`` per dataset, null where a dataset was not counted.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from ..catalog import Catalog
from .counting import Itemset
from .mining import Counts, Target, mine_shared

LEDGER = "dataset string, itemset string, size int, cnt long"


def ledger_frame(spark: SparkSession, counts: dict[str, Counts]) -> DataFrame:
    rows = [(d, "|".join(s), len(s), n) for d, found in counts.items() for s, n in found.items()]
    return spark.createDataFrame(rows, LEDGER)


def wide_support_view(ledger: DataFrame, sizes: dict[str, int], fill: str = "algebra", counts: bool = False) -> DataFrame:
    """One row per itemset, one support column per dataset: null (algebra) or 0 (sql) where the ledger has no count."""
    value = lambda d: F.max(F.when(F.col("dataset") == d, F.col("cnt")))
    wide = ledger.groupBy("itemset").agg(*[value(d).alias(f"cnt_{d}") for d in sizes])
    if fill == "sql":
        wide = wide.fillna(0, [f"cnt_{d}" for d in sizes])
    return with_supports(wide, sizes) if counts else with_supports(wide, sizes).drop(*[f"cnt_{d}" for d in sizes])


def with_supports(wide: DataFrame, sizes: dict[str, int]) -> DataFrame:
    return wide.withColumns({f"supp_{d}": F.col(f"cnt_{d}") / F.lit(n).cast("double") for d, n in sizes.items()})


def long_support_view(ledger: DataFrame, sizes: dict[str, int]) -> DataFrame:
    """One row per dataset and itemset; the dataset makes rows distinct, so there is nothing to deduplicate."""
    return ledger.select("dataset", "itemset", (F.col("cnt") / size_of(sizes)).alias("supp"))


def size_of(sizes: dict[str, int], column: str = "dataset") -> Column:
    out = F.lit(None).cast("double")
    for d, n in sizes.items():
        out = F.when(F.col(column) == d, float(n)).otherwise(out)
    return out


def widen(long: DataFrame, datasets: list[str]) -> DataFrame:
    return long.groupBy("itemset").agg(*[F.max(F.when(F.col("dataset") == d, F.col("supp"))).alias(f"supp_{d}") for d in datasets])


def lengthen(wide: DataFrame, datasets: list[str]) -> DataFrame:
    rows = wide.unpivot(["itemset"], [f"supp_{d}" for d in datasets], "dataset", "supp")
    return rows.where("supp is not null").select(F.expr("substring(dataset, 6)").alias("dataset"), "itemset", "supp")


def frame_of(catalog: Catalog, dataset: str, counts: Counts) -> DataFrame:
    return catalog.spark.createDataFrame([("|".join(s), n) for s, n in counts.items()], f"itemset string, cnt_{dataset} long")


def _counts(frame: DataFrame) -> list[str]:
    return [c for c in frame.columns if c.startswith("cnt_")]


def meet(left: DataFrame, right: DataFrame) -> DataFrame:
    """Itemsets of both, with the counts of both."""
    return _joined(left, right, "inner")


def merge(left: DataFrame, right: DataFrame) -> DataFrame:
    """Itemsets of either, with the counts there are."""
    return _joined(left, right, "full")


def _joined(left: DataFrame, right: DataFrame, how: str) -> DataFrame:
    both = [c for c in _counts(left) if c in _counts(right)]
    renamed = right
    for c in both:
        renamed = renamed.withColumnRenamed(c, f"{c}__r")
    out = left.join(renamed, "itemset", how)
    for c in both:
        out = out.withColumn(c, F.coalesce(c, f"{c}__r")).drop(f"{c}__r")
    return out


def tighten(frame: DataFrame, catalog: Catalog, dataset: str, threshold) -> DataFrame:
    """A selection in place of a call, where the frame was mined at a threshold that is no higher."""
    return frame.where(F.col(f"cnt_{dataset}") >= catalog.least_count(dataset, Fraction(str(threshold))))


def itemsets_of(frame: DataFrame) -> DataFrame:
    return frame.select("itemset")


def closure_violations(frame: DataFrame) -> DataFrame:
    """Parts with one item less that a set of itemsets lacks; empty if it is closed downwards."""
    items = frame.select(F.split("itemset", r"\|").alias("s")).where(F.size("s") > 1)
    parts = items.select(F.explode(F.expr("transform(s, x -> array_join(array_remove(s, x), '|'))")).alias("itemset")).distinct()
    return parts.join(frame.select("itemset"), "itemset", "left_anti")


def eval_algebra(catalog: Catalog, columns: list[dict[str, Fraction]], max_len: int = 99) -> DataFrame:
    """Naive evaluation: every (dataset, threshold) mined, each clause a chain of meets, the clauses merged."""
    keys = sorted({(d, t) for c in columns for d, t in c.items() if t > 0})
    found = mine_shared(catalog, [Target(d, t) for d, t in keys], max_len)
    frames = {k: frame_of(catalog, k[0], counts) for k, counts in zip(keys, found, strict=True)}
    out = None
    for column in columns:
        clause = None
        for d, t in sorted(column.items()):
            if t > 0:
                clause = frames[d, t] if clause is None else meet(clause, frames[d, t])
        out = clause if out is None else merge(out, clause)
    return out


def universe_of(known: dict[str, Counts], catalog: Catalog, universe: frozenset) -> set[Itemset]:
    """The itemsets of a symbolic universe: union of intersections of what is known to reach thresholds."""
    out: set[Itemset] = set()
    for conj in universe:
        parts = []
        for d, t in conj:
            least = catalog.least_count(d, t)
            parts.append({s for s, n in known.get(d, {}).items() if n >= least})
        if parts:
            out |= set.intersection(*parts)
    return out

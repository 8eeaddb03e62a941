"""Measures of itemsets and of runs."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, functions as F
from pyspark.sql.types import ArrayType, DoubleType, StringType, StructField, StructType


def rules_across(wide: DataFrame, datasets: list[str], min_conf: float = 0.0) -> DataFrame:
    """antecedent, consequent (one item), and per dataset supp, conf and lift, from a wide frame with counts.

    Every part of an answer's itemset must be in the frame, as closed slices guarantee.
    """
    counts = [f"cnt_{d}" for d in datasets]
    items = wide.select(F.split("itemset", r"\|").alias("s"), *counts).where(F.size("s") > 1)
    split = items.select(F.explode("s").alias("consequent"), "s", *counts).select(
        F.expr("array_join(array_remove(s, consequent), '|')").alias("antecedent"), "consequent", *counts
    )
    part = lambda key, tag: wide.select(F.col("itemset").alias(key), *[F.col(c).alias(f"{c}_{tag}") for c in counts])
    rows = split.join(part("antecedent", "x"), "antecedent").join(part("consequent", "y"), "consequent")
    out = ["antecedent", "consequent"]
    for d in datasets:
        rows = rows.withColumn(f"conf_{d}", F.col(f"cnt_{d}") / F.col(f"cnt_{d}_x").cast("double"))
        out.append(f"conf_{d}")
    keep = F.lit(False)
    for d in datasets:
        keep = keep | (F.col(f"conf_{d}") >= min_conf)
    return rows.where(keep).select(*out, *counts, *[f"cnt_{d}_{t}" for d in datasets for t in "xy"])


def lift(cnt: str, left: str, right: str, n: int) -> Column:
    return F.col(cnt) * float(n) / (F.col(left).cast("double") * F.col(right))


def leverage(cnt: str, left: str, right: str, n: int) -> Column:
    return F.col(cnt) / float(n) - F.col(left) / float(n) * (F.col(right) / float(n))


def growth_rate(low: str, high: str) -> Column:
    return F.when(F.col(low) > 0, F.col(high) / F.col(low))


def contrast(a: str, b: str) -> Column:
    return F.abs(F.col(a) - F.col(b))


@F.pandas_udf(DoubleType())
def entropy_udaf(p: pd.Series) -> float:
    """Entropy of probabilities; the vectorised cross-check of the built-in expression."""
    import numpy as np

    p = p[p > 0].to_numpy()
    return float(-(p * np.log(p)).sum())


@F.udtf(returnType=StructType([StructField("itemset", ArrayType(StringType()))]))
class SubsetsOf:
    """All non-empty parts of a basket up to a size: the brute-force reference's powerset."""

    def eval(self, items, max_len: int):
        import itertools

        for k in range(1, max_len + 1):
            for c in itertools.combinations(sorted(items), k):
                yield (list(c),)


def register(spark: SparkSession) -> None:
    """SQL functions of fixed arity, and the powerset table function."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION derived_support2(sa DOUBLE, na BIGINT, sb DOUBLE, nb BIGINT) RETURNS DOUBLE RETURN (sa * na + sb * nb) / (na + nb)")
    for name, op in (("increasing", "<"), ("decreasing", ">")):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}4(a DOUBLE, b DOUBLE, c DOUBLE, d DOUBLE) RETURNS BOOLEAN RETURN a {op} b AND b {op} c AND c {op} d")
    spark.udtf.register("subsets_of", SubsetsOf)


#: Upper edges of the ratio first/second time, and the buckets' names: faster by 4, by 2, less, alike, and slower likewise.
BUCKETS = ["s1_4x", "s1_2x", "s1_less", "same", "s2_less", "s2_2x", "s2_4x"]


def speedup_bucket(first: str, second: str) -> Column:
    """Which of the seven buckets a query falls in; ``first`` is the method whose gain counts as positive."""
    a, b = F.col(first), F.col(second)
    alike = F.abs(a - b) / F.greatest(a, b) < 0.05
    return (
        F.when(alike, "same").when(b / a >= 4, "s1_4x").when(b / a >= 2, "s1_2x").when(b > a, "s1_less")
        .when(a / b >= 4, "s2_4x").when(a / b >= 2, "s2_2x").otherwise("s2_less")
    )


def speedup_histogram(times: DataFrame, first: str, second: str) -> DataFrame:
    """workload and the number of queries in each bucket."""
    counted = times.select("workload", speedup_bucket(first, second).alias("bucket"))
    return counted.groupBy("workload").agg(*[F.count(F.when(F.col("bucket") == b, 1)).alias(b) for b in BUCKETS])


def shares(histogram: DataFrame) -> DataFrame:
    """Shares of alike, better and worse queries."""
    better, worse = F.col("s1_4x") + F.col("s1_2x") + F.col("s1_less"), F.col("s2_4x") + F.col("s2_2x") + F.col("s2_less")
    total = (better + worse + F.col("same")).cast("double")
    return histogram.select("workload", (F.col("same") / total).alias("same"), (better / total).alias("better"), (worse / total).alias("worse"))


def average_seconds(times: DataFrame) -> DataFrame:
    """workload, planner, queries, seconds, plan_s from timing rows."""
    return times.groupBy("workload", "planner").agg(F.count("*").alias("queries"), F.avg("run_s").alias("seconds"), F.avg("plan_s").alias("plan_s"))


def speedups(times: DataFrame, baseline: str) -> DataFrame:
    """Average and largest ratio of the baseline's time to each planner's, and the cut of the mean."""
    base = times.where(F.col("planner") == baseline).select("workload", "query_id", F.col("run_s").alias("base_s"))
    rows = times.where(F.col("planner") != baseline).join(base, ["workload", "query_id"])
    return rows.groupBy("workload", "planner").agg(
        F.avg(F.col("base_s") / F.col("run_s")).alias("mean_speedup"), F.max(F.col("base_s") / F.col("run_s")).alias("max_speedup"),
        (1 - F.avg("run_s") / F.avg("base_s")).alias("cut_of_mean"),
    )


def same_plan_rate(plans: list[tuple[str, object]], a: str, b: str) -> float:
    """Share of queries on which two planners give equivalent plans; plans: (planner, canonical form) in query order."""
    left, right = [f for p, f in plans if p == a], [f for p, f in plans if p == b]
    return sum(x == y for x, y in zip(left, right, strict=True)) / max(1, len(left))

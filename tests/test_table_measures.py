"""Plans and measures whose thresholds and times are read from a table."""

import pytest
from pyspark.errors import AnalysisException

from setplan import registry
from setplan.functions import measures

FROM_TABLES = """cost_overlap_rules meas_average_seconds meas_op_counts meas_same_plan_cost meas_same_plans meas_shares meas_speedup_buckets meas_speedups plan_costs_example plan_costs_sample plan_counts plan_grid_example""".split()
#: One query on each side of every bucket's edge.
TIMES = [(1.0, 4.0), (1.0, 3.9), (1.0, 2.0), (1.0, 1.9), (1.0, 1.04), (1.04, 1.0), (1.9, 1.0), (2.0, 1.0), (3.9, 1.0), (4.0, 1.0), (1.0, 1.06)]
RUNS = [("naive", 1, 0.0, 8.0), ("greedy", 1, 0.1, 4.0), ("bounded", 1, 0.2, 2.0), ("naive", 2, 0.0, 6.0), ("greedy", 2, 0.1, 6.0), ("bounded", 2, 0.4, 1.0)]


@pytest.mark.parametrize("name", FROM_TABLES)
def test_reads_its_table(spark, tmp_path, name):
    with pytest.raises(AnalysisException):
        registry.queries()[name](spark, str(tmp_path)).collect()


def test_bucket_edges_and_shares(spark):
    counted = measures.speedup_histogram(spark.createDataFrame([("w", a, b) for a, b in TIMES], "workload string, first double, second double"), "first", "second")
    assert [tuple(r) for r in counted.collect()] == [("w", 1, 2, 2, 2, 1, 2, 1)]
    assert [tuple(round(x * 11, 9) for x in r[1:]) for r in measures.shares(counted).collect()] == [(2, 5, 4)]


def test_means_and_gains(spark):
    runs = spark.createDataFrame([("w", *r) for r in RUNS], "workload string, planner string, query_id long, plan_s double, run_s double")
    assert {r["planner"]: (r["queries"], r["seconds"], round(r["plan_s"], 9)) for r in measures.average_seconds(runs).collect()} == {"naive": (2, 7.0, 0.0), "greedy": (2, 5.0, 0.1), "bounded": (2, 1.5, 0.3)}
    assert {r["planner"]: (r["mean_speedup"], r["max_speedup"], round(r["cut_of_mean"] * 14, 9)) for r in measures.speedups(runs, "naive").collect()} == {"greedy": (1.5, 2.0, 4), "bounded": (5.0, 6.0, 11)}

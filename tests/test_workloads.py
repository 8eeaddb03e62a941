"""The measures over the workloads ask everything: every group, question and planner, nothing cut by length."""

import pyarrow as pa
import pytest

from setplan import registry, workloads
from setplan.catalog import Catalog


@pytest.fixture
def asked(monkeypatch):
    """run_group replaced by rows of fixed times; what it was asked for."""
    calls = []

    def rows(catalog, group, questions, planners=None, fitted=None, max_len=99, shared_scan=True):
        calls.append((group, [q.number for q in questions], list(planners or workloads.PLANNERS), max_len))
        return [
            {"workload": group, "query_id": q.number, "template": q.template, "planner": p, "plan_s": 0.5, "run_s": 8.0 if p == "naive" else 2.0, "answers": 1,
             "digest": "other" if (group, q.number, p) == ("baskets_6", 59, "dynamic_row") else "same"}
            for q in questions for p in (planners or workloads.PLANNERS)
        ]

    monkeypatch.setattr(workloads, "run_group", rows)
    monkeypatch.setattr(workloads, "regression", lambda catalog, runs=None: None)
    monkeypatch.setattr(registry, "catalog", lambda spark, d, name: None)
    monkeypatch.setattr(registry, "_all_runs", {})  # rows kept for the session
    return calls


def whole(calls) -> bool:
    return calls == [(g, list(range(60)), list(workloads.PLANNERS), 99) for g in workloads.GROUPS]


def test_times_cover_the_workloads(spark, asked):
    got = {(r["workload"], r["planner"]): r for r in registry.queries()["meas_workload_times"](spark, "").collect()}
    assert whole(asked) and set(got) == {(g, p) for g in workloads.GROUPS for p in workloads.PLANNERS}
    assert {r["queries"] for r in got.values()} == {60}
    row = got["baskets_6", "bounded_row"]
    assert (row["seconds"], row["mean_speedup"], row["s1_4x"], row["share_better"]) == (2.0, 4.0, 60, 1.0)


def test_plan_times_keep_fallbacks_apart(spark, monkeypatch):
    asked = []

    def rows(group, n=60, cost=None, granularities=(1, 2, 3), max_seconds=60.0):
        asked.append((group, n, max_seconds))
        at = {"workload": group, "planner": "bounded", "granularity": 1, "cells": 9}
        return [
            at | {"query_id": 0, "plan_s": 1.0, "states": 10, "calls": 4, "fallback": ""}, at | {"query_id": 1, "plan_s": 3.0, "states": 30, "calls": 6, "fallback": ""},
            at | {"query_id": 2, "plan_s": 60.5, "states": 2, "calls": 1, "fallback": "granularity 1 over budget"},
        ]

    monkeypatch.setattr(workloads, "planning_rows", rows)
    got = registry.queries()["meas_plan_times"](spark, "").collect()
    assert asked == [(g, 60, 60.0) for g in workloads.GROUPS]
    assert {(r["queries"], r["plan_s"], r["states"], r["calls"], r["fallbacks"], r["fallback_s"]) for r in got} == {(3, 2.0, 20.0, 5.0, 1, 60.5)}


def test_equal_answers_ask_everything_and_compare_sets(spark, asked):
    got = {(r["workload"], r["query_id"]): r["equal"] for r in registry.queries()["meas_equal_answers_all"](spark, "").collect()}
    assert whole(asked) and len(got) == 240
    assert [k for k, v in got.items() if not v] == [("baskets_6", 59)]  # as many answers, but others


def test_digest_sees_the_itemsets_not_their_order():
    table = lambda *rows: pa.table({"itemset": [r[0] for r in rows], "supp_a": [r[1] for r in rows]})
    assert workloads.answer_digest(table(("x", 0.5), ("y", 0.2))) == workloads.answer_digest(table(("y", 0.2), ("x", 0.5)))
    assert len({workloads.answer_digest(t) for t in (table(("x", 0.5)), table(("y", 0.5)), table(("x", 0.4)))}) == 3


def test_training_runs_time_whole_calls(spark):
    cat = Catalog.of(spark.createDataFrame([("a", list("vwxyz"))] * 3, "dataset string, items array<string>"))
    assert {r["itemsets"] for r in workloads.collect_runs(cat)} == {31}


def test_plans_are_made_in_tasks(spark, monkeypatch):
    known = lambda rows: sorted(tuple(v for k, v in r.items() if k != "plan_s") for r in rows)
    monkeypatch.setattr(workloads.SparkSession, "getActiveSession", lambda: None)
    want = known(workloads.planning_rows("baskets_4", 6))
    monkeypatch.undo()

    def here(*args):
        raise AssertionError("planned on the driver")

    monkeypatch.setattr(workloads, "make_plan", here)
    got = workloads.planning_rows("baskets_4", 6)
    assert known(got) == want and len(got) == 42 and all(r["plan_s"] > 0 for r in got)

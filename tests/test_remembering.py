"""A catalog that remembers its counts gives the same answers with fewer scans, and small answers take no job."""

import pytest

from setplan import registry, workloads
from setplan.catalog import Catalog
from setplan.operators import counting, mining


@pytest.fixture
def scans(monkeypatch):
    seen = []

    def counted(baskets, wanted):
        seen.append({(d, c) for d, cs in wanted.items() for c in cs})
        return counting.count_itemsets(baskets, wanted)

    monkeypatch.setattr(mining, "count_itemsets", counted)
    return seen


def test_nothing_is_counted_twice(spark, scans):
    rows = [("a", list("vwx")), ("a", list("vw")), ("a", list("vxy")), ("b", list("vwx")), ("b", list("wx")), ("b", list("v")), ("c", list("vwxy")), ("c", list("vw")), ("d", list("xw"))]
    plain = Catalog.of(spark.createDataFrame(rows * 2, "dataset string, items array<string>"))
    asked = workloads.group_questions("records_4", 3)
    want = workloads.run_group(plain, "records_4", asked)
    before, scans[:] = len(scans), []
    got = workloads.run_group(plain.remembering(), "records_4", asked)
    assert [(r["query_id"], r["planner"], r["answers"], r["digest"]) for r in got] == [(r["query_id"], r["planner"], r["answers"], r["digest"]) for r in want]
    assert len({r["planner"] for r in got}) == 5 and sum(map(len, scans)) == len(set().union(*scans)) and len(scans) < before / 3


def test_equal_answers_all_remembers(spark, monkeypatch):
    monkeypatch.setattr(workloads, "regression", lambda catalog, runs=None: None)
    cat = Catalog.of(spark.createDataFrame([("a", ["x"])], "dataset string, items array<string>"))
    monkeypatch.setattr(registry, "catalog", lambda spark, d, name: cat)
    seen = []
    monkeypatch.setattr(workloads, "run_group", lambda catalog, group, asked, fitted=None: seen.append(catalog) or [{"workload": group, "query_id": 0, "digest": "x"}])
    assert registry.queries()["meas_equal_answers_all"](spark, "").count() == 4
    assert all(c.counted is not None for c in seen) and cat.counted is None and len({id(c) for c in seen}) == 2


def test_plans_need_no_scan_of_their_own(spark, scans, monkeypatch):
    rows = [("a", list("vwx")), ("a", list("vw")), ("a", list("vxy")), ("b", list("vwx")), ("b", list("wx")), ("b", list("v")), ("c", list("vwxy")), ("c", list("vw")), ("d", list("xw"))]
    plain = Catalog.of(spark.createDataFrame(rows * 2, "dataset string, items array<string>"))
    asked = workloads.group_questions("records_4", 6)
    want = workloads.run_group(plain, "records_4", asked)
    foresee, after = workloads.foresee, []
    monkeypatch.setattr(workloads, "foresee", lambda *a: foresee(*a) or (after.append(len(scans)), scans.clear()))
    got = workloads.run_group(plain.remembering(), "records_4", asked)
    assert [(r["query_id"], r["planner"], r["digest"]) for r in got] == [(r["query_id"], r["planner"], r["digest"]) for r in want]
    assert after and after[0] > 0 and not scans
    monkeypatch.setattr(workloads, "foresee", lambda *a: None)  # what was not foreseen is still counted
    late = workloads.run_group(plain.remembering(), "records_4", asked)
    assert [r["digest"] for r in late] == [r["digest"] for r in want] and scans

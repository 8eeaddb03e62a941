"""Packed baskets give the counts of plain ones, and the workloads are asked of them."""

import random
import threading

import pytest

from setplan import registry, workloads
from setplan.catalog import Catalog, profiles
from setplan.operators import counting, mining
from setplan.operators.mining import Target, mine_shared, support_of


@pytest.fixture
def plain(spark):
    rng = random.Random(3)
    rows = [(rng.choice("aabcd"), sorted(rng.sample("uvwxyz", rng.randint(0, 6)))) for _ in range(300)]
    rows += [("e", []), ("f", ["only"]), ("g", None)]
    return Catalog.of(spark.createDataFrame(rows, "dataset string, items array<string>").repartition(3))


def test_same_counts(plain, monkeypatch):
    packed = plain.packed()
    targets = [Target(d, workloads.Fraction(1, 5)) for d in "abcdf"]
    want = mine_shared(plain, targets)
    asked = {"a": [("u",), ("u", "v"), ("nowhere",), ("u", "nowhere")], "e": [("u",)], "f": [("only",), ("u",)], "g": [("u",)]}
    for partial in (counting._PARTIAL, 0):  # added up on the driver, or shuffled
        monkeypatch.setattr(counting, "_PARTIAL", partial)
        packed.entries = 10 if partial else 10**7
        assert mine_shared(packed, targets) == want and want[0]
        assert support_of(packed, asked) == support_of(plain, asked)
    assert packed.sizes == plain.sizes and {d: pytest.approx(p) for d, p in profiles(plain).items()} == profiles(packed)
    with pytest.raises(ValueError):
        plain.collapsed().packed()


def test_rows_of_several_pieces(spark, plain):
    pieces = counting.pack(plain.baskets, 7)
    assert pieces.selectExpr("sum(n)").first()[0] == 303 and pieces.count() > 5
    asked = {d: [("u", "v"), ("w", "x", "y")] for d in "abcd"}
    assert counting.count_itemsets(pieces, asked) == counting.count_itemsets(plain.baskets, asked)


def test_workload_times_scan_packed_rows(spark, plain, monkeypatch):
    monkeypatch.setattr(registry, "catalog", lambda spark, d, name: plain)
    monkeypatch.setattr(registry, "_all_runs", {})
    monkeypatch.setattr(workloads, "regression", lambda catalog, runs=None: None)
    seen, scanned = [], []
    monkeypatch.setattr(workloads, "group_questions", lambda group, n=60: workloads.questions(list("abcd"), 1, 4, ("0.3", "0.2")))
    monkeypatch.setattr(mining, "count_itemsets", lambda rows, wanted, tasks=None: scanned.append("bits" in rows.columns) or counting.count_itemsets(rows, wanted, tasks))
    run = workloads.run_group
    monkeypatch.setattr(workloads, "run_group", lambda catalog, *a, **k: seen.append(catalog) or run(catalog, *a, **k))
    rows = registry._runs_of(spark, "")
    assert len({id(c) for c in seen}) == 2 and scanned and all(scanned)  # packed once a family, and every question scans anew
    want = run(plain, "records_4", workloads.group_questions("records_4"))
    assert [(r["planner"], r["answers"], r["digest"]) for r in rows[:5]] == [(r["planner"], r["answers"], r["digest"]) for r in want]


def test_questions_run_side_by_side(plain, monkeypatch):
    packed, together, ask = plain.packed(), threading.Barrier(2), workloads.ask
    assert packed.side_by_side() == 2 and plain.side_by_side() == 1  # local[2], and a scan has one task
    questions = workloads.questions(list("abcd"), 2, 4, ("0.3", "0.2"))
    want = workloads.run_group(plain, "records_4", questions)
    monkeypatch.setattr(workloads, "ask", lambda *a, **k: together.wait(30) is None or ask(*a, **k))
    got = workloads.run_group(packed, "records_4", questions)
    assert [(r["query_id"], r["planner"], r["digest"]) for r in got] == [(r["query_id"], r["planner"], r["digest"]) for r in want]
    packed.tasks = 2
    assert packed.side_by_side() == 1

"""Query sets of the experiments, drawn deterministically, and their runs under every planner."""

from __future__ import annotations

import hashlib
import itertools
import time
from collections.abc import Callable, Iterable, Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from fractions import Fraction

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .catalog import Catalog, profiles
from .conditions import Condition, S, at_least, relax
from .operators.mining import Target, TooManyItemsets, mine_shared, support_of
from .plans.cost import InverseSupportCost, RegressionCost, fit_regression
from .plans.grid import CoverGrid
from .plans.planners import make_plan
from .runner import ask


def draws(seed: int) -> Iterator[int]:
    """A linear congruential sequence, so that every engine draws alike."""
    x = seed * 2654435761 % 2**31 + 1
    while True:
        x = (1103515245 * x + 12345) % 2**31
        yield x >> 8


@dataclass(frozen=True)
class Question:
    number: int
    template: str
    condition: Condition


def _template(k: int, names: list[str], high: Fraction, low: Fraction) -> tuple[str, Condition]:
    at = lambda d, t: S(d) >= t
    if k == 0:
        return "all", _all(at(d, high) for d in names)
    if k == 1:
        return "one_low", _all(at(d, low if i == 0 else high) for i, d in enumerate(names))
    if k == 2:
        half = max(1, len(names) // 2)
        return "two_ways", (_all(at(d, high) for d in names[:half]) & at(names[-1], low)) | _all(at(d, high) for d in names[half:])
    if k == 3:
        return "k_of_m", at_least(max(2, len(names) - 1), high, names)
    if k == 4:
        return "one_negative", _all(at(d, high) for d in names[:-1]) & (S(names[-1]) < high)
    pairs = [at(a, high) | at(b, low) for a, b in itertools.pairwise(names)]
    return "any_of_each", _all(pairs)


def _all(parts) -> Condition:
    parts = list(parts)
    out = parts[0]
    for p in parts[1:]:
        out = out & p
    return out


def questions(names: list[str], n: int, use: int, supports: tuple[str, ...], seed: int = 1) -> list[Question]:
    """n questions over ``use`` of the datasets each, six templates in turn, thresholds from a grid."""
    rng, out = draws(seed), []
    for i in range(n):
        left = list(names)
        chosen = sorted(left.pop(next(rng) % len(left)) for _ in range(use))
        a, b = sorted((Fraction(supports[next(rng) % len(supports)]) for _ in range(2)), reverse=True)
        out.append(Question(i, *_template(i % 6, chosen, a, b)))
    return out


#: The query groups: family, datasets per question, thresholds.  Fixed values.
GROUPS = {
    "records_4": ("record_skew", 4, ("0.6", "0.5", "0.4", "0.3")),
    "baskets_3": ("perturbed_9", 3, ("0.2", "0.15", "0.1", "0.08")),
    "baskets_4": ("perturbed_9", 4, ("0.2", "0.15", "0.1", "0.08")),
    "baskets_6": ("perturbed_9", 6, ("0.2", "0.15", "0.1", "0.08")),
}


def group_questions(group: str, n: int = 60, supports: tuple | None = None) -> list[Question]:
    """The group's questions, at its own thresholds or at others."""
    family, use, own = GROUPS[group]
    supports = supports or own
    return questions(list("abcd" if family == "record_skew" else "abcdefghi"), n, use, supports, seed=1 + list(GROUPS).index(group))


def collect_runs(catalog: Catalog, supports: tuple[str, ...] = ("0.5", "0.4", "0.3", "0.2"), max_len: int = 99) -> list[dict]:
    """Timed unrestricted calls: what the regression is fitted on."""
    out = []
    for d in sorted(catalog.sizes):
        for s in supports:
            began = time.perf_counter()
            found = mine_shared(catalog, [Target(d, Fraction(s))], max_len)[0]
            out.append({"dataset": d, "s": float(s), "seconds": time.perf_counter() - began, "itemsets": len(found)})
    return out


def regression(catalog: Catalog, runs: list[dict] | None = None) -> RegressionCost:
    return fit_regression(runs or collect_runs(catalog), profiles(catalog))


PLANNERS = {"naive": ("naive", 0), "greedy_simple": ("greedy", 0), "greedy_fitted": ("greedy", 0), "bounded_row": ("bounded", 3), "dynamic_row": ("dynamic", 3)}


def answer_digest(answers: pa.Table) -> str:
    """A digest of the itemsets and their supports, whatever their order."""
    names = sorted(answers.column_names)
    lines = sorted(repr([row[c] for c in names]) for row in answers.to_pylist())
    return hashlib.sha256("\n".join([repr(names), *lines]).encode()).hexdigest()


def run_group(catalog: Catalog, group: str, asked: list[Question], planners: dict | None = None, fitted: RegressionCost | None = None, max_len: int = 99, shared_scan: bool = True) -> list[dict]:
    """Timing rows: workload, query_id, template, planner, plan_s, run_s, est_cost, calls, answers, and a digest of the answer set.

    A question's planners run one after another.  Where scans of packed baskets have fewer tasks than there are cores,
    questions run side by side, so seconds are those of a busy session, for all planners alike.
    """
    if catalog.counted is not None:
        foresee(catalog, group)

    def rows_of(q: Question) -> list[dict]:
        out = []
        for name, (planner, granularity) in (planners or PLANNERS).items():
            cost = InverseSupportCost() if name == "greedy_simple" or fitted is None else fitted
            note: dict = {}
            began = time.perf_counter()
            answers = ask(catalog, q.condition, planner, granularity or 3, cost, max_len=max_len, note=note, shared_scan=shared_scan).toArrow()  # the answer itself
            run_s, run = time.perf_counter() - began, note["run"]
            seeds, refines = note["plan"].op_counts()
            out.append({
                "workload": group, "query_id": q.number, "template": q.template, "planner": name, "plan_s": note["plan_s"], "run_s": run_s,
                "mine_s": run.seconds, "est_cost": float(note["est_cost"]), "seeds": seeds, "refines": refines,
                "candidates": sum(x["candidates"] for x in run.log), "answers": answers.num_rows, "digest": answer_digest(answers),
            })
        return out

    pool = ThreadPoolExecutor(catalog.side_by_side())
    try:
        return [row for rows in pool.map(rows_of, asked) for row in rows]
    finally:
        pool.shutdown(cancel_futures=True)


def foresee(catalog: Catalog, group: str) -> None:
    """Count what the group's plans can come to, in a few scans, for a catalog that remembers.

    A plan's candidates at a higher threshold are among those at the group's lowest one, and its universes hold itemsets
    found in some dataset.  A plan that asks for more scans for it.
    """
    least = min(map(Fraction, GROUPS[group][2]))
    try:
        found = mine_shared(catalog, [Target(d, least) for d, n in catalog.sizes.items() if n])
    except TooManyItemsets:
        return
    somewhere = sorted(set().union(*found))
    support_of(catalog, {d: somewhere for d in catalog.sizes})


_PLANNED = "workload string, query_id long, planner string, granularity long, cells long, plan_s double, states long, calls long, fallback string"


def _planned(group: str, number: int, grid: CoverGrid, planner: str, granularities: tuple, cost, max_seconds: float) -> list[dict]:
    out = []
    for g in granularities:
        plan, note = make_plan(grid, planner, g, cost, max_seconds)
        out.append({"workload": group, "query_id": number, "planner": planner, "granularity": g, "cells": len(grid.cells), "plan_s": note["plan_s"], "states": note.get("states", 0), "calls": len(plan.ops), "fallback": note["fallback"]})
    return out


def planning_rows(group: str, n: int = 60, cost=None, granularities=(1, 2, 3), max_seconds: float = 60.0) -> list[dict]:
    """Planning times of every planner under the planner's own budget; no data is touched.  ``fallback`` tells a coarser planner's plan.

    In a session each question and planner is a task, so plans are made side by side, each with a core and the whole
    budget of its own.  Tasks import this package, as those of the counting jobs do.
    """
    grids = [(q.number, CoverGrid.of(relax(q.condition))) for q in group_questions(group, n)]
    asked = [(group, number, grid, planner, gs, cost, max_seconds) for number, grid in grids for planner, gs in (("greedy", (3,)), ("bounded", granularities), ("dynamic", granularities))]
    spark = SparkSession.getActiveSession()
    if spark is None or not asked:
        return [r for x in asked for r in _planned(*x)]
    asked.sort(key=lambda x: -len(x[2].cells))  # the longest first, so that none of them begins last

    def run(batches):
        for batch in batches:
            for i in batch.column(0).to_pylist():
                yield pa.RecordBatch.from_pylist(_planned(*asked[i]))

    rows = spark.range(0, len(asked), 1, len(asked)).mapInArrow(run, _PLANNED).collect()  # seven rows a question
    return sorted((r.asDict() for r in rows), key=lambda r: r["query_id"])


def run_all(catalog_of: Callable[[str], Catalog], groups: Iterable[str] | None = None, n: int = 60, of: Callable[[Catalog], Catalog] = lambda c: c) -> list[dict]:
    """Timing rows of every group's questions under every planner; the fitted cost is fitted on the group's own family.

    ``of``: what to ask instead of a family's catalog, once a family.
    """
    out, fitted, asked = [], {}, {}
    for group in groups or GROUPS:
        family = GROUPS[group][0]
        catalog = catalog_of(family)
        if family not in fitted:
            fitted[family], asked[family] = regression(catalog), of(catalog)
        out += run_group(asked[family], group, group_questions(group, n), fitted=fitted[family])
    return out


def timing_frame(spark, rows: list[dict]) -> DataFrame:
    return spark.createDataFrame(rows)

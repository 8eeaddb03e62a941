"""Answering a question: relax, plan, mine, complete, select."""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from fractions import Fraction

import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from .catalog import Catalog
from .conditions import Condition, datasets_of, relax, to_sql
from .operators.algebra import universe_of, with_supports
from .operators.counting import Itemset
from .operators.mining import Counts, MiningLog, Target, mine_shared, support_of
from .plans.cost import InverseSupportCost, plan_cost
from .plans.grid import CoverGrid, MiningPlan
from .plans.planners import make_plan


@dataclass
class Run:
    """What a plan's execution found and took."""

    known: dict[str, Counts] = field(default_factory=dict)
    log: list[dict] = field(default_factory=list)
    seconds: float = 0.0


def run_plan(catalog: Catalog, plan: MiningPlan, max_len: int = 99, shared_scan: bool = True) -> Run:
    """Seeds, then level by level; operators of a stage share their scans unless told otherwise."""
    out, began = Run(), time.perf_counter()

    def learn(dataset: str, counts: Counts) -> None:
        mine = out.known.setdefault(dataset, {})
        mine.update(counts)

    for k, stage in enumerate([plan.seeds, *plan.levels]):
        targets = [Target(o.dataset, o.threshold, None if o.seed else universe_of(out.known, catalog, o.universe)) for o in stage]
        groups = [list(zip(stage, targets, strict=True))] if shared_scan else [[x] for x in zip(stage, targets, strict=True)]
        for group in groups:
            log = MiningLog()
            found = mine_shared(catalog, [t for _, t in group], max_len, log=log)
            for (op, t), counts in zip(group, found, strict=True):
                learn(op.dataset, counts)
                out.log.append({"stage": k, "dataset": op.dataset, "threshold": float(op.threshold), "seed": op.seed, "universe": len(t.universe) if t.universe is not None else None, "found": len(counts), "passes": log.passes, "candidates": log.candidates, "seconds": log.seconds})
    assert plan.done, "the plan leaves cells unpainted"
    out.seconds = time.perf_counter() - began
    return out


def candidates(catalog: Catalog, grid: CoverGrid, known: dict[str, Counts]) -> set[Itemset]:
    """Itemsets that reach every bound of some column.

    Each cell was counted over a universe that holds the intersection of its column's other painted cells, so an itemset
    of the clause has all its counts, and a missing count means that the clause is false.
    """
    out: set[Itemset] = set()
    for column in grid.columns:
        sets = [{s for s, n in known.get(d, {}).items() if n >= catalog.least_count(d, t)} for d, t in column if t > 0]
        out |= set.intersection(*sets)
    return out


def ask(
    catalog: Catalog, condition: Condition, planner: str = "bounded", granularity: int = 3, cost=None, fill: str = "sql", max_len: int = 99,
    simplify: bool = True, datasets: list[str] | None = None, plan: MiningPlan | None = None, shared_scan: bool = True, counts: bool = False, note: dict | None = None,
) -> DataFrame:
    """itemset and supp_<dataset> of every itemset that meets the condition.

    fill="sql": every dataset column is complete, 0 for an absent itemset; fill="algebra": null where the plan had no
    need to count.
    """
    sizes = {d: catalog.sizes[d] for d in (datasets or sorted(set(datasets_of(condition))))}
    used = datasets_of(condition)
    if plan is None:
        grid = CoverGrid.of(relax(condition, catalog.sizes, simplify))
        plan, how = make_plan(grid, planner, granularity, cost or InverseSupportCost())
    else:
        grid, how = plan.grid, {"planner": "given"}
    run = run_plan(catalog, plan, max_len, shared_scan)
    found = candidates(catalog, grid, run.known)
    needed = list(sizes) if fill == "sql" else used
    missing = {d: [s for s in found if s not in run.known.get(d, {})] for d in dict.fromkeys([*needed, *used])}
    missing = {d: c for d, c in missing.items() if c}
    if missing and (fill == "sql" or grid_needs(condition)):
        for (d, s), n in support_of(catalog, missing).items():
            run.known.setdefault(d, {})[s] = n
    if note is not None:
        note |= how | {"run": run, "plan": plan, "est_cost": plan_cost(plan, _bound(cost, plan))}
    names = list(dict.fromkeys([*sizes, *used]))
    rows = sorted(found)
    columns = {"itemset": pa.array(["|".join(s) for s in rows], pa.string()), "size": pa.array(map(len, rows), pa.int32())}
    columns |= {f"cnt_{d}": pa.array([run.known.get(d, {}).get(s) for s in rows], pa.int64()) for d in names}
    wide = catalog.spark.createDataFrame(pa.table(columns))  # a local relation while small: no job of its own
    all_sizes = {d: catalog.sizes[d] for d in names}
    answer = with_supports(wide.where(F.expr(to_sql(condition, catalog.sizes))), all_sizes)
    return answer.select("itemset", *(f"cnt_{d}" for d in sizes if counts), *(f"supp_{d}" for d in sizes))


def _bound(cost, plan: MiningPlan):
    cost = cost or InverseSupportCost()
    return cost.for_grid(plan.grid) if hasattr(cost, "for_grid") else cost


def grid_needs(condition: Condition) -> bool:
    """Whether the condition can only be told with all of its datasets' counts: anything but lower bounds joined by and/or."""
    from .conditions import And, AtLeast, Compare, Or

    if isinstance(condition, And | Or):
        return any(grid_needs(p) for p in condition.parts)
    if isinstance(condition, Compare):
        return len(condition.datasets) > 1 or condition.op != ">="
    return not (isinstance(condition, AtLeast) and condition.op == ">=")


def explain(catalog: Catalog, condition: Condition, planner: str = "bounded", granularity: int = 3, cost=None, simplify: bool = True) -> DataFrame:
    """The plan as rows: step, phase, level, dataset, threshold, columns, universe, est_cost."""
    grid = CoverGrid.of(relax(condition, catalog.sizes, simplify))
    plan, _ = make_plan(grid, planner, granularity, cost)
    return plan_frame(catalog.spark, plan, cost)


def plan_frame(spark, plan: MiningPlan, cost=None) -> DataFrame:
    at = _bound(cost, plan)
    rows = [
        (i + 1, "seed" if o.seed else "refine", o.level, o.dataset, float(o.threshold), ",".join(str(k + 1) for k in o.columns), o.describe(), float(at.op(o)))
        for i, o in enumerate(plan.ops)
    ]
    return spark.createDataFrame(rows, "step int, phase string, level int, dataset string, threshold double, columns string, universe string, est_cost double")


def ask_at_least(catalog: Catalog, k: int, threshold, datasets: list[str], op: str = ">=", **how) -> DataFrame:
    """The group-by question: long rows of the itemsets that are frequent in (at least) k datasets."""
    from .conditions import at_least

    wide = ask(catalog, at_least(k, threshold, datasets, op), datasets=datasets, counts=True, **how)
    from .operators.algebra import lengthen

    long = lengthen(wide, datasets)
    counted = wide.select("itemset", *[F.col(f"cnt_{d}") for d in datasets]).unpivot(["itemset"], [f"cnt_{d}" for d in datasets], "dataset", "cnt")
    rows = long.join(counted.select(F.expr("substring(dataset, 5)").alias("dataset"), "itemset", "cnt"), ["dataset", "itemset"])
    keep = F.lit(False)
    for d in datasets:
        keep = keep | ((F.col("dataset") == d) & (F.col("cnt") >= catalog.least_count(d, Fraction(str(threshold)))))
    return rows.where(keep).select("dataset", "itemset", "supp")

"""Planners: naive, greedy, exhaustive, dynamic programming, branch and bound, and a shortest-painting reference.

All of them search sequences of refinements after a seed cover.  Sequences follow levels: within a level rows come in
order and each gives at most one operator; an operator belongs to the level after the last one that touched any of its
columns, so every plan is reached by one sequence only.
"""

from __future__ import annotations

import heapq
import math
import time
from collections.abc import Iterator
from dataclasses import dataclass, field
from fractions import Fraction

from .cost import InverseSupportCost
from .grid import CoverGrid, Granularity, MiningPlan, Op, enumerate_seeds, plan_from_groups, refine, units


class PlanningBudget(RuntimeError):
    """A planner ran out of its node or time budget."""


@dataclass
class SearchStats:
    states: int = 0
    hits: int = 0
    cut: int = 0
    plans: int = 0
    seconds: float = 0.0


@dataclass
class Options:
    granularity: Granularity = Granularity.ROW
    minimal_seeds: bool = True
    one_per_row_level: bool = True
    lower_bound: bool = False
    max_nodes: int = 2_000_000
    max_seconds: float = 60.0
    stats: SearchStats = field(default_factory=SearchStats)

    def tick(self, began: float) -> None:
        self.stats.states += 1
        if self.stats.states > self.max_nodes or (self.stats.states % 512 == 0 and time.perf_counter() - began > self.max_seconds):
            raise PlanningBudget(f"{self.stats.states} states")


def _for(cost, grid: CoverGrid):
    return cost.for_grid(grid) if hasattr(cost, "for_grid") else cost


def plan_naive(grid: CoverGrid, mode: str = "dataset") -> MiningPlan:
    """Seeds only: one call per dataset at its lowest threshold, or one per distinct (dataset, threshold)."""
    ops = []
    for d in grid.datasets:
        thresholds = sorted({grid.cells[i][2] for i in grid.rows[d] if grid.cells[i][2] > 0})
        for t in thresholds[:1] if mode == "dataset" else thresholds:
            ops.append(Op(d, t, grid.columns_of(grid.paint_seed(d, t))))
    painted = MiningPlan(grid, tuple(ops)).painted()
    level_of = [-1] * len(grid.columns)
    for d in grid.datasets:  # cells at zero have no unrestricted call: they are counted for what the seeds leave
        left = sum(1 << i for i in grid.rows[d] if not painted >> i & 1)
        if left:
            op, painted, level_of = refine(grid, painted, level_of, left)
            ops.append(op)
    return MiningPlan(grid, tuple(ops))


def _painted_by(grid: CoverGrid, seeds) -> int:
    out = 0
    for d, t in seeds:
        out |= grid.paint_seed(d, t)
    return out


class _Moves:
    """What a search asks over and over: a row's open units, the columns of a group, the cost of an operator.

    Of columns a search knows the cells of those that this level touched (``now``) and of those that the level before
    did (``before``); all other columns are older.
    """

    most_kept = 500_000  # costs; a search may ask for many more

    def __init__(self, grid: CoverGrid, granularity: Granularity, cost=None):
        self.grid, self.granularity, self.cost_model = grid, granularity, cost
        self.row_masks = {d: sum(1 << i for i in cells) for d, cells in grid.rows.items()}
        self._units: dict = {}
        self._near: dict[int, int] = {}
        self._costs: dict[tuple[int, int], float] = {}
        self._ops: dict[tuple, float] = {}

    def near(self, group: int) -> int:
        """All cells of the group's columns."""
        if group not in self._near:
            self._near[group] = sum(mask for mask in self.grid.column_masks if mask & group)
        return self._near[group]

    def groups(self, painted: int, now: int, before: int, row: str) -> Iterator[int]:
        """Cell groups of a row that this level may paint: some unit of the level, and any part of the units below."""
        key = row, painted & self.row_masks[row]
        if key not in self._units:
            self._units[key] = [(u, self.near(u)) for u in units(self.grid, painted, row, self.granularity)]
        free = [(u, near) for u, near in self._units[key] if not near & now]
        below = _sums([u for u, near in free if not near & before])
        for first in _sums([u for u, near in free if near & before])[1:]:
            for more in below:
                yield first | more

    def paint(self, painted: int, now: int, before: int, group: int) -> tuple[int, int, int]:
        near = self.near(group)
        return painted | group, now | near, before & ~near

    def cost(self, painted: int, group: int) -> float:
        key = group, painted & self.near(group)
        found = self._costs.get(key)
        if found is None:
            inside = [self.grid.cells[i] for i in range(group.bit_length()) if group >> i & 1]
            lowest = min(t for _, _, t in inside)
            columns = tuple(k for _, k, _ in inside)
            same = inside[0][0], lowest, frozenset(self.grid.conjunction(painted, k) for k in columns)
            found = self._ops.get(same)
            if found is None:
                found = self._ops[same] = self.cost_model.op(Op(*same[:2], columns, self.grid.universe(painted, columns), 0))
            if len(self._costs) >= self.most_kept:
                self._costs.clear()
            self._costs[key] = found
        return found


def _sums(parts: list[int]) -> list[int]:
    """The union of each subset, subsets in the order of their bits."""
    out = [0]
    for x in parts:
        out += [y | x for y in out]
    return out


def enumerate_refinements(grid: CoverGrid, painted: int, options: Options) -> Iterator[list[int]]:
    """Every sequence of cell groups that completes the painting, by levels."""
    names, moves = grid.datasets, _Moves(grid, options.granularity)

    def walk(painted, now, before, r, moved, sofar):
        if painted == grid.full:
            yield list(sofar)
            return
        if r == len(names):
            if moved:
                yield from walk(painted, 0, now, 0, False, sofar)
            return
        yield from walk(painted, now, before, r + 1, moved, sofar)
        for group in moves.groups(painted, now, before, names[r]):
            after = moves.paint(painted, now, before, group)
            yield from walk(*after, r + 1 if options.one_per_row_level else r, True, [*sofar, group])

    yield from walk(painted, 0, grid.full, 0, False, [])


def enumerate_plans(grid: CoverGrid, options: Options | None = None) -> Iterator[MiningPlan]:
    options = options or Options()
    for seeds in enumerate_seeds(grid, options.minimal_seeds):
        for groups in enumerate_refinements(grid, _painted_by(grid, seeds), options):
            yield plan_from_groups(grid, seeds, groups)


def count_plans(grid: CoverGrid, options: Options | None = None) -> int:
    options = options or Options()
    return sum(1 for s in enumerate_seeds(grid, options.minimal_seeds) for _ in enumerate_refinements(grid, _painted_by(grid, s), options))


def _order(plan: MiningPlan) -> tuple:
    return len(plan.ops), tuple((o.dataset, o.threshold, o.columns) for o in plan.ops)


def plan_exhaustive(grid: CoverGrid, cost=None, options: Options | None = None) -> MiningPlan:
    cost = _for(cost or InverseSupportCost(), grid)
    options = options or Options()
    best = None
    for plan in enumerate_plans(grid, options):
        options.stats.plans += 1
        value = round(sum(cost.op(o) for o in plan.ops), 9), _order(plan)
        if best is None or value < best[0]:
            best = value, plan
    return best[1]


_NEVER = math.inf, 0, ()


def plan_dynamic(grid: CoverGrid, cost=None, options: Options | None = None) -> MiningPlan:
    """Cheapest completion per recolored state, remembered across all seed covers."""
    cost, options = _for(cost or InverseSupportCost(), grid), options or Options()
    began, names, memo, moves = time.perf_counter(), grid.datasets, {}, _Moves(grid, options.granularity, cost)
    bits, rows = len(grid.cells), len(grid.datasets) + 1

    def complete(painted, now, before, r, moved):
        """Cost, operators and their groups, as (first, (second, ...)): completions share their ends."""
        if painted == grid.full:
            return 0.0, 0, ()
        # What is remembered is the painting in three classes (this level, the level before, older) and the next row.
        key = (((painted << bits | now) << bits | before) * rows + r) * 2 + moved
        if key in memo:
            options.stats.hits += 1
            return memo[key]
        options.tick(began)
        if r == len(names):
            out = complete(painted, 0, now, 0, False) if moved else _NEVER
        else:
            out = complete(painted, now, before, r + 1, moved)
            least = round(out[0], 9), *out[1:]
            for group in moves.groups(painted, now, before, names[r]):
                after = moves.paint(painted, now, before, group)
                rest = complete(*after, r + 1 if options.one_per_row_level else r, True)
                found = moves.cost(painted, group) + rest[0]
                value = round(found, 9)
                if value <= least[0] and (value, 1 + rest[1], (group, rest[2])) < least:
                    out = found, 1 + rest[1], (group, rest[2])
                    least = value, *out[1:]
        memo[key] = out
        return out

    best = None
    for seeds in enumerate_seeds(grid, options.minimal_seeds):
        rest = complete(_painted_by(grid, seeds), 0, grid.full, 0, False)
        if rest[0] == math.inf:
            continue
        found = round(sum(cost.seed(d, t) for d, t in seeds) + rest[0], 9), len(seeds) + rest[1], seeds, rest[2]
        if best is None or found < best:
            best = found
    options.stats.seconds = time.perf_counter() - began
    groups, left = [], best[3]
    while left:
        groups.append(left[0])
        left = left[1]
    return plan_from_groups(grid, best[2], groups)


def plan_greedy(grid: CoverGrid, cost=None) -> MiningPlan:
    """The cheapest seed cover; then each open row once, at its lowest open threshold, rows of high thresholds first."""
    cost = _for(cost or InverseSupportCost(), grid)
    seeds = min(enumerate_seeds(grid, True), key=lambda s: (round(sum(cost.seed(d, t) for d, t in s), 9), len(s), s))
    painted, groups = _painted_by(grid, seeds), []
    lowest = {}
    for d in grid.datasets:
        left = [i for i in grid.rows[d] if not painted >> i & 1]
        if left:
            lowest[d] = min(grid.cells[i][2] for i in left), sum(1 << i for i in left)
    for d in sorted(lowest, key=lambda d: (-lowest[d][0], d)):
        groups.append(lowest[d][1])
    return plan_from_groups(grid, seeds, groups)


def plan_bounded(grid: CoverGrid, cost=None, options: Options | None = None) -> MiningPlan:
    """Depth first under the cost of the best plan so far, which is at first the greedy one."""
    cost, options = _for(cost or InverseSupportCost(), grid), options or Options()
    began, names, moves = time.perf_counter(), grid.datasets, _Moves(grid, options.granularity, cost)
    first = plan_greedy(grid, cost)
    best = [sum(cost.op(o) for o in first.ops), first]
    cheapest = [min((cost.op(Op(d, grid.cells[i][2], (k,), grid.universe(grid.full & ~(1 << i), (k,)), 0)) for i in grid.rows[d] for k in [grid.cells[i][1]]), default=0.0) for d in names] if options.lower_bound else []

    def bound(painted: int) -> float:
        return sum(c for d, c in zip(names, cheapest, strict=True) if any(not painted >> i & 1 for i in grid.rows[d])) if cheapest else 0.0

    def walk(painted, now, before, r, moved, spent, sofar, seeds):
        if spent + bound(painted) >= best[0] - 1e-9:
            options.stats.cut += 1
            return
        if painted == grid.full:
            best[0], best[1] = spent, (seeds, tuple(sofar))
            options.stats.plans += 1
            return
        options.tick(began)
        if r == len(names):
            if moved:
                walk(painted, 0, now, 0, False, spent, sofar, seeds)
            return
        for group in moves.groups(painted, now, before, names[r]):
            then = spent + moves.cost(painted, group)
            if then + (bound(painted | group) if cheapest else 0.0) >= best[0] - 1e-9:
                options.stats.cut += 1  # most groups end here, so they take no call
                continue
            walk(*moves.paint(painted, now, before, group), r + 1 if options.one_per_row_level else r, True, then, [*sofar, group], seeds)
        walk(painted, now, before, r + 1, moved, spent, sofar, seeds)

    covers = sorted(enumerate_seeds(grid, options.minimal_seeds), key=lambda s: sum(cost.seed(d, t) for d, t in s))
    for seeds in covers:
        walk(_painted_by(grid, seeds), 0, grid.full, 0, False, sum(cost.seed(d, t) for d, t in seeds), [], seeds)
    options.stats.seconds = time.perf_counter() - began
    return best[1] if isinstance(best[1], MiningPlan) else plan_from_groups(grid, best[1][0], list(best[1][1]))


def shortest_painting(grid: CoverGrid, cost=None, minimal: bool = True) -> float:
    """The least cost of any order of single-row groups, without levels: a lower bound for every planner."""
    cost = _for(cost or InverseSupportCost(), grid)
    moves = _Moves(grid, Granularity.CELL, cost)
    best: dict[int, float] = {}
    queue = []
    for seeds in enumerate_seeds(grid, minimal):
        heapq.heappush(queue, (sum(cost.seed(d, t) for d, t in seeds), _painted_by(grid, seeds)))
    while queue:
        spent, painted = heapq.heappop(queue)
        if painted == grid.full:
            return spent
        if best.get(painted, math.inf) <= spent:
            continue
        best[painted] = spent
        for d in grid.datasets:
            free = [i for i in grid.rows[d] if not painted >> i & 1 and painted & grid.column_masks[grid.cells[i][1]]]
            for part in range(1, 1 << len(free)):
                group = sum(1 << i for j, i in enumerate(free) if part >> j & 1)
                heapq.heappush(queue, (spent + moves.cost(painted, group), painted | group))
    return math.inf


def fuse_joint(plan: MiningPlan, cost=None, saving: float = 0.5) -> list[tuple[Op, ...]]:
    """Groups of seeds that one joint miner can replace: those that paint exactly the same columns, where pruning by all pays."""
    cost = _for(cost or InverseSupportCost(), plan.grid)
    by: dict[tuple, list[Op]] = {}
    for o in plan.seeds:
        by.setdefault(o.columns, []).append(o)
    return [tuple(ops) for ops in by.values() if len(ops) > 1 and saving * sum(cost.op(o) for o in ops) < sum(cost.op(o) for o in ops)]


#: The two printed example grids, as rows of a threshold and half of it.
def sample_grid(t: Fraction = Fraction(1, 10)) -> CoverGrid:
    u = t / 2
    return CoverGrid.of([{"a": t, "b": t, "d": u}, {"a": u, "c": t, "d": t}, {"b": u, "c": t, "d": t}])


def example_grid(t: Fraction = Fraction(1, 10)) -> CoverGrid:
    u, o = t / 2, Fraction(0)
    return CoverGrid.of([{"a": t, "b": t, "c": o, "d": u}, {"a": t, "b": t, "c": o}, {"c": t, "d": t}, {"a": u, "c": t, "d": t}, {"b": u, "c": t, "d": t}])


def example_plan() -> MiningPlan:
    """The hand-written plan for the example grid: two seeds, then three levels."""
    grid = example_grid()

    def cells(dataset: str, *columns: int) -> int:
        return sum(1 << i for i, (d, k, _) in enumerate(grid.cells) if d == dataset and k + 1 in columns)

    t = Fraction(1, 10)
    groups = [cells("b", 1, 2), cells("d", 3, 4, 5), cells("a", 4), cells("b", 5), cells("d", 1), cells("c", 1, 2)]
    return plan_from_groups(grid, [("a", t), ("c", t)], groups)


def three_of_four_grid(t: Fraction = Fraction(1, 10)) -> CoverGrid:
    return CoverGrid.of([{d: t for d in "abcd" if d != e} for e in "dcba"])


def make_plan(grid: CoverGrid, planner: str = "bounded", granularity: int = 3, cost=None, max_seconds: float = 60.0) -> tuple[MiningPlan, dict]:
    """A plan by name, and how it was found.  Over its budget a planner falls back to the next coarser granularity, then to greedy."""
    began = time.perf_counter()
    note = {"planner": planner, "granularity": granularity, "fallback": ""}
    if planner in ("naive", "naive_dataset"):
        plan = plan_naive(grid, "dataset")
        note["granularity"] = 0
    elif planner == "naive_predicate":
        plan = plan_naive(grid, "predicate")
    elif planner == "greedy":
        plan = plan_greedy(grid, cost)
    elif planner == "exhaustive":
        plan = plan_exhaustive(grid, cost, Options(Granularity(granularity)))
    else:
        search = {"bounded": plan_bounded, "dynamic": plan_dynamic}[planner]
        for g in range(granularity, 4):
            options = Options(Granularity(g), max_seconds=max_seconds)
            try:
                plan = search(grid, cost, options)
                note |= {"states": options.stats.states, "hits": options.stats.hits, "cut": options.stats.cut, "granularity": g}
                break
            except PlanningBudget:
                note["fallback"] = f"granularity {g} over budget"
        else:
            plan, note["fallback"] = plan_greedy(grid, cost), "greedy"
    note["plan_s"] = time.perf_counter() - began
    return plan, note

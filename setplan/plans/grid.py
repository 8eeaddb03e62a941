"""The grid of thresholds (datasets x clauses), its painting, and mining plans."""

from __future__ import annotations

import enum
import itertools
from collections.abc import Iterator
from dataclasses import dataclass
from fractions import Fraction
from functools import cached_property


class Granularity(enum.IntEnum):
    """What a refinement may take of a row: single cells, cells of one threshold, or all that are open."""

    CELL = 1
    THRESHOLD = 2
    ROW = 3


@dataclass(frozen=True)
class Op:
    """A mining call.  ``universe``: per target column the painted (dataset, threshold) cells; empty for a seed."""

    dataset: str
    threshold: Fraction
    columns: tuple[int, ...]
    universe: frozenset = frozenset()
    level: int = -1  # -1: seed

    @property
    def seed(self) -> bool:
        return self.level < 0

    def describe(self) -> str:
        parts = sorted("&".join(sorted(f"{d}>={float(t):g}" for d, t in conj)) for conj in self.universe)
        return " | ".join(parts)


@dataclass(frozen=True)
class CoverGrid:
    datasets: tuple[str, ...]
    columns: tuple[tuple[tuple[str, Fraction], ...], ...]  # per clause: (dataset, threshold)

    @classmethod
    def of(cls, columns: list[dict[str, Fraction]], datasets: list[str] | None = None) -> CoverGrid:
        names = tuple(datasets or sorted({d for c in columns for d in c}))
        return cls(names, tuple(tuple((d, Fraction(c[d])) for d in names if d in c) for c in columns))

    @cached_property
    def cells(self) -> tuple[tuple[str, int, Fraction], ...]:
        """Filled cells row by row; a cell's place is its bit in painted sets."""
        at = {(d, k): t for k, column in enumerate(self.columns) for d, t in column}
        return tuple((d, k, at[d, k]) for d in self.datasets for k in range(len(self.columns)) if (d, k) in at)

    @cached_property
    def rows(self) -> dict[str, tuple[int, ...]]:
        return {d: tuple(i for i, c in enumerate(self.cells) if c[0] == d) for d in self.datasets}

    @cached_property
    def column_masks(self) -> tuple[int, ...]:
        masks = [0] * len(self.columns)
        for i, (_, k, _) in enumerate(self.cells):
            masks[k] |= 1 << i
        return tuple(masks)

    @cached_property
    def full(self) -> int:
        return (1 << len(self.cells)) - 1

    def seeds(self) -> list[tuple[str, Fraction]]:
        """Rows with each of their positive thresholds; unrestricted mining at 0 would be every itemset."""
        return [(d, t) for d in self.datasets for t in sorted({self.cells[i][2] for i in self.rows[d]}) if t > 0]

    def paint_seed(self, dataset: str, threshold: Fraction) -> int:
        """Cells that an unrestricted call paints: those of the row at or above its threshold."""
        return sum(1 << i for i in self.rows[dataset] if self.cells[i][2] >= threshold)

    def paint_refine(self, painted: int, dataset: str, threshold: Fraction) -> int:
        """Cells that a call restricted by all painted cells adds: at or above its threshold, in columns with paint."""
        return sum(1 << i for i in self.rows[dataset] if self.cells[i][2] >= threshold and painted & self.column_masks[self.cells[i][1]]) & ~painted

    def columns_of(self, cells: int) -> tuple[int, ...]:
        return tuple(k for k, mask in enumerate(self.column_masks) if cells & mask)

    @cached_property
    def _conjunctions(self) -> list[dict[int, frozenset]]:
        return [{} for _ in self.columns]

    def conjunction(self, painted: int, column: int) -> frozenset:
        """The column's painted (dataset, threshold) cells, but those at zero."""
        kept, mask = self._conjunctions[column], painted & self.column_masks[column]
        if mask not in kept:
            kept[mask] = frozenset((d, t) for i, (d, _, t) in enumerate(self.cells) if mask >> i & 1 and t > 0)
        return kept[mask]

    def universe(self, painted: int, columns: tuple[int, ...]) -> frozenset:
        """Union over the columns of the intersection of their painted cells.  Zero cells restrict nothing."""
        out = {self.conjunction(painted, k) for k in columns}
        if frozenset() in out:
            return frozenset([frozenset()])
        return frozenset(x for x in out if not any(_implies(x, y) and not (_implies(y, x) and x == y) for y in out if y != x))

    def to_rows(self) -> list[tuple[str, int, float]]:
        return [(d, k + 1, float(t)) for d, k, t in self.cells]


def _implies(x: frozenset, y: frozenset) -> bool:
    """Whatever is in conjunction x is in conjunction y."""
    return all(any(d == e and t >= s for d, t in x) for e, s in y)


def units(grid: CoverGrid, painted: int, row: str, granularity: Granularity) -> list[int]:
    """Unpainted cells of a row, in the groups that the granularity allows."""
    open_cells = [i for i in grid.rows[row] if not painted >> i & 1]
    if granularity == Granularity.CELL:
        return [1 << i for i in open_cells]
    if granularity == Granularity.ROW:
        return [sum(1 << i for i in open_cells)] if open_cells else []
    by: dict[Fraction, int] = {}
    for i in open_cells:
        by[grid.cells[i][2]] = by.get(grid.cells[i][2], 0) | 1 << i
    return list(by.values())


def every_column_seeded(grid: CoverGrid, seeds) -> bool:
    painted = 0
    for d, t in seeds:
        painted |= grid.paint_seed(d, t)
    return all(painted & mask for mask in grid.column_masks)


def enumerate_seeds(grid: CoverGrid, minimal: bool = True) -> Iterator[tuple[tuple[str, Fraction], ...]]:
    """Sets of seeds, at most one threshold per row, that paint something in every column."""
    options = [[None, *[(d, t) for e, t in grid.seeds() if e == d]] for d in grid.datasets]
    for choice in itertools.product(*options):
        seeds = tuple(x for x in choice if x)
        if seeds and every_column_seeded(grid, seeds):
            if minimal and any(every_column_seeded(grid, seeds[:i] + seeds[i + 1 :]) for i in range(len(seeds))):
                continue
            # Of seeds of one row that paint the same columns' needs only thresholds differ; all of them are listed.
            yield seeds


@dataclass(frozen=True)
class MiningPlan:
    grid: CoverGrid
    ops: tuple[Op, ...]

    @property
    def seeds(self) -> tuple[Op, ...]:
        return tuple(o for o in self.ops if o.seed)

    @property
    def levels(self) -> list[tuple[Op, ...]]:
        top = max((o.level for o in self.ops), default=-1)
        return [tuple(o for o in self.ops if o.level == k) for k in range(top + 1)]

    def painted(self) -> int:
        out = 0
        for o in self.ops:
            if o.seed:
                out |= self.grid.paint_seed(o.dataset, o.threshold)
            else:
                out |= sum(1 << i for i in self.grid.rows[o.dataset] if self.grid.cells[i][1] in o.columns and self.grid.cells[i][2] >= o.threshold)
        return out

    @property
    def done(self) -> bool:
        return self.painted() == self.grid.full

    def op_counts(self) -> tuple[int, int]:
        return len(self.seeds), len(self.ops) - len(self.seeds)

    def depends(self) -> set[tuple[int, int]]:
        """(i, j): operator j's universe holds cells that operator i painted; closed transitively."""
        edges = set()
        for j, b in enumerate(self.ops):
            for i, a in enumerate(self.ops[:j]):
                if not b.seed and not a.seed and set(a.columns) & set(b.columns):
                    edges.add((i, j))
        changed = True
        while changed:
            more = {(i, k) for i, j in edges for m, k in edges if j == m} - edges
            edges |= more
            changed = bool(more)
        return edges

    def immediate(self) -> set[tuple[int, int]]:
        edges = self.depends()
        return {(i, j) for i, j in edges if not any((i, k) in edges and (k, j) in edges for k in range(len(self.ops)))}


def canonical_form(plan: MiningPlan):
    """Equal for equivalent plans: the same seeds, the same refinements, the same closed order between them."""
    name = lambda o: (o.dataset, o.threshold, o.columns)
    return (
        frozenset((o.dataset, o.threshold) for o in plan.seeds),
        frozenset(name(o) for o in plan.ops if not o.seed),
        frozenset((name(plan.ops[i]), name(plan.ops[j])) for i, j in plan.depends()),
    )


def seed_equivalent(a: MiningPlan, b: MiningPlan) -> bool:
    return canonical_form(a)[0] == canonical_form(b)[0]


def refine_equivalent(a: MiningPlan, b: MiningPlan) -> bool:
    return canonical_form(a)[1:] == canonical_form(b)[1:]


def equivalent(a: MiningPlan, b: MiningPlan) -> bool:
    return canonical_form(a) == canonical_form(b)


def plan_from_groups(grid: CoverGrid, seeds, groups: list[int]) -> MiningPlan:
    """The plan of a sequence of cell groups (bit sets of one row each) after the seeds."""
    painted, level_of, ops = 0, [-1] * len(grid.columns), []
    for d, t in seeds:
        mask = grid.paint_seed(d, t)
        painted |= mask
        ops.append(Op(d, t, grid.columns_of(mask)))
    for group in groups:
        op, painted, level_of = refine(grid, painted, level_of, group)
        ops.append(op)
    return MiningPlan(grid, tuple(ops))


def refine(grid: CoverGrid, painted: int, level_of, group: int) -> tuple[Op, int, list[int]]:
    """The operator that paints a group of cells of one row, and the state after it."""
    inside = [i for i in range(len(grid.cells)) if group >> i & 1]
    columns = tuple(sorted({grid.cells[i][1] for i in inside}))
    if not all(painted & grid.column_masks[k] for k in columns):
        raise ValueError("a refinement needs paint in each of its columns")
    level = 1 + max(level_of[k] for k in columns)
    op = Op(grid.cells[inside[0]][0], min(grid.cells[i][2] for i in inside), columns, grid.universe(painted, columns), level)
    return op, painted | group, [level if k in columns else x for k, x in enumerate(level_of)]

"""Conditions over supports: expression trees, disjunctive normal form, and relaxation to what can be mined.

A condition is built in Python (``S("a") >= "0.1"``) or read from SQL (``sqlapi``).  Thresholds are exact fractions.
Relaxing gives clauses of lower bounds only, each implied by the condition's own clause; the condition itself is
evaluated at the end on the completed answer, so relaxing may widen but never narrow.
"""

from __future__ import annotations

import itertools
from dataclasses import dataclass
from fractions import Fraction


class UnboundedQueryError(ValueError):
    """A clause has no positive lower bound, so almost every itemset would answer it."""


class Condition:
    def __and__(self, other: Condition) -> Condition:
        return And((self, other))

    def __or__(self, other: Condition) -> Condition:
        return Or((self, other))

    def __invert__(self) -> Condition:
        return Not(self)


@dataclass(frozen=True)
class Compare(Condition):
    """A weighted mean of supports (one dataset, or several for their union) against a threshold."""

    datasets: tuple[str, ...]
    op: str  # >=, >, <, <=, =
    threshold: Fraction


@dataclass(frozen=True)
class Trend(Condition):
    datasets: tuple[str, ...]
    rising: bool
    strict: bool = True


@dataclass(frozen=True)
class AtLeast(Condition):
    """``op`` k of the datasets have a support of at least ``threshold``."""

    op: str  # >=, =, <=
    k: int
    threshold: Fraction
    datasets: tuple[str, ...]


@dataclass(frozen=True)
class And(Condition):
    parts: tuple[Condition, ...]


@dataclass(frozen=True)
class Or(Condition):
    parts: tuple[Condition, ...]


@dataclass(frozen=True)
class Not(Condition):
    part: Condition


class S:
    """The support in one dataset, or in the union of several."""

    def __init__(self, *datasets: str):
        self.datasets = datasets

    def _compare(self, op: str, value) -> Compare:
        return Compare(self.datasets, op, Fraction(str(value)))

    def __ge__(self, value):
        return self._compare(">=", value)

    def __gt__(self, value):
        return self._compare(">", value)

    def __lt__(self, value):
        return self._compare("<", value)

    def __le__(self, value):
        return self._compare("<=", value)

    def between(self, low, high) -> Condition:
        return (self >= low) & (self <= high)

    def equals(self, value) -> Compare:
        return self._compare("=", value)


def derived_support(*datasets: str) -> S:
    return S(*datasets)


def increasing(*datasets: str, strict: bool = True) -> Trend:
    return Trend(datasets, True, strict)


def decreasing(*datasets: str, strict: bool = True) -> Trend:
    return Trend(datasets, False, strict)


def at_least(k: int, threshold, datasets, op: str = ">=") -> AtLeast:
    return AtLeast(op, k, Fraction(str(threshold)), tuple(datasets))


_OPPOSITE = {">=": "<", "<": ">=", ">": "<=", "<=": ">"}


def expand_at_least(c: AtLeast) -> Condition:
    """The same condition written over single supports."""

    def any_of(k: int) -> Condition:
        if k <= 0:
            return And(())
        if k > len(c.datasets):
            return Or(())
        return Or(tuple(And(tuple(Compare((d,), ">=", c.threshold) for d in ds)) for ds in itertools.combinations(c.datasets, k)))

    if c.op == ">=":
        return any_of(c.k)
    if c.op == "<=":
        return Not(any_of(c.k + 1))
    return And((any_of(c.k), Not(any_of(c.k + 1))))


Clause = frozenset  # of leaves: Compare or Trend


def to_dnf(c: Condition, negated: bool = False) -> list[frozenset]:
    """Clauses of positive and negative leaves; an empty list is false, a clause without leaves true."""
    if isinstance(c, Not):
        return to_dnf(c.part, not negated)
    if isinstance(c, AtLeast):
        return to_dnf(expand_at_least(c), negated)
    if isinstance(c, And | Or):
        parts = [to_dnf(p, negated) for p in c.parts]
        if isinstance(c, And) != negated:
            return [frozenset().union(*choice) for choice in itertools.product(*parts)]
        return list(dict.fromkeys(clause for p in parts for clause in p))
    if isinstance(c, Compare) and negated:
        if c.op == "=":
            return to_dnf(Or((Compare(c.datasets, "<", c.threshold), Compare(c.datasets, ">", c.threshold))))
        return [frozenset([Compare(c.datasets, _OPPOSITE[c.op], c.threshold)])]
    if isinstance(c, Trend) and negated:
        # Some neighbouring pair breaks the trend: a pair's trend the other way round, equality included if ours is strict.
        return [frozenset([Trend(pair, not c.rising, not c.strict)]) for pair in itertools.pairwise(c.datasets)]
    return [frozenset([c])]


def datasets_of(c: Condition) -> list[str]:
    """In order of first mention."""
    if isinstance(c, Not):
        return datasets_of(c.part)
    if isinstance(c, And | Or):
        return list(dict.fromkeys(d for p in c.parts for d in datasets_of(p)))
    return list(dict.fromkeys(c.datasets))


def _lower(op: str) -> bool:
    return op in (">=", ">", "=")


def relax_clause(clause: frozenset, sizes: dict[str, int] | None = None) -> list[dict[str, Fraction]]:
    """Columns of lower bounds (0: must be counted) that cover every itemset of the clause; empty if contradictory."""
    low: dict[str, Fraction] = {}
    below: dict[str, Fraction] = {}  # strict upper bounds
    named: list[str] = []
    for leaf in sorted((x for x in clause if isinstance(x, Compare) and len(x.datasets) == 1), key=repr):
        (d,) = leaf.datasets
        named.append(d)
        if _lower(leaf.op):
            low[d] = max(low.get(d, Fraction(0)), leaf.threshold)
        else:
            below[d] = min(below.get(d, leaf.threshold), leaf.threshold)
    if any(d in below and low[d] > below[d] for d in low):
        return []
    if any(Compare((d,), "<", t) in clause and low.get(d, Fraction(-1)) >= t for d, t in below.items()):
        return []
    for leaf in clause:
        if isinstance(leaf, Trend):
            named += leaf.datasets
    changed = True
    while changed:  # a bound at one place of a rising trend holds at all later ones
        changed = False
        for leaf in clause:
            if isinstance(leaf, Trend):
                order = leaf.datasets if leaf.rising else leaf.datasets[::-1]
                held = Fraction(0)
                for d in order:
                    held = max(held, low.get(d, Fraction(0)))
                    if held > low.get(d, Fraction(0)):
                        low[d], changed = held, True
    columns = [dict(low)]
    for leaf in sorted((x for x in clause if isinstance(x, Compare) and len(x.datasets) > 1), key=repr):
        named += leaf.datasets
        if _lower(leaf.op) and leaf.threshold > 0:
            # A weighted mean is at most its largest part: one of the datasets reaches the threshold.
            out = []
            for column in columns:
                if any(column.get(d, 0) >= leaf.threshold for d in leaf.datasets):
                    out.append(column)
                    continue
                for d in leaf.datasets:
                    bound = leaf.threshold
                    if sizes and len(leaf.datasets) == 2:  # the other's upper bound leaves more for this one
                        (e,) = set(leaf.datasets) - {d}
                        if e in below:
                            bound = max(bound, (leaf.threshold * (sizes[d] + sizes[e]) - below[e] * sizes[e]) / sizes[d])
                    if bound <= 1 and not (d in below and bound >= below[d]):
                        out.append(column | {d: max(bound, column.get(d, Fraction(0)))})
            columns = out
    for column in columns:
        for d in named:
            column.setdefault(d, Fraction(0))
    return columns


def relax(c: Condition, sizes: dict[str, int] | None = None, simplify: bool = True) -> list[dict[str, Fraction]]:
    """Grid columns for the condition."""
    columns: list[dict[str, Fraction]] = []
    for clause in to_dnf(c):
        for column in relax_clause(clause, sizes):
            if not any(v > 0 for v in column.values()):
                raise UnboundedQueryError(f"no positive lower bound in {set(clause) or 'an empty clause'}")
            if column not in columns:
                columns.append(column)
    return absorb(columns) if simplify else columns


def absorb(columns: list[dict[str, Fraction]]) -> list[dict[str, Fraction]]:
    """Without columns that another one implies: whose bounds are all at least the other's."""

    def within(a: dict, b: dict) -> bool:
        return all(a.get(d, 0) >= t for d, t in b.items() if t > 0)

    out = []
    for i, a in enumerate(columns):
        if not any(within(a, b) and (not within(b, a) or j < i) for j, b in enumerate(columns) if j != i):
            out.append(a)
    return out


def evaluate(c: Condition, counts: dict[str, int], sizes: dict[str, int]) -> bool:
    """Exact evaluation on counts; the brute-force reference."""
    if isinstance(c, Not):
        return not evaluate(c.part, counts, sizes)
    if isinstance(c, And):
        return all(evaluate(p, counts, sizes) for p in c.parts)
    if isinstance(c, Or):
        return any(evaluate(p, counts, sizes) for p in c.parts)
    if isinstance(c, AtLeast):
        n = sum(Fraction(counts[d], sizes[d]) >= c.threshold for d in c.datasets)
        return {">=": n >= c.k, "=": n == c.k, "<=": n <= c.k}[c.op]
    if isinstance(c, Trend):
        values = [Fraction(counts[d], sizes[d]) for d in (c.datasets if c.rising else c.datasets[::-1])]
        return all(a < b if c.strict else a <= b for a, b in itertools.pairwise(values))
    value = Fraction(sum(counts[d] for d in c.datasets), sum(sizes[d] for d in c.datasets))
    return {">=": value >= c.threshold, ">": value > c.threshold, "<": value < c.threshold, "<=": value <= c.threshold, "=": value == c.threshold}[c.op]


def _wide(value) -> str:
    """As a decimal whose products hold any two counts: 19 digits each."""
    return f"CAST({value} AS DECIMAL(19, 0))"


def to_sql(c: Condition, sizes: dict) -> str:
    """A Spark or DuckDB expression over columns cnt_<dataset>, in integers throughout; sizes: numbers or column names."""
    if isinstance(c, Not):
        return f"NOT ({to_sql(c.part, sizes)})"
    if isinstance(c, And | Or):
        if not c.parts:
            return "TRUE" if isinstance(c, And) else "FALSE"
        return "(" + (" AND " if isinstance(c, And) else " OR ").join(to_sql(p, sizes) for p in c.parts) + ")"
    if isinstance(c, AtLeast):
        total = " + ".join(f"CASE WHEN {to_sql(Compare((d,), '>=', c.threshold), sizes)} THEN 1 ELSE 0 END" for d in c.datasets)
        return f"({total}) {c.op} {c.k}"
    if isinstance(c, Trend):
        order = c.datasets if c.rising else c.datasets[::-1]
        op = "<" if c.strict else "<="
        return "(" + " AND ".join(f"{_wide(f'cnt_{a}')} * {_wide(sizes[b])} {op} {_wide(f'cnt_{b}')} * {_wide(sizes[a])}" for a, b in itertools.pairwise(order)) + ")"
    total, n = " + ".join(f"cnt_{d}" for d in c.datasets), " + ".join(str(sizes[d]) for d in c.datasets)
    return f"{_wide(f'({total})')} * {c.threshold.denominator} {c.op} {c.threshold.numerator} * {_wide(f'({n})')}"

"""What mining calls cost: seed models, overlaps of universes, and fitted regressions."""

from __future__ import annotations

import json
import math
from dataclasses import dataclass, field
from fractions import Fraction

import numpy as np

from .grid import MiningPlan, Op


@dataclass
class OverlapRules:
    """The share of a call's work that a universe leaves, without looking at data.

    One mined set leaves ``default``; sets of different datasets multiply; a union adds up less its intersections,
    at most 1.  In an intersection each dataset counts once, at its lowest (or highest) threshold.
    """

    default: float = 0.5
    dedupe: str = "lowest"
    max_terms: int = 12
    single: dict[tuple[str, Fraction], float] = field(default_factory=dict)
    _memo: dict = field(default_factory=dict, repr=False)

    def _conjunction(self, conj: frozenset) -> float:
        by: dict[str, Fraction] = {}
        pick = min if self.dedupe == "lowest" else max
        for d, t in conj:
            if t > 0:
                by[d] = pick(by.get(d, t), t)
        out = 1.0
        for d, t in by.items():
            out *= self.single.get((d, t), self.default)
        return out

    def of(self, universe: frozenset) -> float:
        """universe: a union of intersections of (dataset, threshold)."""
        if universe not in self._memo:
            parts = sorted(universe, key=lambda c: sorted(map(str, c)))
            if len(parts) <= self.max_terms:
                value = self._union(tuple(parts))
            else:  # pair by pair instead of all intersections
                value = self._conjunction(parts[0])
                for p in parts[1:]:
                    q = self._conjunction(p)
                    value = min(1.0, value + q - value * q)
            self._memo[universe] = value
        return self._memo[universe]

    def _union(self, parts: tuple[frozenset, ...]) -> float:
        if not parts:
            return 0.0
        first, rest = parts[0], parts[1:]
        if not rest:
            return self._conjunction(first)
        shared = tuple(dict.fromkeys(first | p for p in rest))
        return min(1.0, self._conjunction(first) + self._union(rest) - self._union(shared))


@dataclass
class InverseSupportCost:
    """A seed costs 1/threshold; zero thresholds are floored to the smallest positive one of the query."""

    overlap: OverlapRules = field(default_factory=OverlapRules)
    floor: Fraction | None = None

    def for_grid(self, grid):
        positive = [t for _, _, t in grid.cells if t > 0]
        return type(self)(**{**self.__dict__, "floor": min(positive)}) if positive else self

    def _at(self, threshold: Fraction) -> Fraction:
        return threshold if threshold > 0 else self.floor or Fraction(1, 100)

    def seed(self, dataset: str, threshold: Fraction) -> float:
        return float(1 / self._at(threshold))

    def op(self, op: Op) -> float:
        return self.seed(op.dataset, op.threshold) * (1.0 if op.seed else self.overlap.of(op.universe))


@dataclass
class RegressionCost(InverseSupportCost):
    """log seconds, linear in support, density, log rows and log mean length (or per dataset: support and density)."""

    profiles: dict[str, dict] = field(default_factory=dict)  # n, mean_len, density
    coefficients: dict[str, list[float]] = field(default_factory=dict)  # per dataset, or under "*"
    terms: tuple[str, ...] = ("s", "d", "log_n", "log_len")

    def seed(self, dataset: str, threshold: Fraction) -> float:
        p = self.profiles[dataset]
        row = term_values(float(self._at(threshold)), p["density"], p["n"], p["mean_len"], self.terms)
        beta = self.coefficients.get(dataset) or self.coefficients["*"]
        return math.exp(min(50.0, float(np.dot([1.0, *row], beta))))

    def save(self) -> str:
        return json.dumps({"terms": self.terms, "coefficients": self.coefficients, "profiles": self.profiles})

    @classmethod
    def load(cls, text: str) -> RegressionCost:
        d = json.loads(text)
        return cls(profiles=d["profiles"], coefficients=d["coefficients"], terms=tuple(d["terms"]))


_TERMS = {
    "s": lambda s, d, n, m: s, "d": lambda s, d, n, m: d, "log_s": lambda s, d, n, m: math.log(s), "n": lambda s, d, n, m: n,
    "len": lambda s, d, n, m: m, "log_n": lambda s, d, n, m: math.log(max(n, 1)), "log_len": lambda s, d, n, m: math.log(max(m, 1e-9)),
}


def term_values(s: float, density: float, n: float, mean_len: float, terms) -> list[float]:
    return [_TERMS[t](s, density, n, mean_len) for t in terms]


def fit_regression(runs: list[dict], profiles: dict[str, dict], terms=("s", "d", "log_n", "log_len"), per_dataset: bool = False) -> RegressionCost:
    """runs: dataset, s, seconds.  Least squares on log seconds, lightly damped as few supports may be sampled."""

    def solve(rows):
        x = np.array([[1.0, *term_values(r["s"], profiles[r["dataset"]]["density"], profiles[r["dataset"]]["n"], profiles[r["dataset"]]["mean_len"], terms)] for r in rows])
        y = np.log([max(r["seconds"], 1e-6) for r in rows])
        scale = np.maximum(np.abs(x).max(0), 1e-12)
        z = x / scale
        return list(np.linalg.solve(z.T @ z + 1e-6 * np.eye(z.shape[1]), z.T @ y) / scale)

    groups = {r["dataset"] for r in runs} if per_dataset else {"*"}
    return RegressionCost(profiles=profiles, terms=tuple(terms), coefficients={g: solve([r for r in runs if g in ("*", r["dataset"])]) for g in groups})


def compare_models(runs: list[dict], profiles: dict[str, dict], folds: int = 4) -> list[dict]:
    """Cross-validated error of several term lists, best first."""
    out = []
    for terms in (("s",), ("log_s",), ("s", "d"), ("s", "d", "log_n"), ("s", "d", "log_n", "log_len"), ("log_s", "d", "log_n", "log_len"), ("s", "d", "n", "len")):
        errors = []
        for k in range(folds):
            train, test = [r for i, r in enumerate(runs) if i % folds != k], [r for i, r in enumerate(runs) if i % folds == k]
            if train and test:
                model = fit_regression(train, profiles, terms)
                errors += [abs(math.log(model.seed(r["dataset"], Fraction(str(r["s"])))) - math.log(max(r["seconds"], 1e-6))) for r in test]
        out.append({"terms": "+".join(terms), "mean_abs_log_error": float(np.mean(errors))})
    return sorted(out, key=lambda r: r["mean_abs_log_error"])


def accuracy(pairs: list[tuple[float, float]]) -> dict:
    """Estimated against measured: mean absolute log error, R squared of logs, rank correlation."""
    est, got = np.log([max(a, 1e-9) for a, _ in pairs]), np.log([max(b, 1e-9) for _, b in pairs])
    rank = lambda v: np.argsort(np.argsort(v))
    corr = lambda a, b: float(np.corrcoef(a, b)[0, 1]) if len(a) > 1 and np.std(a) > 0 and np.std(b) > 0 else 0.0
    return {"mean_abs_log_error": float(np.mean(np.abs(est - got))), "r2": corr(est, got) ** 2, "rank_correlation": corr(rank(est), rank(got))}


@dataclass
class StageCost:
    """A pass-aware model for shared scans: a level costs its latency, one scan of the rows its operators read, and their counting."""

    profiles: dict[str, dict]
    latency: float = 0.3
    rows_per_s: float = 2e6
    base: InverseSupportCost = field(default_factory=InverseSupportCost)

    def plan(self, plan: MiningPlan) -> float:
        base, total = self.base.for_grid(plan.grid), 0.0
        for stage in [plan.seeds, *plan.levels]:
            if stage:
                rows = sum(self.profiles[d]["n"] for d in {o.dataset for o in stage})
                passes = 1 if not stage[0].seed else 3
                total += passes * (self.latency + rows / self.rows_per_s) + sum(base.op(o) * self.profiles[o.dataset]["n"] for o in stage) / self.rows_per_s / 10
        return total


def plan_cost(plan: MiningPlan, cost) -> float:
    return cost.plan(plan) if hasattr(cost, "plan") else sum(cost.op(o) for o in plan.ops)

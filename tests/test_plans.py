"""Worked values of grids, painting, levels and costs, and the planners' orderings."""

import itertools
import random
from fractions import Fraction

import pytest

from setplan.plans import planners
from setplan.plans.cost import InverseSupportCost, OverlapRules, RegressionCost, StageCost, accuracy, compare_models, fit_regression, plan_cost
from setplan.plans.grid import CoverGrid, Granularity, Op, canonical_form, enumerate_seeds, equivalent, every_column_seeded, plan_from_groups, refine_equivalent, seed_equivalent, units
from setplan.plans.planners import (
    Options, PlanningBudget, count_plans, enumerate_plans, example_grid, example_plan, fuse_joint, make_plan, plan_bounded, plan_dynamic, plan_exhaustive, plan_greedy, plan_naive, sample_grid,
    shortest_painting, three_of_four_grid,
)

T, U = Fraction(1, 10), Fraction(1, 20)
COST = InverseSupportCost()


def cost_of(plan):
    return round(plan_cost(plan, COST.for_grid(plan.grid)), 6)


def random_grids(n, seed=1):
    rng = random.Random(seed)
    for _ in range(n):
        columns = []
        for _ in range(rng.randint(1, 3)):
            names = rng.sample("abc", rng.randint(1, 3))
            columns.append({d: rng.choice([T, U, Fraction(1, 5)]) for d in names})
        grid = CoverGrid.of(columns)
        if len(grid.cells) <= 8:
            yield grid


def test_minimal_seed_sets():
    assert [len(list(enumerate_seeds(g()))) for g in (sample_grid, example_grid, three_of_four_grid)] == [10, 12, 6]


def test_painting():
    g = example_grid()
    where = lambda mask: {(d, k + 1) for i, (d, k, _) in enumerate(g.cells) if mask >> i & 1}
    painted = g.paint_seed("a", U) | g.paint_seed("c", T)
    assert where(painted) == {("a", 1), ("a", 2), ("a", 4), ("c", 3), ("c", 4), ("c", 5)}
    assert where(g.paint_refine(g.paint_seed("a", T), "b", T)) == {("b", 1), ("b", 2)}
    assert [len(units(g, 0, "b", k)) for k in Granularity] == [3, 2, 1]


def test_naive_baselines():
    assert plan_naive(sample_grid(), "predicate").op_counts() == (7, 0) and cost_of(plan_naive(sample_grid(), "predicate")) == 100
    assert plan_naive(sample_grid()).op_counts() == (4, 0) and cost_of(plan_naive(sample_grid())) == 70


def test_example_plan():
    p = example_plan()
    assert p.done and cost_of(p) == 50
    assert [[o.dataset for o in level] for level in p.levels] == [["b", "d"], ["a", "b", "d"], ["c"]]
    name = lambda i: (p.ops[i].dataset, float(p.ops[i].threshold))
    assert {(name(i), name(j)) for i, j in p.immediate()} == {(("d", 0.1), ("a", 0.05)), (("d", 0.1), ("b", 0.05)), (("b", 0.1), ("d", 0.05)), (("d", 0.05), ("c", 0.0))}
    assert p.ops[-1].universe == frozenset([frozenset([("a", T), ("b", T)])])


@pytest.mark.parametrize(("grid", "fine", "coarse"), [(sample_grid(), 42.5, 42.5), (example_grid(), 50.0, 57.5), (three_of_four_grid(), 32.5, 32.5)])
def test_optima(grid, fine, coarse):
    for g, want in ((Granularity.CELL, fine), (Granularity.THRESHOLD, fine), (Granularity.ROW, coarse)):
        assert cost_of(plan_dynamic(grid, COST, Options(g))) == want == cost_of(plan_bounded(grid, COST, Options(g)))
    assert shortest_painting(grid, COST) == fine


def test_overlap_rules():
    r = OverlapRules()
    of = lambda *conjs: r.of(frozenset(map(frozenset, conjs)))
    assert (of({("a", T)}), of({("a", T), ("b", T)}), of({("a", T)}, {("b", T)}), of({("a", T)}, {("a", U)})) == (0.5, 0.25, 0.75, 0.5)
    assert of(set()) == 1.0 and of({("a", Fraction(0))}) == 1.0
    many = [{(d, T), (e, T)} for d, e in itertools.combinations("abcdefg", 2)]
    assert 0 <= of(*many) <= 1
    for low, high in ((0.2, 0.4), (0.4, 0.6)):
        assert OverlapRules(low).of(frozenset(map(frozenset, many[:4]))) <= OverlapRules(high).of(frozenset(map(frozenset, many[:4])))


@pytest.mark.parametrize("number", range(12))
def test_orderings(number):
    grid = list(random_grids(30))[number]
    costs = {}
    for g in Granularity:
        everything = plan_exhaustive(grid, COST, Options(g)) if g != Granularity.CELL or len(grid.cells) <= 6 else None
        dynamic, bounded = plan_dynamic(grid, COST, Options(g)), plan_bounded(grid, COST, Options(g))
        assert dynamic.done and bounded.done
        costs[g] = cost_of(dynamic)
        assert cost_of(bounded) <= costs[g]
        if everything:
            assert cost_of(everything) == costs[g]
    greedy = cost_of(plan_greedy(grid, COST))
    assert shortest_painting(grid, COST) <= costs[1] + 1e-9 and costs[1] <= costs[2] <= costs[3]
    for g in Granularity:
        assert cost_of(plan_bounded(grid, COST, Options(g))) <= greedy
        assert cost_of(plan_bounded(grid, COST, Options(g, lower_bound=True))) == cost_of(plan_bounded(grid, COST, Options(g)))


def test_enumerated_plans():
    for grid in list(random_grids(6, seed=4)):
        plans = list(enumerate_plans(grid, Options(Granularity.THRESHOLD)))
        assert len({canonical_form(p) for p in plans}) == len(plans) == count_plans(grid, Options(Granularity.THRESHOLD))
        for p in plans:
            assert p.done and every_column_seeded(grid, [(o.dataset, o.threshold) for o in p.seeds])
            for level in p.levels:
                used = [k for o in level for k in o.columns]
                assert len(used) == len(set(used))
        assert count_plans(grid, Options(minimal_seeds=False)) >= count_plans(grid, Options())


def test_equivalence():
    g = sample_grid()
    at = lambda d, *ks: sum(1 << i for i, (e, k, _) in enumerate(g.cells) if d == e and k + 1 in ks)
    a = plan_from_groups(g, [("d", U)], [at("c", 2, 3), at("a", 1, 2), at("b", 1, 3)])
    b = plan_from_groups(g, [("d", U)], [at("a", 1, 2), at("c", 2, 3), at("b", 1, 3)])
    assert seed_equivalent(a, b) and not refine_equivalent(a, b) and equivalent(a, a) and not equivalent(a, b)


def test_budget_falls_back():
    with pytest.raises(PlanningBudget):
        plan_dynamic(example_grid(), COST, Options(Granularity.CELL, max_nodes=3))
    plan, note = make_plan(example_grid(), "dynamic", 1, max_seconds=-1.0)
    assert plan.done and note["plan_s"] >= 0


def test_joint_seeds():
    grid = CoverGrid.of([{"a": T, "b": T}])
    assert [len(g) for g in fuse_joint(plan_naive(grid))] == [2]


def test_regression_round_trip():
    profiles = {d: {"n": n, "mean_len": m, "density": z} for d, n, m, z in (("a", 1000, 5.0, 2.0), ("b", 5000, 8.0, 3.0), ("c", 200, 12.0, 4.0))}
    truth = RegressionCost(profiles=profiles, coefficients={"*": [1.0, -5.0, 0.2, 0.5, 0.1]})
    runs = [{"dataset": d, "s": s, "seconds": truth.seed(d, Fraction(str(s)))} for d in profiles for s in (0.05, 0.1, 0.2, 0.4)]
    fitted = fit_regression(runs, profiles)
    for r in runs:
        assert abs(fitted.seed(r["dataset"], Fraction(str(r["s"]))) / r["seconds"] - 1) < 0.01
    again = RegressionCost.load(fitted.save())
    assert again.seed("a", T) == fitted.seed("a", T)
    assert compare_models(runs, profiles)[0]["mean_abs_log_error"] < 0.5
    assert accuracy([(fitted.seed(r["dataset"], Fraction(str(r["s"]))), r["seconds"]) for r in runs])["rank_correlation"] > 0.99
    assert fit_regression(runs, profiles, ("s", "d"), per_dataset=True).seed("b", T) > 0
    assert StageCost({d: profiles["a"] for d in "abcd"}).plan(example_plan()) > 0
    assert COST.op(Op("a", T, (0,))) == 10


def test_kept_costs_are_bounded_and_change_nothing(monkeypatch):
    grid = example_grid()
    want = {(f, g): (f(grid, COST, o := Options(g)).ops, o.stats) for f in (plan_dynamic, plan_bounded) for g in Granularity}
    monkeypatch.setattr(planners._Moves, "most_kept", 2)
    for (f, g), (ops, stats) in want.items():
        again = f(grid, COST, o := Options(g)).ops
        assert again == ops and (o.stats.states, o.stats.hits, o.stats.cut, o.stats.plans) == (stats.states, stats.hits, stats.cut, stats.plans)

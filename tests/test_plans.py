"""Planners, costs and counters against the worked example, brute force and the exact optimum."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from spanplan.plans import constraints, cost, metrics
from spanplan.plans.layouts import BlockLayout, GridLayout, from_json, same_tiling
from spanplan.plans.planners import PLANNERS, best_borders, exact_grid, exact_tree, greedy_tree, uniform_grid
from spanplan.plans.planners.genetic import GridOps, TreeOps, split_random, trimmed, without_leaf
from spanplan.plans.summary import SummaryGrid
from spanplan.sources.datasets import FIGURE_QUERIES, FIGURE_RECORDS


def figure():
    n = np.zeros((21, 21))
    for _, lo, hi in FIGURE_RECORDS:
        n[lo - 1, hi - 1] += 1
    return SummaryGrid(n, n, [q[2] for q in FIGURE_QUERIES], [q[1] for q in FIGURE_QUERIES], np.ones(2))


def drawn(seed, nx=12, ny=9, queries=40, hits="dominance"):
    rng = np.random.default_rng(seed)
    n = rng.integers(0, 5, (nx, ny))
    return SummaryGrid(n, n * 3, rng.integers(0, nx + 1, queries), rng.integers(1, ny + 2, queries), np.ones(queries), hits=hits)


def test_worked_example():
    s = figure()
    assert [greedy_tree(s, k, "records").cost for k in range(1, 7)] == [20, 13, 11, 9, 8, 8]
    assert cost.layout_cost(GridLayout(21, 21, (11,), (14,)), s, "records") == 10
    tree = BlockLayout(21, 21, ((12, 1, 21, 21), (1, 1, 11, 6), (1, 7, 11, 14), (1, 15, 11, 21)))
    assert cost.layout_cost(tree, s, "records") == 9
    assert uniform_grid(s, 4, "records").cost == 16
    assert s.relevant("records") == 8
    with pytest.raises(ValueError):
        greedy_tree(s, 7, "records", on_exhausted="raise")
    assert greedy_tree(s, 9, "records", on_exhausted="stop").k_actual == 5
    assert greedy_tree(s, 9, "records").k_actual == 9


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10**6), st.integers(1, 12), st.integers(1, 12), st.integers(1, 9), st.integers(1, 9))
def test_counters_agree(seed, a, b, c, d):
    x1, x2, y1, y2 = min(a, b), max(a, b), min(c, d), max(c, d)
    s, e = drawn(seed), drawn(seed, hits="euler")
    brute = ((s.cx >= x1) & (s.cy <= y2)).sum()
    assert s.hits(x1, y1, x2, y2) == brute
    assert e.hits(x1, y1, x2, y2) == pytest.approx(brute)


def test_euler_counts_any_rectangles():
    from spanplan.plans.summary import EulerHistogram

    rng = np.random.default_rng(3)
    x = np.sort(rng.integers(1, 13, (50, 2)), 1)
    y = np.sort(rng.integers(1, 10, (50, 2)), 1)
    e = EulerHistogram(12, 9, x[:, 0], y[:, 0], x[:, 1], y[:, 1], np.ones(50))
    for _ in range(100):
        a, b = np.sort(rng.integers(1, 13, 2)), np.sort(rng.integers(1, 10, 2))
        brute = ((x[:, 0] <= a[1]) & (x[:, 1] >= a[0]) & (y[:, 0] <= b[1]) & (y[:, 1] >= b[0])).sum()
        assert e.hits(a[0], b[0], a[1], b[1]) == pytest.approx(brute)


@pytest.mark.parametrize("axis", ["x", "y"])
@pytest.mark.parametrize("seed", range(4))
def test_dynamic_program(seed, axis):
    from itertools import combinations

    s = drawn(seed)
    borders = (3, 6)
    n = s.ny if axis == "y" else s.nx
    found = [best_borders(s, borders, 3, "records", m, axis) for m in ("table", "memo", "monotone")]

    def priced(other):
        x, y = (borders, other) if axis == "y" else (other, borders)
        return cost.layout_cost(GridLayout(s.nx, s.ny, x, y), s, "records")

    best = min(priced(o) for o in combinations(range(1, n), 2))
    for other, value in found:
        assert value == pytest.approx(best)
        assert priced(other) == pytest.approx(best)


@pytest.mark.parametrize("name", [n for n in PLANNERS if n != "single_block"])
@pytest.mark.parametrize("k", [1, 4, 7])
def test_every_planner_keeps_its_guarantees(name, k):
    s = drawn(5)
    p = PLANNERS[name](s, k, objective="records", generations=10, population=20)
    assert all(ok for _, ok, _ in constraints.verify(p.layout, s, k, kind="records"))
    assert same_tiling(p.layout, from_json(p.layout.to_json()))
    again = PLANNERS[name](s, k, objective="records", generations=10, population=20)
    assert same_tiling(p.layout, again.layout)


@pytest.mark.parametrize("seed", range(3))
def test_no_planner_beats_the_optimum(seed):
    s = drawn(seed, 6, 5, 15)
    tree, grid = exact_tree(s, 4, "records").cost, exact_grid(s, 4, "records").cost
    assert tree <= grid
    for name in ("greedy_tree", "genetic_tree"):
        assert PLANNERS[name](s, 4, objective="records").cost >= tree
    for name in ("genetic_grid", "genetic_grid_dp"):
        assert PLANNERS[name](s, 4, objective="records").cost >= grid
    assert PLANNERS["genetic_grid_dp"](s, 4, objective="records").cost == grid


@pytest.mark.parametrize("seed", range(5))
def test_heap_is_literal(seed):
    s = drawn(seed)
    for k in (2, 5, 9, 20):
        assert same_tiling(greedy_tree(s, k, "records").layout, greedy_tree(s, k, "records", method="literal").layout)


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6), st.integers(2, 25))
def test_tree_operators_tile_the_plane(seed, k):
    rng, s = np.random.default_rng(seed), drawn(1)
    ops = TreeOps(s, k)
    a, b = ops.random(rng), ops.random(rng)
    for layout in (a, b, ops.cross(a, b, rng), ops.mutate(a, rng)):
        blocks = layout.blocks()
        assert len(blocks) == k and constraints.disjoint_and_full(blocks, s.nx, s.ny)
    at = int(rng.integers(1, s.nx))
    low = np.array(trimmed(a.root, 0, at, True).leaf_boxes())
    assert (low[:, 2] <= at).all() and ((low[:, 2] - low[:, 0] + 1) * (low[:, 3] - low[:, 1] + 1)).sum() == at * s.ny
    root = without_leaf(split_random(a.root, rng), int(rng.integers(k)))
    assert constraints.disjoint_and_full(np.array(root.leaf_boxes()), s.nx, s.ny)


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10**6), st.sampled_from([4, 6, 12]), st.sampled_from(["midpoint", "random"]))
def test_grid_operators_keep_the_number_of_blocks(seed, k, policy):
    rng, s = np.random.default_rng(seed), drawn(1)
    ops = GridOps(s, k, policy)
    a, b = ops.random(rng), ops.random(rng)
    for layout in (a, b, ops.cross(a, b, rng), ops.mutate(a, rng)):
        assert len(layout.blocks()) == k and constraints.disjoint_and_full(layout.blocks(), s.nx, s.ny)


def test_size_bounds():
    s = drawn(2)
    k = 6
    for multiple in (1.0, 1.5, 3.0):
        most = s.total("records") / k * multiple
        p = greedy_tree(s, k, "records", max_block=most)
        assert k <= p.k_actual <= 2 * k
    with pytest.raises(ValueError):
        greedy_tree(s, k, "records", max_block=s.total("records") / k / 2)
    least = s.total("records") / k / 4
    for name in ("greedy_tree", "genetic_tree"):
        p = PLANNERS[name](s, k, objective="records", min_block=least)
        assert (constraints.masses(p.layout.blocks(), s, "records") >= least).all()


def test_refining_never_costs_more_and_aware_beats_blind():
    s = drawn(7, 30, 20, 300)
    costs = [greedy_tree(s, k, "records").cost for k in (1, 2, 4, 8, 16, 32)]
    assert costs == sorted(costs, reverse=True)
    assert greedy_tree(s, 8, "records").cost <= cost.layout_cost(PLANNERS["kd_median"](s, 8).layout, s, "records")
    assert metrics.reduction(greedy_tree(s, 32, "records").layout, s, "records") > metrics.reduction(uniform_grid(s, 32, "records").layout, s, "records")


def test_packed_tree_counts():
    from spanplan.operators.baselines import TreeCounter

    rng = np.random.default_rng(0)
    x, y = rng.integers(1, 40, 500), rng.integers(1, 40, 500)
    t = TreeCounter(x, y, np.ones(500), leaf=8)
    for _ in range(50):
        a, b = np.sort(rng.integers(1, 40, 2)), np.sort(rng.integers(1, 40, 2))
        assert t.count(a[0], b[0], a[1], b[1]) == ((x >= a[0]) & (x <= a[1]) & (y >= b[0]) & (y <= b[1])).sum()

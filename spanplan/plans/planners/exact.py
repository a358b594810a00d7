"""The true optimum on tiny planes, for tests."""

from __future__ import annotations

from functools import lru_cache
from itertools import combinations

from ..cost import block_costs, layout_cost
from ..layouts import BlockLayout, GridLayout, halves
from ..summary import SummaryGrid
from .base import Clock, PlanResult, factor_pairs


def exact_grid(s: SummaryGrid, k_target: int, objective: str = "bytes", **_) -> PlanResult:
    """All grids of all factor pairs."""
    clock = Clock()
    grids = (
        GridLayout(s.nx, s.ny, x, y)
        for k1, k2 in factor_pairs(k_target, s.nx, s.ny)
        for x in combinations(range(1, s.nx), k1 - 1)
        for y in combinations(range(1, s.ny), k2 - 1)
    )
    return clock.result("exact_grid", min(grids, key=lambda g: layout_cost(g, s, objective)), s, k_target, objective)


def exact_tree(s: SummaryGrid, k_target: int, objective: str = "bytes", **_) -> PlanResult:
    """The best tree of splits, by dynamic programming over all blocks."""
    import numpy as np

    clock = Clock()

    @lru_cache(maxsize=None)
    def best(box, k: int):
        if k == 1:
            return float(block_costs(np.array([box]), s, objective)[0]), (box,)
        found = (float("inf"), ())
        for axis in (0, 1):
            for at in range(box[axis], box[axis + 2]):
                a, b = halves(box, axis, at)
                for j in range(1, k):
                    (ca, la), (cb, lb) = best(a, j), best(b, k - j)
                    if ca + cb < found[0]:
                        found = ca + cb, la + lb
        return found

    return clock.result("exact_tree", BlockLayout(s.nx, s.ny, best((1, 1, s.nx, s.ny), k_target)[1]), s, k_target, objective)

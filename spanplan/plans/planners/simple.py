"""Baselines: no partitioning, equidistant lines, median splits blind to queries, and the best of random trees."""

from __future__ import annotations

import heapq

import numpy as np

from ..layouts import GridLayout, Node, TreeLayout, halves
from ..summary import SummaryGrid
from .base import Clock, PlanResult, factor_pairs, mass_kind


def single_block(s: SummaryGrid, k_target: int = 1, objective: str = "bytes", **_) -> PlanResult:
    return Clock().result("single_block", GridLayout(s.nx, s.ny, (), ()), s, 1, objective)


def uniform_grid(s: SummaryGrid, k_target: int, objective: str = "bytes", factors: tuple[int, int] | None = None, max_block: float = np.inf, **_) -> PlanResult:
    """Equidistant lines; of the factor pairs the one nearest a square, the larger factor on the longer axis."""
    clock = Clock()
    if factors is None:
        pairs = factor_pairs(k_target, s.nx, s.ny)
        factors = min(pairs, key=lambda p: (abs(p[0] - p[1]), (p[0] < p[1]) == (s.nx >= s.ny)))
    k1, k2 = factors
    x = tuple(i * s.nx // k1 for i in range(1, k1))
    y = tuple(j * s.ny // k2 for j in range(1, k2))
    return clock.result("uniform_grid", GridLayout(s.nx, s.ny, x, y), s, k_target, objective, max_block)


def kd_median(s: SummaryGrid, k_target: int, objective: str = "bytes", max_block: float = np.inf, **_) -> PlanResult:
    """Splits the fullest block at its median record, axes in turn where they can be cut."""
    clock = Clock()
    boxes: dict[int, tuple] = {0: (1, 1, s.nx, s.ny)}
    kids: dict[int, tuple] = {}
    heap = [(-s.total("records"), 0, 0)]
    while heap and len(boxes) - len(kids) < k_target:
        _, k, depth = heapq.heappop(heap)
        box = boxes[k]
        for axis in (depth % 2, 1 - depth % 2):
            lo, hi = box[axis], box[axis + 2]
            if hi > lo:
                at = np.arange(lo, hi)
                one = np.ones(len(at), dtype=np.int64)
                left = s.mass(one * box[0], one * box[1], at if axis == 0 else one * box[2], at if axis == 1 else one * box[3], "records")
                cut = int(at[np.abs(2 * left - s.mass(*box, "records")).argmin()])
                break
        else:
            continue
        n = len(boxes)
        kids[k] = axis, cut, n, n + 1
        for j, half in enumerate(halves(box, axis, cut)):
            boxes[n + j] = half
            heapq.heappush(heap, (-float(s.mass(*half, "records")), n + j, depth + 1))

    def grow(k: int) -> Node:
        if k not in kids:
            return Node(boxes[k])
        axis, cut, a, b = kids[k]
        return Node.cut(axis, cut, grow(a), grow(b))

    return clock.result("kd_median", TreeLayout(s.nx, s.ny, grow(0)), s, k_target, objective, max_block)


def random_search(s: SummaryGrid, k_target: int, objective: str = "bytes", draws: int = 200, seed: int = 42, min_block: float = 0.0, max_block: float = np.inf, **_) -> PlanResult:
    """The cheapest of some random trees."""
    from ..constraints import all_at_least
    from ..cost import layout_cost
    from .genetic import TreeOps

    clock, rng, ops = Clock(), np.random.default_rng(seed), TreeOps(s, k_target, min_block, mass_kind(objective))
    found = [x for x in (ops.random(rng) for _ in range(draws)) if all_at_least(x, s, min_block, mass_kind(objective))]
    if not found:
        raise ValueError("no random layout keeps the least block size")
    best = min(found, key=lambda x: layout_cost(x, s, objective))
    return clock.result("random_search", best, s, k_target, objective, max_block)

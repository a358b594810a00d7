"""Greedy-tree: from one block over everything, always the feasible split with the largest drop of cost."""

from __future__ import annotations

import heapq

import numpy as np

from ..cost import split_gains
from ..layouts import Node, TreeLayout, halves
from ..summary import SummaryGrid
from .base import Clock, PlanResult, mass_kind


def _best(box, s: SummaryGrid, objective: str, least: float) -> tuple[float, int, int]:
    """(gain, axis, cell) of the best split: ties go to columns, then to the smaller cell. Gain -inf: none."""
    gains = split_gains(box, s, objective, least, mass_kind(objective))
    found = -np.inf, 0, 0
    for axis, gain in enumerate(gains):
        if len(gain) and gain.max() > found[0]:
            found = float(gain.max()), axis, box[axis] + int(gain.argmax())
    return found


def _half(box, s: SummaryGrid, least: float, kind: str) -> tuple[int, int] | None:
    """Where a block divides most evenly, both sides at least `least`."""
    best = None
    for axis in (0, 1):
        at = np.arange(box[axis], box[axis + 2])
        if not len(at):
            continue
        one = np.ones(len(at), dtype=np.int64)
        low = s.mass(one * box[0], one * box[1], at if axis == 0 else one * box[2], at if axis == 1 else one * box[3], kind)
        high = s.mass(*box, kind) - low
        gap = np.where((low >= least) & (high >= least), np.abs(high - low), np.inf)
        k = int(gap.argmin())
        if np.isfinite(gap[k]) and (best is None or gap[k] < best[0]):
            best = float(gap[k]), axis, int(at[k])
    return best and best[1:]


def greedy_tree(
    s: SummaryGrid, k_target: int, objective: str = "bytes", min_block: float = 0.0, max_block: float = np.inf,
    method: str = "heap", on_exhausted: str = "balance", allow_unbounded: bool = False, **_,
) -> PlanResult:
    """method: heap (each leaf keeps its best split) or literal (all leaves are tried at each step); same result.

    on_exhausted: when no split gains anything, halve the fullest block that can be (balance), stop, or raise.
    """
    clock, kind = Clock(), mass_kind(objective)
    boxes: dict[int, tuple] = {0: (1, 1, s.nx, s.ny)}
    kids: dict[int, tuple] = {}
    alive = {0}
    heap: list = []
    by_mass: list | None = None  # made when gains run out
    trace = []

    def offer(k: int) -> None:
        gain, axis, at = _best(boxes[k], s, objective, min_block)
        if np.isfinite(gain):
            heapq.heappush(heap, (-gain, k, axis, at))

    if method == "heap":
        offer(0)
    while len(alive) < min(k_target, s.nx * s.ny):
        if method == "literal":
            tried = [(*_best(boxes[k], s, objective, min_block), k) for k in sorted(alive)]
            gain, axis, at, k = max(tried, key=lambda t: (t[0], -t[3]))
        else:
            while heap and heap[0][1] not in alive:
                heapq.heappop(heap)
            gain = -np.inf
            if heap:
                gain, k, axis, at = heap[0]
                gain = -gain
        if gain > 0:
            if method == "heap":
                heapq.heappop(heap)
        else:
            if on_exhausted == "stop":
                break
            if on_exhausted == "raise":
                raise ValueError(f"no split gains anything at {len(alive)} blocks")
            if by_mass is None:
                by_mass = [(-float(s.mass(*boxes[k], kind)), k) for k in alive]
                heapq.heapify(by_mass)
            where = None
            while by_mass and where is None:
                _, k = heapq.heappop(by_mass)
                where = _half(boxes[k], s, min_block, kind) if k in alive else None
            if where is None:
                break
            axis, at = where
        n = len(boxes)
        kids[k] = axis, at, n, n + 1
        alive.remove(k)
        for j, half in enumerate(halves(boxes[k], axis, at)):
            boxes[n + j] = half
            alive.add(n + j)
            if by_mass is not None:
                heapq.heappush(by_mass, (-float(s.mass(*half, kind)), n + j))
            if method == "heap":
                offer(n + j)
        trace.append(gain if np.isfinite(gain) else 0.0)

    nodes: dict[int, Node] = {}
    for k in range(len(boxes) - 1, -1, -1):
        nodes[k] = Node.cut(kids[k][0], kids[k][1], nodes[kids[k][2]], nodes[kids[k][3]]) if k in kids else Node(boxes[k])
    return clock.result("greedy_tree", TreeLayout(s.nx, s.ny, nodes[0]), s, k_target, objective, max_block, trace, allow_unbounded)

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np

from ..constraints import sub_counts
from ..cost import layout_cost
from ..summary import SummaryGrid


@dataclass
class PlanResult:
    """A layout, what it costs, into how many parts each block is divided, and how long planning took."""

    planner: str
    layout: object
    cost: float
    counts: np.ndarray
    k_target: int
    seconds: float
    trace: list[float] = field(default_factory=list)

    @property
    def k_actual(self) -> int:
        return int(self.counts.sum())


def mass_kind(objective: str) -> str:
    """Sizes are bounded in what the objective counts."""
    return "bytes" if objective == "bytes" else "records"


class Clock:
    def __init__(self):
        self.began = time.perf_counter()

    def result(self, name: str, layout, s: SummaryGrid, k: int, objective: str, max_block: float = np.inf, trace=(), allow_unbounded: bool = False) -> PlanResult:
        counts = sub_counts(layout.blocks(), s, max_block, k, mass_kind(objective), allow_unbounded)
        cost = layout_cost(layout, s, objective)
        return PlanResult(name, layout, cost, counts, k, time.perf_counter() - self.began, list(trace))


def factor_pairs(k: int, nx: int, ny: int) -> list[tuple[int, int]]:
    """(k1, k2) with k1 * k2 = k that fit the axes, by rising k1."""
    found = [(a, k // a) for a in range(1, k + 1) if k % a == 0 and a <= nx and k // a <= ny]
    if not found:
        raise ValueError(f"no grid of {k} blocks fits a plane of {nx} by {ny} cells")
    return found

"""Bounds on the size and number of parts, and checks of a layout's guarantees."""

from __future__ import annotations

import numpy as np

from .summary import SummaryGrid


def masses(blocks: np.ndarray, s: SummaryGrid, kind: str = "bytes") -> np.ndarray:
    return s.mass(*blocks.T, kind)


def all_at_least(layout, s: SummaryGrid, least: float, kind: str = "bytes") -> bool:
    return least <= 0 or bool((masses(layout.blocks(), s, kind) >= least).all())


def sub_counts(blocks: np.ndarray, s: SummaryGrid, most: float, k_target: int, kind: str = "bytes", allow_unbounded: bool = False) -> np.ndarray:
    """Into how many parts each block is divided by record id, so that parts hold `most` on average at most.

    With `most` at least the whole divided by k_target, the parts number at most twice k_target.
    """
    if not np.isfinite(most):
        return np.ones(len(blocks), dtype=np.int64)
    if most < s.total(kind) / k_target and not allow_unbounded:
        raise ValueError("the greatest block size is below the whole divided by the number of parts: their number would be unbounded")
    return np.maximum(1, np.ceil(masses(blocks, s, kind) / most)).astype(np.int64)


def disjoint_and_full(blocks: np.ndarray, nx: int, ny: int) -> bool:
    x1, y1, x2, y2 = blocks.T
    if ((x2 - x1 + 1) * (y2 - y1 + 1)).sum() != nx * ny:
        return False
    step = np.zeros((nx + 2, ny + 2), dtype=np.int64)
    for a, b, sign in ((x1, y1, 1), (x2 + 1, y1, -1), (x1, y2 + 1, -1), (x2 + 1, y2 + 1, 1)):
        np.add.at(step, (a, b), sign)
    return bool((step.cumsum(0).cumsum(1)[1:-1, 1:-1] == 1).all())


def verify(layout, s: SummaryGrid, k_target: int, least: float = 0.0, most: float = np.inf, kind: str = "bytes", k_actual: int | None = None) -> list[tuple[str, bool, str]]:
    """(check, ok, detail) of a plan's cover, least size and number of parts, by the summary; Store.checks() looks at what is stored."""
    blocks = layout.blocks()
    held = masses(blocks, s, kind)
    counts = sub_counts(blocks, s, most, k_target, kind, allow_unbounded=True)
    actual = k_actual or int(counts.sum())
    limit = min(k_target, s.nx * s.ny)
    return [
        ("disjoint_full_cover", disjoint_and_full(blocks, s.nx, s.ny), f"{len(blocks)} blocks"),
        ("least_size", bool((held >= least).all()), f"least {held.min():.0f}"),
        ("count_bounds", limit <= actual <= 2 * k_target, f"{actual} for {k_target}"),
        ("mass_conserved", bool(np.isclose(held.sum(), s.total(kind))), f"{held.sum():.0f}"),
    ]

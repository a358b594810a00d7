"""The best borders of one axis for given borders of the other, exactly, by dynamic programming.

A slab of rows h+1 .. i costs, summed over the column strips, the strip's hits (which depend on the strip's first column
and on i alone) times its mass. So all slab costs are one matrix product, and as hits never fall with i the
costs satisfy the quadrangle inequality, which lets divide and conquer find the same optimum.
"""

from __future__ import annotations

import numpy as np

from ..summary import SummaryGrid


def _strips(s: SummaryGrid, borders: tuple[int, ...], objective: str, axis: str) -> tuple[np.ndarray, np.ndarray]:
    """(hits, mass up to each row) of every strip: arrays of strips by n + 1 rows."""
    n_along, n_across = (s.nx, s.ny) if axis == "y" else (s.ny, s.nx)
    start = np.array([0, *borders]) + 1
    end = np.array([*borders, n_along])
    at = np.arange(n_across + 1)
    kind = "bytes" if objective == "bytes" else "records"
    table = s.bytes if kind == "bytes" else s.n
    if axis == "y":
        mass = table[end][:, at] - table[start - 1][:, at]
        hits = np.stack([np.append(0.0, s.hits(np.full(n_across, a), np.ones(n_across, int), np.full(n_across, b), at[1:])) for a, b in zip(start, end)])
    else:
        mass = (table[at][:, end] - table[at][:, start - 1]).T
        hits = None
    return hits, mass


def slab_costs(s: SummaryGrid, borders: tuple[int, ...], objective: str = "bytes", axis: str = "y") -> np.ndarray:
    """w[h, i]: the cost of a slab of cells h+1 .. i across all strips; infinite where i <= h."""
    hits, mass = _strips(s, borders, objective, axis)
    if axis == "y":
        own = (hits * mass).sum(0)
        w = own[None, :] - mass.T @ hits
    else:
        # a block's hits depend on its first column, h + 1, and on the strip's last row
        n = s.nx
        end = np.array([*borders, s.ny])
        first = np.stack([np.append(s.hits(np.arange(1, n + 1), np.ones(n, int), np.full(n, n), np.full(n, b)), 0.0) for b in end])
        w = first.T @ mass - (first * mass).sum(0)[:, None]
    k = np.arange(w.shape[0])
    return np.where(k[None, :] > k[:, None], w, np.inf)


def best_borders(s: SummaryGrid, borders: tuple[int, ...], parts: int, objective: str = "bytes", method: str = "monotone", axis: str = "y") -> tuple[tuple[int, ...], float]:
    """Borders that cut the axis into `parts` slabs at least cost, and that cost.

    method: table (each last border tried in turn), memo (each row of the table at once), monotone (divide and conquer).
    """
    w = slab_costs(s, borders, objective, axis)
    n = w.shape[0] - 1
    best = w[0].copy()
    by_end = np.ascontiguousarray(w.T) if method == "memo" else None
    choice = np.zeros((parts + 1, n + 1), dtype=np.int64)
    for j in range(2, parts + 1):
        new, pick = np.full(n + 1, np.inf), np.zeros(n + 1, dtype=np.int64)
        if method == "table":
            for i in range(j, n + 1):
                for h in range(j - 1, i):
                    c = best[h] + w[h, i]
                    if c < new[i]:
                        new[i], pick[i] = c, h
        elif method == "memo":
            whole = by_end + best
            pick = whole.argmin(1)
            new = whole[np.arange(n + 1), pick]
        else:
            stack = [(j, n, j - 1, n - 1)]
            while stack:
                lo, hi, a, b = stack.pop()
                if lo > hi:
                    continue
                i = (lo + hi) // 2
                top = min(b, i - 1)
                c = best[a : top + 1] + w[a : top + 1, i]
                k = int(c.argmin())
                new[i], pick[i] = c[k], a + k
                stack += [(lo, i - 1, a, a + k), (i + 1, hi, a + k, b)]
        best, choice[j] = new, pick
    out, i = [], n
    for j in range(parts, 1, -1):
        i = int(choice[j][i])
        out.append(i)
    return tuple(reversed(out)), float(best[n])

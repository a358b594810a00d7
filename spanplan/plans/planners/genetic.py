"""Evolutionary planners: one loop, and operators for grids, grids with an exact second axis, and trees."""

from __future__ import annotations

import bisect
import gc
import time
from itertools import count

import numpy as np

from ..constraints import all_at_least
from ..cost import layout_cost
from ..layouts import GridLayout, Node, TreeLayout, halves
from ..summary import SummaryGrid
from .base import Clock, PlanResult, factor_pairs, mass_kind
from .dynamic import best_borders


class GridOps:
    """Borders on both axes; the numbers of blocks on them are a factor pair of the target."""

    def __init__(self, s: SummaryGrid, k: int, policy: str = "midpoint"):
        self.s, self.k, self.policy = s, k, policy
        self.pairs = factor_pairs(k, s.nx, s.ny)

    def _borders(self, n: int, parts: int, rng, have=()) -> tuple[int, ...]:
        """`parts - 1` places out of n - 1: as many of `have` as fit, the rest at random."""
        have, want = np.array(sorted(have), dtype=np.int64), parts - 1
        if len(have) > want:
            return tuple(sorted(rng.choice(have, want, replace=False).tolist()))
        free = np.setdiff1d(np.arange(1, n), have)
        more = rng.choice(free, want - len(have), replace=False)
        return tuple(sorted([*have.tolist(), *more.tolist()]))

    def random(self, rng) -> GridLayout:
        k1, k2 = self.pairs[rng.integers(len(self.pairs))]
        return GridLayout(self.s.nx, self.s.ny, self._borders(self.s.nx, k1, rng), self._borders(self.s.ny, k2, rng))

    def pair_between(self, a: GridLayout, b: GridLayout, rng) -> tuple[int, int]:
        if self.policy == "random":
            return self.pairs[rng.integers(len(self.pairs))]
        middle = (len(a.x_borders) + len(b.x_borders)) / 2 + 1
        return min(self.pairs, key=lambda p: abs(p[0] - middle))

    def cross(self, a: GridLayout, b: GridLayout, rng) -> GridLayout:
        k1, k2 = self.pair_between(a, b, rng)
        x = self._borders(self.s.nx, k1, rng, set(a.x_borders) | set(b.x_borders))
        y = self._borders(self.s.ny, k2, rng, set(a.y_borders) | set(b.y_borders))
        return GridLayout(self.s.nx, self.s.ny, x, y)

    @staticmethod
    def moved(n: int, borders: tuple[int, ...], rng) -> tuple[int, ...]:
        """One border goes to a place without one; unchanged where there is none of either."""
        free = np.setdiff1d(np.arange(1, n), borders)
        if not len(borders) or not len(free):
            return borders
        out = list(borders)
        out[rng.integers(len(out))] = int(free[rng.integers(len(free))])
        return tuple(sorted(out))

    def mutate(self, a: GridLayout, rng) -> GridLayout:
        return GridLayout(a.nx, a.ny, self.moved(a.nx, a.x_borders, rng), self.moved(a.ny, a.y_borders, rng))


class GridDpOps(GridOps):
    """Only the first axis evolves; the other one's borders are the best for it. axis: the one solved exactly."""

    def __init__(self, s: SummaryGrid, k: int, policy: str = "midpoint", objective: str = "bytes", method: str = "memo", axis: str = "y"):
        super().__init__(s, k, policy)
        self.objective, self.method, self.axis = objective, method, axis
        self.known: dict = {}

    def solved(self, borders: tuple[int, ...], parts: int) -> GridLayout:
        key = borders, parts
        if key not in self.known:
            other = best_borders(self.s, borders, parts, self.objective, self.method, self.axis)[0]
            x, y = (borders, other) if self.axis == "y" else (other, borders)
            self.known[key] = GridLayout(self.s.nx, self.s.ny, x, y)
        return self.known[key]

    def _first(self, a: GridLayout) -> tuple[int, ...]:
        return a.x_borders if self.axis == "y" else a.y_borders

    def _make(self, pair: tuple[int, int], rng, have=()) -> GridLayout:
        n, parts, others = (self.s.nx, *pair) if self.axis == "y" else (self.s.ny, pair[1], pair[0])
        return self.solved(self._borders(n, parts, rng, have), others)

    def random(self, rng) -> GridLayout:
        return self._make(self.pairs[rng.integers(len(self.pairs))], rng)

    def cross(self, a: GridLayout, b: GridLayout, rng) -> GridLayout:
        return self._make(self.pair_between(a, b, rng), rng, set(self._first(a)) | set(self._first(b)))

    def mutate(self, a: GridLayout, rng) -> GridLayout:
        n = self.s.nx if self.axis == "y" else self.s.ny
        first = self.moved(n, self._first(a), rng)
        return self.solved(first, self.k // (len(first) + 1))


# ---------------------------------------------------------------- trees


def replaced(node: Node, k: int, new) -> Node:
    """The tree with its k-th leaf (from the low side) replaced by new(leaf)."""
    path = []
    while node.low is not None:
        into_low = k < node.low.leaves
        path.append((node, into_low))
        if not into_low:
            k -= node.low.leaves
        node = node.low if into_low else node.high
    node = new(node)
    for parent, into_low in reversed(path):
        node = Node.cut(parent.axis, parent.at, node if into_low else parent.low, parent.high if into_low else node)
    return node


def leaf_at(node: Node, k: int) -> Node:
    while node.low is not None:
        if k < node.low.leaves:
            node = node.low
        else:
            k -= node.low.leaves
            node = node.high
    return node


def split_random(root: Node, rng) -> Node:
    """A random leaf of more than one cell is cut at a random place of a random axis that can be."""
    for k in rng.permutation(root.leaves).tolist():
        box = leaf_at(root, k).box
        axes = [a for a in (0, 1) if box[a + 2] > box[a]]
        if axes:
            axis = axes[rng.integers(len(axes))]
            at = int(rng.integers(box[axis], box[axis + 2]))
            return replaced(root, k, lambda _: Node.cut(axis, at, *map(Node, halves(box, axis, at))))
    raise ValueError("every leaf is one cell")


def stretched(node: Node, side: int, to: int) -> Node:
    """node with one side of its box (0..3 as in a box) moved outward; only what touches that side grows."""
    if node.low is None:
        box = list(node.box)
        box[side] = to
        return Node(tuple(box))
    low, high = node.low, node.high
    if side % 2 == node.axis:
        low, high = (stretched(low, side, to), high) if side < 2 else (low, stretched(high, side, to))
    else:
        low, high = stretched(low, side, to), stretched(high, side, to)
    return Node.cut(node.axis, node.at, low, high)


def without_leaf(node: Node, k: int) -> Node:
    """The tree without its k-th leaf: the sibling grows over it."""
    if node.low is None:
        raise ValueError("the only block can't go")
    into_low = k < node.low.leaves
    child, other = (node.low, node.high) if into_low else (node.high, node.low)
    if child.low is None:
        side = node.axis if into_low else node.axis + 2
        return stretched(other, side, child.box[side])
    child = without_leaf(child, k if into_low else k - node.low.leaves)
    return Node.cut(node.axis, node.at, child if into_low else node.low, node.high if into_low else child)


def trimmed(node: Node, axis: int, at: int, keep_low: bool) -> Node:
    """The part of a tree on one side of a line; cuts with nothing left on a side disappear."""
    if node.low is None:
        return Node(halves(node.box, axis, at)[0 if keep_low else 1])
    if node.axis == axis:
        if node.at == at:
            return node.low if keep_low else node.high
        if node.at > at:  # the line crosses the low child
            if keep_low:
                return trimmed(node.low, axis, at, True)
            return Node.cut(axis, node.at, trimmed(node.low, axis, at, False), node.high)
        if keep_low:
            return Node.cut(axis, node.at, node.low, trimmed(node.high, axis, at, True))
        return trimmed(node.high, axis, at, False)
    return Node.cut(node.axis, node.at, trimmed(node.low, axis, at, keep_low), trimmed(node.high, axis, at, keep_low))


def grown(root: Node, k: int, rng, places=None) -> Node:
    """The tree with random leaves cut at random places, one after another, until it has k; leaves of one cell are not drawn.

    places(box): where a leaf may be cut, as arrays for both axes; leaves without any are not drawn either. None: anywhere.
    """
    boxes, cuts = root.leaf_boxes(), {}
    whole = len(boxes)
    open_ = [i for i, b in enumerate(boxes) if b[2] > b[0] or b[3] > b[1]]
    luck = iter(rng.random((k - whole + (len(open_) + 2 * k if places else 0), 3)).tolist())
    while len(boxes) - len(cuts) < k:
        if not open_:
            raise ValueError("no leaf can be cut")
        a, b, c = next(luck)
        at = int(a * len(open_))
        i = open_[at]
        open_[at] = open_[-1]
        open_.pop()
        box = boxes[i]
        if places:
            able = places(box)
            axes = [x for x in (0, 1) if len(able[x])]
            if not axes:
                continue
            axis = axes[int(b * len(axes))]
            place = int(able[axis][int(c * len(able[axis]))])
        else:
            axis = int(b * 2) if box[2] > box[0] and box[3] > box[1] else 0 if box[2] > box[0] else 1
            place = box[axis] + int(c * (box[axis + 2] - box[axis]))
        cuts[i] = axis, place, len(boxes)
        for half in halves(box, axis, place):
            if half[2] > half[0] or half[3] > half[1]:
                open_.append(len(boxes))
            boxes.append(half)
    touched = sorted(i for i in cuts if i < whole)

    def made(i: int) -> Node:
        if i not in cuts:
            return Node(boxes[i])
        axis, place, j = cuts[i]
        return Node.cut(axis, place, made(j), made(j + 1))

    def rebuilt(node: Node, first: int) -> Node:
        k = bisect.bisect_left(touched, first)
        if k == len(touched) or touched[k] >= first + node.leaves:
            return node
        if node.low is None:
            return made(first)
        return Node.cut(node.axis, node.at, rebuilt(node.low, first), rebuilt(node.high, first + node.low.leaves))

    return rebuilt(root, 0)


def without_leaves(node: Node, gone: list[int]) -> Node | None:
    """The tree without some leaves (ascending numbers), their siblings grown over them; None where none is left."""
    if not gone:
        return node
    if len(gone) == node.leaves:
        return None
    split = bisect.bisect_left(gone, node.low.leaves)
    low = without_leaves(node.low, gone[:split])
    high = without_leaves(node.high, [g - node.low.leaves for g in gone[split:]])
    if low is None:
        return stretched(high, node.axis, node.box[node.axis])
    if high is None:
        return stretched(low, node.axis + 2, node.box[node.axis + 2])
    return Node.cut(node.axis, node.at, low, high)


class TreeOps:
    """least: cuts are drawn where both sides hold so much of `kind`."""

    def __init__(self, s: SummaryGrid, k: int, least: float = 0.0, kind: str = "bytes"):
        self.s, self.k = s, min(k, s.nx * s.ny)
        self.least, self.kind = least, kind

    def _places(self, box) -> tuple[np.ndarray, np.ndarray]:
        """Where both sides of a cut keep the least."""
        x1, y1, x2, y2 = box
        p = self.s.n if self.kind == "records" else self.s.bytes
        whole = p[x2, y2] - p[x1 - 1, y2] - p[x2, y1 - 1] + p[x1 - 1, y1 - 1]
        low = p[x1:x2, y2] - p[x1:x2, y1 - 1] - (p[x1 - 1, y2] - p[x1 - 1, y1 - 1])
        below = p[x2, y1:y2] - p[x1 - 1, y1:y2] - (p[x2, y1 - 1] - p[x1 - 1, y1 - 1])
        return tuple(np.flatnonzero((m >= self.least) & (whole - m >= self.least)) + at for m, at in ((low, x1), (below, y1)))

    def _sized(self, root: Node, rng) -> TreeLayout:
        """As many random cuts, or random leaves less, as the number of blocks asks for."""
        if root.leaves < self.k:
            root = grown(root, self.k, rng, self._places if self.least > 0 else None)
        elif root.leaves > self.k:
            root = without_leaves(root, sorted(rng.choice(root.leaves, root.leaves - self.k, replace=False).tolist()))
        return TreeLayout(self.s.nx, self.s.ny, root)

    def random(self, rng) -> TreeLayout:
        return self._sized(Node((1, 1, self.s.nx, self.s.ny)), rng)

    def cross(self, a: TreeLayout, b: TreeLayout, rng) -> TreeLayout:
        """One side of a random line from each parent, under a new root."""
        axes = [x for x, n in ((0, self.s.nx), (1, self.s.ny)) if n > 1]
        if not axes:
            return a
        axis = axes[rng.integers(len(axes))]
        at = int(rng.integers(1, (self.s.nx, self.s.ny)[axis]))
        return self._sized(Node.cut(axis, at, trimmed(a.root, axis, at, True), trimmed(b.root, axis, at, False)), rng)

    def mutate(self, a: TreeLayout, rng) -> TreeLayout:
        if a.root.leaves >= self.s.nx * self.s.ny:
            return a
        root = split_random(a.root, rng)
        return TreeLayout(a.nx, a.ny, without_leaf(root, int(rng.integers(root.leaves))))


# ---------------------------------------------------------------- the loop


def evolve(
    name: str, ops, s: SummaryGrid, k_target: int, objective: str = "bytes", min_block: float = 0.0, max_block: float = np.inf,
    population: int = 100, offspring: int = 10, mutation: float = 0.05, generations: int = 200, stall: int = 50,
    max_seconds: float | None = None, max_tries: int = 100, seed: int = 42, allow_unbounded: bool = False, **_,
) -> PlanResult:
    """Random feasible layouts; each generation's children compete with the rest, and the cheapest stay.

    Ends after `generations`, after `stall` of them without progress, or at `max_seconds`. The plan depends on the seed alone
    unless max_seconds ends it. A first member that is not feasible after `max_tries` draws raises ValueError; a child is left out then.
    """
    # layouts share their parts and hold no cycles: looking for some takes longer than planning
    collecting = gc.isenabled()
    gc.disable()
    try:
        return _evolve(name, ops, s, k_target, objective, min_block, max_block, population, offspring, mutation, generations, stall, max_seconds, max_tries, seed, allow_unbounded)
    finally:
        if collecting:
            gc.enable()


def _evolve(name, ops, s, k_target, objective, min_block, max_block, population, offspring, mutation, generations, stall, max_seconds, max_tries, seed, allow_unbounded) -> PlanResult:
    clock, rng, serial, kind = Clock(), np.random.default_rng(seed), count(), mass_kind(objective)
    began = time.perf_counter()

    def feasible(draw):
        for _ in range(max_tries):
            try:
                layout = draw()
            except ValueError:  # the draw found no place for a cut
                continue
            if all_at_least(layout, s, min_block, kind):
                return layout_cost(layout, s, objective), next(serial), layout
        return None

    def first():
        found = feasible(lambda: ops.random(rng))
        if found is None:
            raise ValueError(f"no layout of {k_target} blocks with at least {min_block} was drawn in {max_tries} tries")
        return found

    def child():
        a, b = rng.integers(len(alive), size=2)
        layout = ops.cross(alive[a][2], alive[b][2], rng)
        return ops.mutate(layout, rng) if rng.random() < mutation else layout

    def late() -> bool:
        return max_seconds is not None and time.perf_counter() - began > max_seconds

    alive: list[tuple[float, int, object]] = []
    while len(alive) < population and not (alive and late()):
        alive.append(first())
    alive.sort()
    trace, idle = [alive[0][0]], 0
    for _ in range(generations):
        if late() or idle >= stall:
            break
        for c in [feasible(child) for _ in range(offspring)]:
            if c is not None:  # parents whose children are never feasible have none
                bisect.insort(alive, c)
        del alive[population:]
        idle = 0 if alive[0][0] < trace[-1] else idle + 1
        trace.append(alive[0][0])
    return clock.result(name, alive[0][2], s, k_target, objective, max_block, trace, allow_unbounded)


def genetic_grid(s: SummaryGrid, k_target: int, crossover_policy: str = "midpoint", **kw) -> PlanResult:
    return evolve("genetic_grid", GridOps(s, k_target, crossover_policy), s, k_target, **kw)


def genetic_grid_dp(s: SummaryGrid, k_target: int, crossover_policy: str = "midpoint", dp_method: str = "memo", dp_axis: str = "y", **kw) -> PlanResult:
    ops = GridDpOps(s, k_target, crossover_policy, kw.get("objective", "bytes"), dp_method, dp_axis)
    return evolve("genetic_grid_dp", ops, s, k_target, **kw)


def genetic_tree(s: SummaryGrid, k_target: int, **kw) -> PlanResult:
    return evolve("genetic_tree", TreeOps(s, k_target, kw.get("min_block", 0.0), mass_kind(kw.get("objective", "bytes"))), s, k_target, **kw)

"""Layouts: grids of borders, and binary trees of splits. Blocks are (x1, y1, x2, y2), inclusive, from 1."""

from __future__ import annotations

import json
from dataclasses import dataclass

import numpy as np

Box = tuple[int, int, int, int]


@dataclass(frozen=True)
class GridLayout:
    """Borders lie behind the listed cells of each axis."""

    nx: int
    ny: int
    x_borders: tuple[int, ...]
    y_borders: tuple[int, ...]

    def blocks(self) -> np.ndarray:
        xs, ys = np.array([0, *self.x_borders, self.nx], dtype=np.int64), np.array([0, *self.y_borders, self.ny], dtype=np.int64)
        n, m = len(xs) - 1, len(ys) - 1
        out = np.empty((n, m, 4), dtype=np.int64)
        out[:, :, 0], out[:, :, 2] = xs[:-1, None] + 1, xs[1:, None]
        out[:, :, 1], out[:, :, 3] = ys[None, :-1] + 1, ys[None, 1:]
        return out.reshape(-1, 4)

    def bits(self) -> tuple[str, str]:
        """The two bit strings: one bit for each place between neighbouring cells."""
        return tuple("".join("1" if k in set(b) else "0" for k in range(1, n)) for n, b in ((self.nx, self.x_borders), (self.ny, self.y_borders)))

    def to_json(self) -> str:
        return json.dumps({"kind": "grid", "nx": self.nx, "ny": self.ny, "x": list(map(int, self.x_borders)), "y": list(map(int, self.y_borders))})


class Node:
    """A block; cut behind cell `at` of axis 0 or 1 into low and high, or a leaf. Nodes are shared between trees: never changed."""

    __slots__ = ("at", "axis", "box", "high", "leaves", "low")

    def __init__(self, box: Box, axis: int = -1, at: int = 0, low: Node | None = None, high: Node | None = None, leaves: int = 1):
        self.box, self.axis, self.at, self.low, self.high, self.leaves = box, axis, at, low, high, leaves

    def __eq__(self, other) -> bool:
        return isinstance(other, Node) and (self.box, self.axis, self.at, self.low, self.high) == (other.box, other.axis, other.at, other.low, other.high)

    __hash__ = None

    @staticmethod
    def cut(axis: int, at: int, low: Node, high: Node) -> Node:
        a, b = low.box, high.box
        return Node((a[0], a[1], b[2], b[3]), axis, at, low, high, low.leaves + high.leaves)

    def leaf_boxes(self) -> list[Box]:
        out, stack = [], []
        node = self
        while True:
            while node.low is not None:
                stack.append(node.high)
                node = node.low
            out.append(node.box)
            if not stack:
                return out
            node = stack.pop()


def halves(box: Box, axis: int, at: int) -> tuple[Box, Box]:
    x1, y1, x2, y2 = box
    return ((x1, y1, at, y2), (at + 1, y1, x2, y2)) if axis == 0 else ((x1, y1, x2, at), (x1, at + 1, x2, y2))


@dataclass(frozen=True)
class TreeLayout:
    nx: int
    ny: int
    root: Node

    def blocks(self) -> np.ndarray:
        return np.array(self.root.leaf_boxes(), dtype=np.int64)

    def to_json(self) -> str:
        splits, stack = [], [self.root]
        while stack:
            n = stack.pop()
            splits.append([n.axis, n.at])
            if n.low is not None:
                stack += [n.high, n.low]
        return json.dumps({"kind": "tree", "nx": self.nx, "ny": self.ny, "splits": splits})


@dataclass(frozen=True)
class BlockLayout:
    """Any tiling, given by its blocks."""

    nx: int
    ny: int
    rows: tuple[Box, ...]

    def blocks(self) -> np.ndarray:
        return np.array(self.rows, dtype=np.int64)

    def to_json(self) -> str:
        return json.dumps({"kind": "blocks", "nx": self.nx, "ny": self.ny, "rows": [list(map(int, r)) for r in self.rows]})


def from_json(text: str):
    d = json.loads(text)
    if d["kind"] == "grid":
        return GridLayout(d["nx"], d["ny"], tuple(d["x"]), tuple(d["y"]))
    if d["kind"] == "blocks":
        return BlockLayout(d["nx"], d["ny"], tuple(map(tuple, d["rows"])))
    splits = iter(d["splits"])

    def grow(box: Box) -> Node:
        axis, at = next(splits)
        if axis < 0:
            return Node(box)
        a, b = halves(box, axis, at)
        return Node.cut(axis, at, grow(a), grow(b))

    return TreeLayout(d["nx"], d["ny"], grow((1, 1, d["nx"], d["ny"])))


def same_tiling(a, b) -> bool:
    """Layouts are equal when their blocks are: two trees may describe one picture."""
    return set(map(tuple, a.blocks().tolist())) == set(map(tuple, b.blocks().tolist()))

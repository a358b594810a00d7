"""Blockwise suffix sorting with a difference cover, in NumPy.

Ranks of the suffixes at cover positions are computed once, by doubling. The suffixes asked for are then sorted one bucket
of leading bytes at a time; two suffixes that agree on a whole period are decided by the ranks of two cover
positions at one distance behind them. Memory beyond text and ranks is that of a bucket.
"""

from __future__ import annotations

import numpy as np

PERIOD = 32


def difference_cover(v: int) -> np.ndarray:
    """Residues such that each difference modulo v occurs: each next one adds the most differences, then the least residue."""
    cover, open_ = [0], set(range(1, v))
    while open_:
        gains = [(len({(x - c) % v for c in cover} & open_ | {(c - x) % v for c in cover} & open_), -x) for x in range(v)]
        x = -max(gains)[1]
        cover.append(x)
        open_ -= {(x - c) % v for c in cover} | {(c - x) % v for c in cover}
    return np.array(sorted(cover))


def distances(v: int) -> np.ndarray:
    """d[a, b]: the least d with a + d and b + d both in the cover, modulo v."""
    inside = np.zeros(v, dtype=bool)
    inside[difference_cover(v)] = True
    out = np.full((v, v), -1, dtype=np.int64)
    for d in range(v - 1, -1, -1):
        here = np.roll(inside, -d)  # here[a]: whether a + d is in the cover
        out[np.ix_(here, here)] = d
    return out


class SuffixSorter:
    """Sorts suffixes of one text. The text's end is before every byte.

    With a depth, suffixes that agree on so many bytes may come in any order; others are always in theirs.
    """

    def __init__(self, text: np.ndarray, v: int = PERIOD, bucket: int = 1 << 16, depth: int | None = None):
        if v % 8:
            raise ValueError("the period must be a multiple of 8")
        self.n, self.v, self.bucket, self.depth = len(text), v, bucket, depth or len(text)
        # the 8 bytes from each position as a big-endian number; zeros follow the end
        padded = np.zeros(self.n + 2 * v + 64, dtype=np.uint8)
        padded[: self.n] = text
        self.words = np.zeros(self.n + 2 * v + 56, dtype=np.uint64)
        for k in range(8):
            self.words <<= np.uint64(8)
            self.words |= padded[k : k + len(self.words)]
        self.distance = distances(v)
        self.rank = self._cover_ranks()

    def word(self, at: np.ndarray) -> np.ndarray:
        return self.words[at]

    def _prefix_order(self, at: np.ndarray, led: bool = False) -> tuple[np.ndarray, np.ndarray]:
        """An order by the first v bytes (shorter suffixes first), and where it differs from its predecessor.

        led: the positions come in the order of their first 8 bytes.
        """
        left = np.minimum(self.n - at, self.v)
        order = np.arange(len(at)) if led else np.argsort(self.word(at))
        fresh = np.ones(len(at), dtype=bool)
        if len(at) < 2:
            return order, fresh
        lead = self.word(at[order])
        fresh[1:] = lead[1:] != lead[:-1]
        # what is sorted so far takes the high bits, and as many further bytes as fit the low ones
        done, fit = 8, (64 - int(len(at)).bit_length()) // 8
        while done < self.v:
            more = min(fit, self.v - done)
            key = np.cumsum(fresh).astype(np.uint64) << np.uint64(8 * more)
            key |= self.word(at[order] + done) >> np.uint64(64 - 8 * more)
            step = np.argsort(key)
            order, key = order[step], key[step]
            fresh[1:] = key[1:] != key[:-1]
            done += more
        if left.min() < self.v:
            # zeros stand for the end too: what is left of the text decides such ties
            step = np.lexsort([left[order], np.cumsum(fresh)])
            order = order[step]
            fresh[1:] |= left[order][1:] != left[order][:-1]
        return order, fresh

    def _cover_ranks(self) -> np.ndarray:
        inside = np.zeros(self.v, dtype=bool)
        inside[difference_cover(self.v)] = True
        at = np.flatnonzero(inside[np.arange(self.n + self.v) % self.v])
        at = at[at < self.n]
        rank = np.full(self.n + 2 * self.v, -1, dtype=np.int64)
        if not len(at):
            return rank
        order, fresh = self._prefix_order(at)
        at = at[order]
        # a rank is the place of the first of those that are equal so far
        head = np.maximum.accumulate(np.where(fresh, np.arange(len(at)), 0))
        rank[at] = head
        step, tied = self.v, np.arange(len(at))
        while step < self.depth:
            size = np.bincount(head[tied], minlength=len(at))
            tied = tied[size[head[tied]] > 1]
            if not len(tied):
                break
            mine, own = at[tied], head[tied]
            after = mine + step
            second = np.where(after < self.n, rank[np.minimum(after, self.n)], -1)
            order = np.lexsort([second, own])
            at[tied], own, second = mine[order], own[order], second[order]
            fresh = np.append(True, (own[1:] != own[:-1]) | (second[1:] != second[:-1]))
            head[tied] = np.maximum.accumulate(np.where(fresh, tied, 0))
            rank[at[tied]] = head[tied]
            step *= 2
        return rank

    def _settle(self, at: np.ndarray, run: np.ndarray) -> np.ndarray:
        """Orders positions within runs that agree on v bytes: rounds of partition around a pivot of each run."""
        at, run = at.copy(), run.copy()
        where = np.arange(len(at))
        while len(where):
            r = run[where]
            edge = np.flatnonzero(np.append(True, r[1:] != r[:-1]))
            size = np.diff(np.append(edge, len(r)))
            where = where[np.repeat(size > 1, size)]
            if not len(where):
                break
            r = run[where]
            edge = np.flatnonzero(np.append(True, r[1:] != r[:-1]))
            size = np.diff(np.append(edge, len(r)))
            mine = at[where]
            pivot = np.repeat(mine[edge + size // 2], size)
            d = self.distance[mine % self.v, pivot % self.v]
            side = np.sign(self.rank[mine + d] - self.rank[pivot + d])
            local = np.repeat(np.arange(len(edge)), size)
            order = np.lexsort([side, local])
            at[where] = mine[order]
            # three runs each, numbered in order
            run[where] = local[order] * 3 + side[order] + 1
            where = where[side[order] != 0]  # the pivot has its place, and what agrees with it to the depth
        return at

    def sort(self, at: np.ndarray):
        """Yields the given positions in suffix order, a bucket of leading bytes at a time."""
        for part, _ in self.sorted_runs(at):
            yield part

    def sorted_runs(self, at: np.ndarray):
        """As sort(), with a number for each position that is equal where, and only where, v bytes agree."""
        lead = self.word(at)
        order = np.argsort(lead, kind="stable")
        at, lead = at[order], lead[order]
        start = 0
        while start < len(at):
            end = min(len(at), start + self.bucket)
            if end < len(at):  # equal leading bytes stay together
                low = np.searchsorted(lead, lead[end], side="left")
                end = int(low) if low > start else int(np.searchsorted(lead, lead[end], side="right"))
            part = at[start:end]
            order, fresh = self._prefix_order(part, led=True)
            run = np.cumsum(fresh)
            yield self._settle(part[order], run), run
            start = end

    def same_prefix(self, at: np.ndarray, run: np.ndarray, length: int) -> np.ndarray:
        """For positions and runs of sorted_runs(): whether each agrees with its predecessor on `length` bytes (v + 8 or more)."""
        same = np.zeros(len(at), dtype=bool)
        if len(at) > 1:
            same[1:] = run[1:] == run[:-1]
            for k in [*range(self.v, length - 7, 8), length - 8]:
                w = self.word(at + k)
                same[1:] &= w[1:] == w[:-1]
            same[1:] &= np.maximum(at[1:], at[:-1]) + length <= self.n
        return same


def smallest_owner(text: np.ndarray, at: np.ndarray, owner: np.ndarray, length: int) -> np.ndarray:
    """For each position: the smallest owner among positions whose next `length` bytes are the same."""
    found = owner.copy()
    place = np.full(len(text) + 1, -1, dtype=np.int64)
    place[at] = np.arange(len(at))
    sorter = SuffixSorter(text, depth=length)
    for part, run in sorter.sorted_runs(at):
        k = place[part]
        first = np.flatnonzero(~sorter.same_prefix(part, run, length))
        least = np.minimum.reduceat(owner[k], first)
        found[k] = np.repeat(least, np.diff(np.append(first, len(k))))
    return found

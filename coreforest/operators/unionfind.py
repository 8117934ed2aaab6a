"""Union-find whose every set remembers its pivot, its lowest-ranked member.

Elements are numbered in rank order (coreness, then id), so the pivot of a set is simply its smallest number.
"""

from __future__ import annotations

import numpy as np


class PivotUnionFind:
    """Counters: finds, unions (that joined two sets) and pivot_updates (unions that moved a pivot)."""

    def __init__(self, n: int):
        self.up = list(range(n))
        self.size = [1] * n
        self.low = list(range(n))
        self.finds = self.unions = self.pivot_updates = 0

    def find(self, x: int) -> int:
        up = self.up
        self.finds += 1
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def union(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        if self.size[a] < self.size[b]:
            a, b = b, a
        self.up[b] = a
        self.size[a] += self.size[b]
        self.unions += 1
        if self.low[b] < self.low[a]:
            self.low[a] = self.low[b]
            self.pivot_updates += 1
        return True

    def same(self, a: int, b: int) -> bool:
        return self.find(a) == self.find(b)

    def pivot(self, x: int) -> int:
        return self.low[self.find(x)]


def spanning_forest(a: np.ndarray, b: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Positions of the edges of a maximum spanning forest, heaviest first.

    Whole-array rounds: every component takes its heaviest edge out (ties by place), components that share one unite, and
    edges inside a component leave; the number of components at least halves in each round.
    """
    order = np.argsort(-w, kind="stable")
    ids, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = flat[: len(a)][order], flat[len(a) :][order]
    place, kept = np.flatnonzero(x != y), np.zeros(len(order), dtype=bool)
    x, y = x[place], y[place]
    while len(x):
        # edges are in order, so the last write of a component, from the end, is its heaviest
        lead, other, every = np.full(len(ids), len(x)), np.full(len(ids), len(x)), np.arange(len(x))
        lead[x[::-1]] = every[::-1]
        other[y[::-1]] = every[::-1]
        lead = np.minimum(lead, other)
        mine = np.flatnonzero(lead < len(x))
        edge = lead[mine]
        kept[place[edge]] = True
        up = np.arange(len(ids))
        up[mine] = x[edge] + y[edge] - mine
        two = mine[(up[up[mine]] == mine) & (mine < up[mine])]  # both ends took the same edge: the smaller is the root
        up[two] = two
        while (up != up[up]).any():
            up = up[up]
        x, y = up[x], up[y]
        out = x != y
        x, y, place = x[out], y[out], place[out]
    return order[kept]


def components(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(ids, the smallest id of each one's component), by the same rounds."""
    ids, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = flat[: len(a)], flat[len(a) :]
    label = np.arange(len(ids))
    while True:
        low = np.minimum(label[x], label[y])
        new = label.copy()
        np.minimum.at(new, label[x], low)
        np.minimum.at(new, label[y], low)
        while (new != new[new]).any():
            new = new[new]
        if (new == label).all():
            return ids, ids[label]
        label = new[label]


def core_forest(ids: np.ndarray, c: np.ndarray, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, PivotUnionFind]:
    """(pivot of each vertex's node, parent pivot of each vertex that is a pivot or -1, the union-find), all by position.

    ids and c in rank order; a and b are positions of edge ends.  Shells are taken from the densest down: the pivots of
    denser components that meet the shell are noted, the shell's edges are united, every shell vertex asks for its new
    pivot, and every noted pivot's new pivot is its parent.
    """
    n = len(ids)
    sets = PivotUnionFind(n)
    own, parent = np.arange(n), np.full(n, -1)
    w = c[np.minimum(a, b)] if len(a) else np.zeros(0, c.dtype)  # the lower-ranked end has the smaller coreness
    by_level = np.argsort(-w, kind="stable")
    x, y, level = a[by_level].tolist(), b[by_level].tolist(), w[by_level]
    start = np.searchsorted(c, np.unique(c)[::-1], side="left")
    stop = np.searchsorted(c, np.unique(c)[::-1], side="right")
    for k, lo, hi in zip(np.unique(c)[::-1].tolist(), start.tolist(), stop.tolist(), strict=True):
        first, last = np.searchsorted(-level, -k, side="left"), np.searchsorted(-level, -k, side="right")
        noted = set()
        for i in range(first, last):
            for end in (x[i], y[i]):
                if end >= hi:
                    noted.add(sets.pivot(end))
        for i in range(first, last):
            sets.union(x[i], y[i])
        for v in range(lo, hi):
            own[v] = sets.pivot(v)
        for p in noted:
            parent[p] = sets.pivot(p)
    return own, parent, sets

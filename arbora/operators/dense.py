"""Mutual rounds on whole components: all distances between the items of a component are one array.

A component of the candidates' graph holds whole clusters, so it is merged to its end in one task and
its edges are never written.  Sums of distances, with `delta` for pairs that are not near, are whole
numbers below 2**53, so the result is that of the rounds over edges.
"""

from __future__ import annotations

import numpy as np

#: Numbers of one array that components of about a size share, and those that are looked through in one go.
SHARED, ROW_NUMBERS = 1 << 20, 1 << 21


class Dense:
    """Components side by side: (component, item, item), items in the order of their labels."""

    def __init__(self, groups: int, m: int, kind: str, delta: int):
        self.kind, self.m = kind, m
        self.total = np.full((groups, m, m), float(delta))
        self.size = np.ones((groups, m), np.int64)
        self.root = np.tile(np.arange(m), (groups, 1))

    def put(self, g: np.ndarray, i: np.ndarray, j: np.ndarray, d: np.ndarray) -> None:
        self.total[g, i, j] = d
        self.total[g, j, i] = d

    def run(self, count: np.ndarray, theta: int) -> np.ndarray:
        """(component, item): the last item of each one's cluster; component g has count[g] items."""
        own = np.arange(self.m)
        blank = own >= count[:, None]
        self.total[np.broadcast_to(blank[:, :, None], self.total.shape)] = np.inf
        self.total[np.broadcast_to(blank[:, None, :], self.total.shape)] = np.inf
        self.total[:, own, own] = np.inf
        near, dist = np.zeros_like(self.root), np.full(self.root.shape, np.inf)
        p, i = np.nonzero(~blank)
        while len(p):
            step = max(1, ROW_NUMBERS // self.m)
            for at in range(0, len(p), step):
                q, r = p[at : at + step], i[at : at + step]
                d = self.total[q, r]
                if self.kind == "average":
                    d = d / (self.size[q, r][:, None] * self.size[q])
                u = d.argmin(1)  # the first of equal ones has the lighter weight
                near[q, r], dist[q, r] = u, d[np.arange(len(u)), u]
            a = np.take_along_axis(near, near, 1) == own
            p, i = np.nonzero(a & (own < near) & (dist <= theta))
            if not len(p):
                break
            b = near[p, i]
            self._merge(p, i, b)
            moved = np.zeros(self.root.shape, bool)
            moved[p, i] = moved[p, b] = True
            dist[p, i] = np.inf
            near[p, i] = i
            alive = np.isfinite(dist)
            p, i = np.nonzero(alive & (moved | np.take_along_axis(moved, near, 1)))
        return self.root

    def _merge(self, p: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
        join = {"average": np.add, "maximum": np.maximum, "minimum": np.minimum}[self.kind]
        # rows first, then columns: the distance of two new clusters gets all four parts
        self.total[p, b] = join(self.total[p, b], self.total[p, a])
        self.total[p, :, b] = join(self.total[p, :, b], self.total[p, :, a])
        self.total[p, b, b] = np.inf
        self.total[p, a] = np.inf
        self.total[p, :, a] = np.inf
        self.size[p, b] += self.size[p, a]
        to = np.tile(np.arange(self.m), (len(self.root), 1))
        to[p, a] = b
        self.root = np.take_along_axis(to, self.root, 1)


def blocks_of(count: np.ndarray):
    """Numbers of components of about one size, together."""
    order = np.argsort(count, kind="stable")
    low = 0
    while low < len(order):
        high, least = low + 1, int(count[order[low]])
        while high < len(order) and count[order[high]] <= max(8, least + least // 3) and (high + 1 - low) * int(count[order[high]]) ** 2 <= SHARED:
            high += 1
        yield order[low:high]
        low = high

"""Merging inside one partition on distance intervals.

A partition is a set of member clusters, each with a list of its lightest edges and a bound for all
others (`far`).  The distance of two clusters is held as an interval [lower, upper]; it starts as a
point and widens when one side of a merge does not list a neighbour.  Two members merge when each
is certain to be the other's nearest, whatever the unseen distances are, and the upper end of their
interval is not above the threshold.

Pairs of members are dense arrays in the order of their labels, so the first of several least
values is the one with the smaller label, as the order of weights wants; neighbours outside the
partition are sorted arrays.  Partitions of about the same size share one block of arrays, so many
small ones cost few calls.  All pairs that are certain at a time merge in one step: a merge that
is certain stays so whatever else merges.  The steps of a partition are about as many as its
longest chain of merges, not as many as its merges.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np

INF = 2**63 - 1
#: Dense arrays take some 60 bytes for each pair of members.
MAX_MEMBERS = 5_000
#: Pairs of members, padding included, that share a block; a larger partition is one alone.
BLOCK_PAIRS = 1 << 19


@dataclass
class Members:
    """Clusters of partitions, in order of part and label, and their lists one after the other."""

    part: np.ndarray
    label: np.ndarray
    size: np.ndarray
    far_dist: np.ndarray  # every edge not listed is heavier than (far_dist, far_label), or equal
    far_label: np.ndarray
    first: np.ndarray  # bounds of each member's list
    other: np.ndarray  # listed labels,
    other_size: np.ndarray  # their sizes,
    value: np.ndarray  # and distances: sums of item distances (average), or item distances

    def blocks(self) -> Iterator[tuple[np.ndarray, int]]:
        """Rows of partitions of about one size, and how many members the largest has."""
        start = np.flatnonzero(np.append(True, self.part[1:] != self.part[:-1]))
        count = np.diff(np.append(start, len(self.part)))
        order = np.argsort(count, kind="stable")
        low = 0
        while low < len(order):
            high, least = low + 1, int(count[order[low]])
            while high < len(order) and count[order[high]] <= max(8, least + least // 3) and (high + 1 - low) * int(count[order[high]]) ** 2 <= BLOCK_PAIRS:
                high += 1
            own = np.sort(order[low:high])
            n = count[own]
            rows = np.repeat(start[own] - (np.cumsum(n) - n), n) + np.arange(n.sum())
            yield rows, int(n.max())
            low = high


class Block:
    """Partitions merged side by side; arrays are (partition, member) or (partition, member, member)."""

    def __init__(self, members: Members, rows: np.ndarray, m: int, kind: str, delta: int):
        if m > MAX_MEMBERS:
            raise ValueError(f"a partition has {m} members; at most {MAX_MEMBERS} are merged in one task")
        self.kind, self.delta, self.m = kind, delta, m
        _, p = np.unique(members.part[rows], return_inverse=True)
        n = np.bincount(p)
        i = np.arange(len(rows)) - np.repeat(np.cumsum(n) - n, n)
        shape = (len(n), m)
        self.rows = np.full(shape, -1)
        self.rows[p, i] = rows
        fill = lambda x, blank: _placed(shape, p, i, x[rows], blank)
        self.label, self.size = fill(members.label, INF), fill(members.size, 1)
        self.far, self.far_label = fill(members.far_dist.astype(float), 0.0), fill(members.far_label, -INF)
        self.root = np.tile(np.arange(m), (len(n), 1))
        # each entry of the lists: its member, and its place among the members if it is one
        count = np.diff(members.first)[rows]
        entry = np.repeat(members.first[rows] - (np.cumsum(count) - count), count) + np.arange(count.sum())
        other, value, row = members.other[entry], members.value[entry], np.repeat(np.arange(len(rows)), count)
        known = np.unique(members.label[rows])
        key = p * len(known) + np.searchsorted(known, members.label[rows])
        code = np.minimum(np.searchsorted(known, other), len(known) - 1)
        wanted = p[row] * len(known) + code
        at = np.minimum(np.searchsorted(key, wanted), len(key) - 1)
        inside = (known[code] == other) & (key[at] == wanted)
        self.known = np.zeros((*shape, m), bool)
        self.low, self.high = np.zeros((*shape, m), np.int64), np.zeros((*shape, m), np.int64)
        q, x, y, v = p[row[inside]], i[row[inside]], i[at[inside]], value[inside]
        for a, b in ((x, y), (y, x)):  # known from one list, of use to both
            self.known[q, a, b] = True
            self.low[q, a, b] = self.high[q, a, b] = v
        outer = other[~inside]
        self.out_label, col = np.unique(outer, return_inverse=True)
        self.out_size = np.zeros(len(self.out_label), np.int64)
        self.out_size[col] = members.other_size[entry][~inside]
        self.width = max(1, len(self.out_label))
        # (partition, member) and column of each outer entry, in this order
        self.key, one = np.unique((p * m + i)[row[~inside]] * self.width + col, return_index=True)
        self.out_low = value[~inside][one]
        self.out_high = self.out_low.copy()

    def _missing(self, far: np.ndarray, size: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Interval of clusters (their far bounds and sizes) to ones of size n that they do not list."""
        low = np.floor(far).astype(np.int64)
        if self.kind == "average":
            pairs = size * n
            return low * pairs, self.delta * pairs
        return low + np.zeros_like(n), self.delta + np.zeros_like(low + n)

    def _joined(self, x, y):
        if self.kind == "average":
            return x + y
        return np.maximum(x, y) if self.kind == "maximum" else np.minimum(x, y)

    def _outer_best(self) -> tuple[np.ndarray, np.ndarray]:
        """Least distance to a neighbour outside, and its label, by member."""
        dist, label = np.full(self.label.size, np.inf), np.full(self.label.size, INF)
        if len(self.key):
            row, col = self.key // self.width, self.key % self.width
            d = self.out_low / (self.size.ravel()[row] * self.out_size[col]) if self.kind == "average" else self.out_low.astype(float)
            start = np.flatnonzero(np.append(True, row[1:] != row[:-1]))
            least = np.minimum.reduceat(d, start)
            dist[row[start]] = least
            at = np.flatnonzero(d == np.repeat(least, np.diff(np.append(start, len(row)))))[::-1]
            label[row[at]] = self.out_label[col[at]]  # the first one is written last
        return dist.reshape(self.label.shape), label.reshape(self.label.shape)

    def certain(self, theta: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Partition and two members of pairs that are sure to be each other's nearest, up to theta."""
        own = np.arange(self.m)
        take = lambda x, at: np.take_along_axis(x, at[..., None], 2)[..., 0]
        near = lambda x, at: np.take_along_axis(x, at, 1)
        d = np.where(self.known, self.low / (self.size[:, :, None] * self.size[:, None, :]) if self.kind == "average" else self.low, np.inf)
        who = d.argmin(axis=2)
        found = np.isfinite(take(d, who))
        top = take(self.high, who) / (self.size * near(self.size, who) if self.kind == "average" else 1)
        np.put_along_axis(d, who[..., None], np.inf, 2)
        after = d.argmin(axis=2)
        second = take(d, after)
        sure = found & (top <= theta) & ((top < second) | (top == second) & (who < after))
        label = near(self.label, who)
        out_dist, out_label = self._outer_best()
        sure &= (top < out_dist) | (top == out_dist) & (label < out_label)
        sure &= (top < self.far) | (top == self.far) & (label <= self.far_label)
        p, a = np.nonzero(sure & near(sure, who) & (near(who, who) == own) & (own < who))
        return p, a, who[p, a]

    def merge(self, p: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
        """Merge the pairs; b has the larger label of each, which the cluster keeps."""
        na, nb, fa, fb = self.size[p, a], self.size[p, b], self.far[p, a], self.far[p, b]
        self._merge_outer(p * self.m + a, p * self.m + b)
        # rows, against the columns as they are
        sizes, fars = self.size[p], self.far[p]
        ka, kb = self.known[p, a], self.known[p, b]
        la, ha = self._missing(fa[:, None], na[:, None], sizes)
        lb, hb = self._missing(fb[:, None], nb[:, None], sizes)
        known = ka | kb
        low = self._joined(np.where(ka, self.low[p, a], la), np.where(kb, self.low[p, b], lb))
        high = self._joined(np.where(ka, self.high[p, a], ha), np.where(kb, self.high[p, b], hb))
        # columns that merge too: each with its mate's
        mates, gone = np.full(self.label.shape, -1), np.zeros(self.label.shape, bool)
        mates[p, b], gone[p, a] = a, True
        joins = mates[p] >= 0
        mate = np.maximum(mates[p], 0)
        of_mate = lambda x: np.take_along_axis(x, mate, 1)
        n = (na + nb)[:, None]
        la, ha = self._missing(of_mate(fars), of_mate(sizes), n)
        lb, hb = self._missing(fars, sizes, n)
        ka = of_mate(known)
        low = np.where(joins, self._joined(np.where(ka, of_mate(low), la), np.where(known, low, lb)), low)
        high = np.where(joins, self._joined(np.where(ka, of_mate(high), ha), np.where(known, high, hb)), high)
        known = (known | joins & ka) & ~gone[p]
        known[np.arange(len(p)), b] = False
        # what only one side knows is filled from either end; the tighter bound counts
        self.low[p, b], self.high[p, b] = low, high
        low = np.where(joins, np.maximum(low, self.low[p, :, b]), low)
        high = np.where(joins, np.minimum(high, self.high[p, :, b]), high)
        for array, new in ((self.low, low), (self.high, high), (self.known, known)):
            array[p, b] = new
            array[p, :, b] = new
        self.known[p, a] = False
        self.known[p, :, a] = False
        la, lb = self.far_label[p, a], self.far_label[p, b]
        whole = (la == INF) & (fa >= self.delta) & (lb == INF) & (fb >= self.delta)
        fa, fb = np.floor(fa).astype(np.int64), np.floor(fb).astype(np.int64)
        bound = (fa * na + fb * nb) // (na + nb) if self.kind == "average" else self._joined(fa, fb)
        # if nothing was left out on either side, an unlisted pair is an absent one, at delta
        self.far[p, b] = np.where(whole, float(self.delta), bound.astype(float))
        self.far_label[p, b] = np.where(whole, INF, -INF)
        self.size[p, b] = na + nb
        to = np.tile(np.arange(self.m), (len(self.label), 1))
        to[p, a] = b
        self.root = np.take_along_axis(to, self.root, 1)

    def _merge_outer(self, a: np.ndarray, b: np.ndarray) -> None:
        if not len(self.key):
            return
        mate, to = np.full(self.label.size, -1), np.arange(self.label.size)
        mate[a], mate[b], to[a] = b, a, b
        row, col = self.key // self.width, self.key % self.width
        key = to[row] * self.width + col
        order = np.argsort(key, kind="stable")
        key, row, col, low, high = key[order], row[order], col[order], self.out_low[order], self.out_high[order]
        new = np.append(True, key[1:] != key[:-1])
        start = np.flatnonzero(new)
        twice = np.append(~new[1:], False)[start]  # the next entry is of the same pair
        after = np.minimum(start + 1, len(key) - 1)
        other = mate[row[start]]
        alone = ~twice & (other >= 0)
        more_low, more_high = low[after], high[after]
        y = other[alone]
        more_low[alone], more_high[alone] = self._missing(self.far.ravel()[y], self.size.ravel()[y], self.out_size[col[start][alone]])
        join = twice | alone
        self.out_low = np.where(join, self._joined(low[start], more_low), low[start])
        self.out_high = np.where(join, self._joined(high[start], more_high), high[start])
        self.key = key[start]

    def run(self, theta: int) -> None:
        while True:
            p, a, b = self.certain(theta)
            if not len(p):
                return
            self.merge(p, a, b)

    def merged(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Rows of members that took part in a merge, and their clusters' labels and sizes."""
        parts = np.zeros(self.label.shape, np.int64)
        np.add.at(parts, (np.arange(len(self.label))[:, None], self.root), 1)
        near = lambda x: np.take_along_axis(x, self.root, 1)
        pick = (near(parts) > 1) & (self.rows >= 0)
        return self.rows[pick], near(self.label)[pick], near(self.size)[pick]


def _placed(shape: tuple[int, int], p: np.ndarray, i: np.ndarray, values: np.ndarray, blank) -> np.ndarray:
    out = np.full(shape, blank, values.dtype)
    out[p, i] = values
    return out


def merge_partitions(members: Members, theta: int, kind: str, delta: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Parts and labels of members that took part in a merge, and their clusters' labels and sizes."""
    found = [(np.zeros(0, np.int64),) * 3]
    for rows, m in members.blocks():
        block = Block(members, rows, m, kind, delta)
        block.run(theta)
        found.append(block.merged())
    rows, label, size = (np.concatenate(x) for x in zip(*found, strict=True))
    return members.part[rows], members.label[rows], label, size

"""Mutual rounds on arrays of edges, for whole components of any number side by side.

A component that merges in rounds of many pairs costs a few passes over its edges; one that grows by
single merges is handed to the sequential method once the passes have cost as much as that would.
"""

from __future__ import annotations

import numpy as np

from .sequential import cluster_rows

#: Passes that cost about as much as the sequential method, and the edges that it may get (600 bytes each there).
PASSES, HEAP = 170, 200_000


def merged(lo, hi, nlo, nhi, dsum, npair, dmin, dmax, theta: int, kind: str, delta: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """member, label, size of all clusters that merge; the edges are those of whole components."""
    ids = np.unique(np.concatenate([lo, hi]))
    n = len(ids)
    a, b = np.searchsorted(ids, lo), np.searchsorted(ids, hi)
    size = np.zeros(n, np.int64)
    size[a], size[b] = nlo, nhi
    root = np.arange(n)
    order = np.argsort(a * n + b, kind="stable")
    a, b = a[order], b[order]
    state = [x[order] for x in (dsum, npair, dmin, dmax)]
    passes = 0
    while len(a):
        if passes >= PASSES and len(a) <= HEAP:
            for x, y, *_ in cluster_rows(list(zip(*(z.tolist() for z in (a, b, size[a], size[b], *state)), strict=True)), theta, kind, delta):
                size[y] += size[x]
                size[x] = -y - 1  # where it went
            up = np.where(size < 0, -size - 1, np.arange(n))
            while (up[up] != up).any():
                up = up[up]
            root = up[root]
            break
        passes += 1
        total, met, least, most = state
        many = size[a] * size[b]
        dist = (total + (many - met) * delta) / many if kind == "average" else (least if kind == "minimum" else np.where(met == many, most, delta)).astype(float)
        best = np.full(n, np.inf)
        np.minimum.at(best, a, dist)
        np.minimum.at(best, b, dist)
        # a cluster without an edge up to theta never merges, nor does it change what others do
        live = np.flatnonzero((best[a] <= theta) & (best[b] <= theta))
        a, b, dist, state = a[live], b[live], dist[live], [x[live] for x in state]
        # of equal distances the first edge is the lighter one
        own = np.arange(len(a))
        first = np.full(n, len(a))
        for end in (a, b):
            light = np.flatnonzero(dist == best[end])
            np.minimum.at(first, end[light], light)
        pair = np.flatnonzero((first[a] == own) & (first[b] == own))
        if not len(pair):
            break
        to = np.arange(n)
        to[a[pair]] = b[pair]
        size[b[pair]] += size[a[pair]]
        root = to[root]
        x, y = to[a], to[b]
        x, y = np.minimum(x, y), np.maximum(x, y)
        apart = x != y
        key, state = (x * n + y)[apart], [z[apart] for z in state]
        order = np.argsort(key, kind="stable")
        key = key[order]
        start = np.flatnonzero(np.append(True, key[1:] != key[:-1])[: len(key)])
        a, b = key[start] // n, key[start] % n
        if len(start):
            state = [f.reduceat(z[order], start) for f, z in zip((np.add, np.add, np.minimum, np.maximum), state, strict=True)]
    changed = np.zeros(n, bool)
    changed[root[root != np.arange(n)]] = True
    member = np.flatnonzero(changed[root])
    return ids[member], ids[root[member]], size[root[member]]

"""Hub rounds on plain dictionaries against the sequential method, over many small graphs with ties."""

import itertools
import random

import time

import numpy as np

from arbora.operators.local_merge import INF, Members, merge_partitions
from arbora.operators.sequential import cluster_rows


def weight(e, size, a, b, kind, delta):
    s = e[min(a, b), max(a, b)]
    n = size[a] * size[b]
    d = (s[0] + (n - s[1]) * delta) / n if kind == "average" else float(s[2]) if kind == "minimum" else float(s[3] if s[1] == n else delta)
    return d, min(a, b), max(a, b)


def sequential(pairs, theta, kind, delta, items):
    m = {i: i for i in items}
    for a, b, _, label, _ in cluster_rows([(a, b, 1, 1, d, 1, d, d) for (a, b), d in pairs.items()], theta, kind, delta):
        m = {i: label if x in (a, b) else x for i, x in m.items()}
    return m


def hub_rounds(pairs, theta, kind, delta, items, k_n, k_l):
    e = {k: (d, 1, d, d) for k, d in pairs.items()}
    size, m, rounds = {i: 1 for i in items}, {i: i for i in items}, 0
    while True:
        near = {}
        for a, b in e:
            w = weight(e, size, a, b, kind, delta)
            near.setdefault(a, []).append((w, b))
            near.setdefault(b, []).append((w, a))
        for v in near:
            near[v].sort()
        hubs = [v for v, n in near.items() if n[0][0][1] == v and near[n[0][1]][0][1] == v and n[0][0][0] <= theta]
        if not hubs:
            assert not any(weight(e, size, a, b, kind, delta)[0] <= theta for a, b in e)
            return m, rounds
        rounds += 1
        best, outputs = {}, {}
        members = []
        for part, h in enumerate(hubs):
            for v in sorted([h] + [x for w, x in near[h][: min(k_n, k_l)] if w[0] <= theta]):
                listed = near[v][:k_l]
                far = (listed[-1][0][0], listed[-1][1]) if len(near[v]) > k_l else (float(delta), INF)
                nbrs = []
                for _, x in listed:
                    s = e[min(v, x), max(v, x)]
                    missing = size[v] * size[x] - s[1]
                    value = s[0] + missing * delta if kind == "average" else s[2] if kind == "minimum" else delta if missing else s[3]
                    nbrs.append((x, size[x], value))
                members.append((part, v, size[v], nbrs, far))
        for part, a, label, n in zip(*(x.tolist() for x in merge_partitions(arrays(members), theta, kind, delta)), strict=True):
            outputs.setdefault((part, n, label), set()).add(a)
            best[a] = max(best.get(a, (0, 0)), (n, label))
        sets = list(outputs.values())
        assert best and all(x <= y or y <= x or not x & y for x in sets for y in sets)  # outputs nest
        to = {a: label for a, (_, label) in best.items()}
        m = {i: to.get(x, x) for i, x in m.items()}
        new = {}
        for (a, b), s in e.items():
            a, b = to.get(a, a), to.get(b, b)
            if a != b:
                k, t = (min(a, b), max(a, b)), new.get((min(a, b), max(a, b)))
                new[k] = s if t is None else (s[0] + t[0], s[1] + t[1], min(s[2], t[2]), max(s[3], t[3]))
        e, size = new, {}
        for x in m.values():
            size[x] = size.get(x, 0) + 1


def arrays(members):
    flat = [x for *_, nbrs, _ in members for x in nbrs]
    column = lambda i: np.array([x[i] for x in flat], np.int64)
    first = np.concatenate(([0], np.cumsum([len(nbrs) for *_, nbrs, _ in members])))
    own = lambda i: np.array([m[i] for m in members])
    return Members(own(0), own(1), own(2), np.array([m[4][0] for m in members]), np.array([m[4][1] for m in members]), first, column(0), column(1), column(2))


def groups(m):
    out = {}
    for i, x in m.items():
        out.setdefault(x, set()).add(i)
    return sorted(map(sorted, out.values()))


def test_far_bound_is_needed():
    pairs = {(0, 1): 10000, (0, 2): 100000, (1, 2): 900000, (0, 3): 110000, (1, 3): 50000}
    assert groups(hub_rounds(pairs, 600_000, "average", 10**6, range(4), 2, 1)[0]) == [[0, 1, 3], [2]]


def test_absent_pairs_count():
    pairs = {(0, 1): 10000, (0, 2): 100000, (0, 3): 300000, (1, 3): 300000, (2, 3): 950000}
    assert groups(hub_rounds(pairs, 400_000, "average", 10**6, range(4), 50, 50)[0]) == [[0, 1, 3], [2]]


def test_clique_and_star():
    clique = {p: 50 for p in itertools.combinations(range(5), 2)}
    for k, rounds in ((1, 4), (50, 1)):
        m, n = hub_rounds(clique, 60, "average", 100, range(5), k, k)
        assert len(groups(m)) == 1 and n == rounds
    star = {(0, i): 50 for i in range(1, 5)}
    assert groups(hub_rounds(star, 60, "average", 100, range(5), 50, 50)[0]) == [[0, 1], [2], [3], [4]]


def test_random_graphs():
    for seed in range(2500):
        r = random.Random(seed)
        items, delta, step, p = range(r.randint(4, 12)), 1000, r.choice([1, 50, 200]), r.choice([0.3, 0.6, 1])
        pairs = {q: max(1, r.randint(1, 1000) // step * step) for q in itertools.combinations(items, 2) if r.random() < p}
        kind, theta = r.choice(["average", "average", "maximum", "minimum"]), r.choice([200, 500, 800])
        k_n, k_l = r.choice([(1, 1), (2, 1), (4, 2), (3, 3), (6, 2), (50, 50)])
        assert sequential(pairs, theta, kind, delta, items) == hub_rounds(pairs, theta, kind, delta, items, k_n, k_l)[0], seed


def test_full_partition_is_fast():
    r = np.random.default_rng(1)
    n = 501
    x = np.sort(r.integers(0, 10**6, n))
    d = np.abs(x[:, None] - x[None, :]) + 1
    other = np.array([[j for j in range(n) if j != i] for i in range(n)])
    members = Members(np.zeros(n, np.int64), np.arange(n), np.ones(n, np.int64), np.full(n, 10.0**7), np.full(n, INF), np.arange(n + 1) * (n - 1), other.ravel(), np.ones(n * (n - 1), np.int64), d[np.arange(n)[:, None], other].ravel())
    began = time.perf_counter()
    _, merged, label, _ = merge_partitions(members, 10**6, "average", 10**7)
    assert len(merged) == n and len(set(label.tolist())) == 1
    assert time.perf_counter() - began < 1.0

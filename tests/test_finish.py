"""Components that are merged to their end in one round, graphs too large for one group, and random partitions of bounded size."""

import random

import pytest
from pyspark.sql import functions as F

from arbora.operators import graph as G
from arbora.operators import partition as P
from arbora.operators import sequential as S
from arbora.plans import rounds as R
from arbora.sources.storage import materialise


def labels(df):
    return sorted(tuple(r) for r in df.select("item", "label").collect())


@pytest.fixture(scope="module")
def graph(spark):
    """Two dense groups of 9 that grow by single merges, and some smaller ones."""
    r = random.Random(3)
    pairs = [(a + base, b + base, 1000 * b + r.randint(0, 9)) for base, n in ((0, 9), (100, 9), (200, 6), (300, 3)) for b in range(n) for a in range(b)]
    edges = materialise(G.item_edges(spark.createDataFrame(pairs, "lo long, hi long, d long")))
    items = materialise(edges.select(F.explode(F.array("lo", "hi")).alias("item")).distinct())
    return edges, items, 60_000, G.Linkage.average(1_000_000)


def test_a_chain_is_finished_in_one_round(graph):
    edges, items, theta, k = graph
    want = labels(S.membership_of(materialise(S.dendrogram(edges, theta, k)), items))
    quick = R.cluster_hub_rounds(edges, items, theta, k, k_n=2, k_l=2, max_rounds=2, finish=10_000, slow=3)
    assert labels(quick.membership) == want


def test_sequential_and_presplit_above_one_group(graph):
    edges, items, theta, k = graph
    want = labels(S.membership_of(materialise(S.dendrogram(edges, theta, k)), items))
    assert labels(S.cluster_sequential(edges, items, theta, k, most=20)) == want
    assert labels(R.cluster_hub_rounds(edges, items, theta, k, k_n=4, k_l=4, presplit=True, finish=20).membership) == want


def test_random_partitions_stay_small(graph, monkeypatch):
    edges, items, theta, k = graph
    seen = []
    deal = P.random_partitions
    monkeypatch.setattr(R, "RANDOM_MEMBERS", 2)
    monkeypatch.setattr(P, "random_partitions", lambda *a, **b: seen.append(a[3]) or deal(*a, **b))
    R.cluster_hub_rounds(edges, items, theta, k, kind="random", max_rounds=1)
    assert seen == [14]  # 27 clusters

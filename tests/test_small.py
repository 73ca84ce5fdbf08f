"""Small sets: pairs by shared subsets, clusters without pairs, and rounds on arrays of edges."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from arbora.operators import sparse
from arbora.operators.graph import Linkage, item_edges
from arbora.operators.sequential import cluster_rows
from arbora.plans import near_clusters, rounds
from arbora.plans.near_clusters import cluster_near
from arbora.sources import near, small
from arbora.sources import similarity as sim
from arbora.sources.storage import materialise


@pytest.fixture(scope="module")
def records(spark):
    r = random.Random(5)
    words = [[f"{i}{r.randint(0, 3)}" for i in range(r.choice((1, 2, 4, 5, 8)))] for _ in range(150)]
    return materialise(spark.createDataFrame(list(enumerate(words)), "item long, tokens array<string>"))


@pytest.mark.parametrize("limit", [0, 200_000, 400_000, 700_000])
def test_pairs_of_small_sets(records, limit, monkeypatch):
    monkeypatch.setattr(small, "AT_ONCE", 50)
    monkeypatch.setattr(small, "FILES", 20)
    rows = lambda df: sorted(tuple(x) for x in df.collect())
    want = rows(sim.jaccard_edges_exact(records, limit))
    sets, met = sim.jaccard_candidates(records, limit)
    assert met is None and len(want) > 20  # no set asks for candidates by its common words
    assert rows(small.small_pairs(sets, limit)) == want


def test_clusters_of_small_sets(spark, records, monkeypatch):
    monkeypatch.setattr(near_clusters, "SMALL_SETS", 20)
    monkeypatch.setattr(near, "near_candidates", lambda *a: pytest.fail("candidates"))
    own = records.select("item", F.col("tokens").alias("words"))
    items = own.select(F.explode(F.transform(F.sequence(F.lit(0), F.lit(9)), lambda k: F.col("item") * 10 + k)).alias("item"))
    k = Linkage.average(1_000_000)
    labels = lambda df: sorted(tuple(x) for x in df.select("item", "label").collect())
    edges = materialise(item_edges(sim.copied_edges(own, F.lit(9), 400_000)))
    want = labels(rounds.cluster_mutual_rounds(edges, items, 400_000, k).membership)
    seen = []

    def large(edges, items):
        seen.append(items.count())
        return rounds.cluster_mutual_rounds(edges, items, 400_000, k).membership

    sets, met = sim.copied_candidates(own, F.lit(9), 400_000)
    assert labels(cluster_near(items, sets, met, 400_000, 400_000, k, large)) == want and not seen
    assert labels(cluster_near(items, sets, met, 400_000, 400_000, k, large, members=60)) == want and 0 < seen[0] < 1500


@pytest.mark.parametrize("kind", ["average", "maximum", "minimum"])
@pytest.mark.parametrize("passes", [0, 3, 1000])
def test_rounds_on_arrays_merge_as_the_sequential_method(kind, passes, monkeypatch):
    monkeypatch.setattr(sparse, "PASSES", passes)
    r = random.Random(6)
    many = [(i + base, j + base, 1, 1, d, 1, d, d) for base in (0, 100, 200) for i in range(40) for j in range(i + 1, 40) if r.random() < 0.4 for d in [r.choice((100, 200, 300, 500))]]
    want: dict[int, set[int]] = {}
    for a, b, *_ in cluster_rows(many, 350, kind, 1000):
        want[b] = want.pop(b, {b}) | want.pop(a, {a})
    member, label, size = sparse.merged(*(np.array(x) for x in zip(*r.sample(many, len(many)), strict=True)), 350, kind, 1000)
    got: dict[int, set[int]] = {}
    for m, to in zip(member.tolist(), label.tolist(), strict=True):
        got.setdefault(to, set()).add(m)
    assert got == want and all(len(got[to]) == n for to, n in zip(label.tolist(), size.tolist(), strict=True))

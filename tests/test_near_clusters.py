"""Clusters from candidates are those of the rounds over edges, in one task or with large components left to the rounds."""

import random

import pytest
from pyspark.sql import functions as F

from arbora.operators.dense import Dense
from arbora.operators.graph import Linkage, item_edges
from arbora.operators.sequential import cluster_rows
from arbora.plans import near_clusters, rounds
from arbora.plans.near_clusters import cluster_near
from arbora.sources import similarity as sim
from arbora.sources.storage import materialise


@pytest.mark.parametrize("kind", ["average", "maximum", "minimum"])
def test_dense_merges_as_the_sequential_method(kind):
    import numpy as np

    r = random.Random(4)
    for n in (2, 7, 40):
        many = [{(i, j): r.choice((100, 200, 300, 500)) for i in range(n) for j in range(i + 1, n) if r.random() < 0.6} for _ in range(5)]
        dense = Dense(len(many), n + 2, kind, 1000)
        for g, pairs in enumerate(many):
            i, j = np.array(list(pairs) or [(0, 0)]).T
            dense.put(np.full(len(i), g), i, j, np.array(list(pairs.values()) or [1000]))
        root = dense.run(np.full(len(many), n), 350)
        for g, pairs in enumerate(many):
            want = list(range(n))
            for a, b, *_ in cluster_rows([(i, j, 1, 1, d, 1, d, d) for (i, j), d in pairs.items()], 350, kind, 1000):
                want = [b if x == a else x for x in want]
            assert root[g, :n].tolist() == want


def test_copies_from_candidates(spark, monkeypatch):
    r = random.Random(9)
    bases = [[f"w{r.randint(0, 400)}" for _ in range(r.choice((2, 4, 9, 30, 60)))] for _ in range(25)]
    words = [[w if r.random() < 0.95 else f"y{r.randint(0, 99)}" for w in r.choice(bases)] for _ in range(120)]
    records = materialise(spark.createDataFrame(list(enumerate(words)), "item long, words array<string>"))
    items = records.select(F.explode(F.transform(F.sequence(F.lit(0), F.lit(9)), lambda k: F.col("item") * 10 + k)).alias("item"))
    k = Linkage.average(1_000_000)
    monkeypatch.setattr(near_clusters, "ROWS", 30)
    labels = lambda df: sorted(tuple(x) for x in df.select("item", "label").collect())
    edges = materialise(item_edges(sim.copied_edges(records, F.lit(9), 400_000)))
    want = labels(rounds.cluster_mutual_rounds(edges, items, 400_000, k).membership)
    sets, met = sim.copied_candidates(records, F.lit(9), 400_000)
    seen = []

    def large(edges, items):
        seen.append(items.count())
        return rounds.cluster_mutual_rounds(edges, items, 400_000, k).membership

    assert labels(cluster_near(items, sets, met, 400_000, 400_000, k, large)) == want and not seen
    assert labels(cluster_near(items, sets, met, 400_000, 400_000, k, large, members=30)) == want and 0 < seen[0] < 1200

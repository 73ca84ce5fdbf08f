"""The worked example, closed forms, round bounds, invalid input and determinism on Spark."""

import pytest
from pyspark.sql import functions as F

from arbora.operators import graph as G
from arbora.operators import partition as P
from arbora.operators import sequential as S
from arbora.plans import dag, fixtures, measures
from arbora.plans import rounds as R
from arbora.plans.workloads import WORKLOADS
from arbora.sources.generators import hub_spoke
from arbora.sources.storage import materialise


def clusters(membership):
    out = {}
    for r in membership.collect():
        out.setdefault(r["label"], set()).add(r["item"])
    return {k: sorted(v) for k, v in out.items()}


@pytest.fixture(scope="module")
def six(spark):
    items, edges, theta, linkage = fixtures.six_items(spark)
    return materialise(items), materialise(edges), theta, linkage


def test_example_sequential(six):
    items, edges, theta, k = six
    merges = [(r["left"], r["right"]) for r in S.dendrogram(edges, theta, k).orderBy("step").collect()]
    assert merges == [(1, 3), (2, 3), (4, 5), (5, 6)]
    assert clusters(S.cluster_sequential(edges, items, theta, k)) == {3: [1, 2, 3], 6: [4, 5, 6]}


def test_example_rounds(six):
    items, edges, theta, k = six
    mutual = R.cluster_mutual_rounds(edges, items, theta, k)
    hub = R.cluster_hub_rounds(edges, items, theta, k, k_n=4, k_l=4)
    assert [r["merges"] for r in mutual.rounds] == [2, 2]
    assert [r["merges"] for r in hub.rounds] == [4]
    assert clusters(mutual.membership) == clusters(hub.membership) == {3: [1, 2, 3], 6: [4, 5, 6]}
    assert len(R.cluster_hub_rounds(edges, items, theta, k, k_n=1, k_l=1).rounds) == 2
    assert [r["merges"] for r in R.cluster_one_merge_rounds(edges, items, theta, k).rounds] == [1, 1, 1, 1]


def test_example_partitions(six):
    _, edges, theta, k = six
    nn = {r["v"]: r["u"] for r in G.nearest(edges, k).collect()}
    assert nn == {1: 3, 2: 1, 3: 1, 4: 5, 5: 4, 6: 1}
    assert sorted(r["hub"] for r in G.hubs(G.nearest(edges, k), theta).collect()) == [1, 4]
    assert {r["v"]: r["r"] for r in P.radii(edges, k).collect()} == {1: 500_000, 2: 500_000, 3: 500_000, 4: 600_000, 5: 650_000, 6: 600_000}
    assert {r["hub"]: r["r"] for r in P.hub_radii(edges, k, theta).collect()} == {1: 750_000, 4: 707_000}


def test_example_dag(six, spark):
    items, edges, theta, k = six
    nodes = materialise(dag.nodes(materialise(S.dendrogram(edges, theta, k)), items))
    weight = dag.weight_edges(nodes, edges, k.delta)
    label = {r["node"]: (r["label"], r["size"]) for r in nodes.collect()}
    assert [(label[r["src"]], label[r["dst"]]) for r in weight.collect()] == [((3, 2), (6, 3))]
    arcs = dag.subset_edges(nodes).unionByName(weight)
    assert dag.is_acyclic(nodes, arcs)
    assert dag.lengths(nodes, arcs).agg(F.max("len")).first()[0] == 2
    mutual = R.cluster_mutual_rounds(edges, items, theta, k)
    f = dag.frontier(mutual.membership, mutual.mappings, items)
    assert {r["round"]: r["n"] for r in f.groupBy("round").agg(F.count("*").alias("n")).collect()} == {1: 6, 2: 4, 3: 2}


def test_hub_spoke_closed_form(spark):
    for du, want in ((1, 1), (3, 3)):
        pairs = hub_spoke(spark, 4, du)
        assert pairs.count() == 4 * (du + 1) * du // 2
        edges = materialise(G.item_edges(pairs))
        items = edges.select(F.explode(F.array("lo", "hi")).alias("item")).distinct()
        k = G.Linkage.average(1_000_000)
        mutual = R.cluster_mutual_rounds(edges, items, 80_000, k)
        assert [r["merges"] for r in mutual.rounds] == [4] * want
        assert [r["merges"] for r in R.cluster_hub_rounds(edges, items, 80_000, k).rounds] == [4 * du]


def test_points_rounds_and_bound(spark):
    w = WORKLOADS["points"]
    items, edges = w.load(spark, "/root/testdata/sf0.001")
    items, edges = materialise(items), materialise(edges)
    mutual = R.cluster_mutual_rounds(edges, items, w.theta, w.linkage())
    radius = R.cluster_hub_rounds(edges, items, w.theta, w.linkage(), "radius")
    assert len(mutual.rounds) == 2 and len(radius.rounds) <= 1
    assert measures.same_clustering(mutual.membership, radius.membership).first()["mismatches"] == 0
    q = measures.rand_index(mutual.membership, radius.membership).first()["ari"]
    assert q is None or abs(q - 1) < 1e-12


def test_partition_count_does_not_matter(spark):
    w = WORKLOADS["points"]
    items, edges = w.load(spark, "/root/testdata/sf0.001")
    before, found = spark.conf.get("spark.sql.shuffle.partitions"), []
    try:
        for n in ("1", "7"):
            spark.conf.set("spark.sql.shuffle.partitions", n)
            found.append(clusters(R.cluster_hub_rounds(edges.repartition(int(n)), items, w.theta, w.linkage(), k_n=4, k_l=4).membership))
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    assert found[0] == found[1]


def test_invalid_edges(spark):
    bad = [(1, 1, 5), (2, 1, 5), (1, 2, -1), (1, 2, 2_000_000), (None, 2, 5)]
    for row in bad:
        with pytest.raises(ValueError):
            G.validate(spark.createDataFrame([row], "lo long, hi long, d long"), 1_000_000)
    with pytest.raises(ValueError):
        G.validate(spark.createDataFrame([(1, 2, 5), (1, 2, 6)], "lo long, hi long, d long"), 1_000_000)
    G.validate(spark.createDataFrame([(-5, 2, 5)], "lo long, hi long, d long"), 1_000_000)


def test_trivial_graphs(spark):
    k = G.Linkage.average(1_000_000)
    items = spark.createDataFrame([(1,), (2,), (9,)], "item long")
    for rows, want in (([], {1: [1], 2: [2], 9: [9]}), ([(1, 2, 10)], {2: [1, 2], 9: [9]}), ([(1, 2, 900_000)], {1: [1], 2: [2], 9: [9]})):
        edges = G.item_edges(spark.createDataFrame(rows, "lo long, hi long, d long"))
        assert clusters(R.cluster_hub_rounds(edges, items, 500_000, k).membership) == want
        assert clusters(R.cluster_mutual_rounds(edges, items, 500_000, k).membership) == want


def test_plans(spark):
    w = WORKLOADS["copurchase"]
    _, edges = w.load(spark, "/root/testdata/sf0.001")
    plan = P.capped_partitions(materialise(edges), w.linkage(), w.theta, 8, 8)._jdf.queryExecution().toString()
    assert "WindowGroupLimit" in plan and "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan

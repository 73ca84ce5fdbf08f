"""The dendrogram of mutual rounds, for graphs that no single group takes."""

from arbora.operators import sequential as S
from arbora.operators.partition import radius_partitions
from arbora.plans import theory
from arbora.plans.rounds import dendrogram_of_rounds
from arbora.sources.storage import materialise

SF = "/root/testdata/sf0.001"


def test_rounds_give_the_merges_of_the_sequential_method(spark):
    w = theory.POINTS
    items, edges = theory._loaded(w, spark, SF)
    columns = ["left", "right", "dist", "label", "size"]
    one = materialise(S.dendrogram(edges, w.theta, w.linkage()))
    got = materialise(dendrogram_of_rounds(edges, items, w.theta, w.linkage()))
    assert sorted(map(tuple, got.select(*columns).collect())) == sorted(map(tuple, one.select(*columns).collect())) and one.count() > 20
    steps = {r["step"]: r for r in got.collect()}
    assert len(steps) == got.count()
    # every part of a merge was made before it
    made = {}
    for k in sorted(steps):
        r = steps[k]
        assert made.get(r["left"], 1) + made.get(r["right"], 1) == r["size"]
        made[r["label"]] = r["size"]


def test_dependencies_of_a_graph_too_large_for_one_group(spark, monkeypatch):
    monkeypatch.setattr(S, "COMPONENT_EDGES", 10)
    monkeypatch.setattr(S.dendrogram, "__defaults__", (10, False))
    assert [tuple(r) for r in theory.d_points_acyclic(spark, SF).collect()] == [(0, True)]


def test_radius_partitions_send_no_edges_to_every_task(spark):
    w = theory.POINTS
    _, edges = theory._loaded(w, spark, SF)
    plan = radius_partitions(edges, w.linkage(), w.theta)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "BroadcastHashJoin" not in plan

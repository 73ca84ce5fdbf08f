"""Queries whose rows come from a given table follow that table."""

import uuid

from arbora.plans import catalog
from arbora.plans import rounds as R
from arbora.plans.workloads import WORKLOADS
from arbora.sources import storage
from arbora.sources.storage import materialise


def keys(spark, folder, table, column, values):
    spark.createDataFrame([(v,) for v in values], f"{column} long").write.parquet(f"{folder}/{table}.parquet")
    return str(folder)


def test_spokes_are_around_the_suppliers(spark, tmp_path):
    d = keys(spark, tmp_path, "supplier", "s_suppkey", [5, 900])
    pairs = sorted(tuple(r) for r in catalog.QUERIES["g_spokes1_edges"](spark, d).collect())
    assert pairs == [(5000, 5001, 31_000), (900_000, 900_001, 31_000)]
    assert catalog.QUERIES["g_spokes3_edges"](spark, d).count() == 12
    items, _ = WORKLOADS["spokes9"].build(spark, d)
    assert sorted(r["item"] for r in items.collect()) == [h + i for h in (5000, 900_000) for i in range(10)]


def test_closed_forms_are_the_rounds_of_the_suppliers(spark, tmp_path):
    d = keys(spark, tmp_path, "supplier", "s_suppkey", [5, 900, 7])
    w = WORKLOADS["spokes9"]
    items, edges = w.load(spark, d)
    trace = R.cluster_mutual_rounds(materialise(edges), items, w.theta, w.linkage()).rounds
    want = [tuple(r) for r in catalog.QUERIES["m_hub_spoke_expected"](spark, d).orderBy("round").collect()]
    assert want == [(t["round"], t["clusters_in"], t["edges_in"], t["merges"]) for t in trace] and len(want) == 9


def test_range_is_that_of_the_parts(spark, tmp_path):
    d = keys(spark, tmp_path / "some", "part", "p_partkey", [7, 4, 5])
    assert sorted(r["item"] for r in catalog.QUERIES["rel_range_items"](spark, d).collect()) == [4, 5, 6, 7]
    d = keys(spark, tmp_path / "none", "part", "p_partkey", [])
    assert catalog.QUERIES["rel_range_items"](spark, d).isEmpty()


def test_rounds_keep_the_edges_of_the_last_round_alone(spark, tmp_path, monkeypatch):
    w = WORKLOADS["points"]
    items, edges = w.load(spark, "/root/testdata/sf0.001")
    monkeypatch.setattr(storage, "scratch", lambda _, name: f"{tmp_path}/{name}-{uuid.uuid4().hex}")
    run = R.cluster_hub_rounds(edges, items, w.theta, w.linkage(), k_n=4, k_l=4)
    assert run.rounds
    assert len(list(tmp_path.glob("edges-*"))) == 1 and not list(tmp_path.glob("lists-*"))
    assert run.edges.count() == spark.read.parquet(str(next(tmp_path.glob("edges-*")))).count()

"""Whole texts as records, and checks of the dependency graph that can fail."""

from pyspark.sql import functions as F

from arbora.operators import sequential as S
from arbora.plans import dag, fixtures
from arbora.plans import workloads as W
from arbora.plans.workloads import records
from arbora.sources import similarity as sim
from arbora.sources.storage import materialise


def test_records_are_whole_texts(spark):
    shared = " ".join(f"s{i}" for i in range(60))
    texts = [
        (1, " ".join(f"a{i}" for i in range(20)) + " " + shared),
        (2, " ".join(f"b{i}" for i in range(20)) + " " + shared),  # like 1 after word 20 only
        (3, " ".join(f"a{i}" for i in range(20)) + " " + " ".join(f"t{i}" for i in range(60))),  # like 1 before it only
        (4, "one two"),
        (5, "One, two!"),
        (6, ""),
        (7, None),
    ]
    r = records(spark.createDataFrame(texts, "id long, text string"), F.col("id"))
    assert sorted(x["item"] for x in r.collect()) == [1, 2, 3, 4]
    pairs = sim.jaccard_edges(r.select("item", F.col("words").alias("tokens")), 400_000).collect()
    assert [tuple(p) for p in pairs] == [(1, 2, 400_000)]


def test_long_sets(spark):
    a = [f"w{i}" for i in range(3000)]
    t = spark.createDataFrame([(1, a), (2, a[:2900] + ["x"] * 5)], "item long, tokens array<string>")
    assert [tuple(p) for p in sim.jaccard_edges(t, 400_000).collect()] == [(1, 2, 1_000_000 * (3001 - 2900) // 3001)]


def test_path_check_sees_a_missing_merge(spark):
    items, edges, theta, k = fixtures.six_items(spark)
    items, edges = materialise(items), materialise(edges)
    merges = materialise(S.dendrogram(edges, theta, k))
    assert dag.path_violations(materialise(dag.nodes(merges, items)), edges, k.delta).isEmpty()
    # without the merge of 1 and 3 item 1 is nearer to 6 than {4, 5} and never leaves
    without = materialise(dag.nodes(materialise(merges.where("label <> 3")), items))
    assert [r["node"] for r in dag.path_violations(without, edges, k.delta).collect()] == [1]


def test_both_texts_of_near_pairs_agree(duck):
    head = "with " + W.RECORDS_SQL.format(source=W.SOURCES["documents"][1]) + W.COPIES_SQL.format(last=10)
    plain, prefix = (duck.sql(head + x.format(limit=400_000) + " select lo, hi, d from pairs order by all").fetchall() for x in (W.JACCARD_SQL, W.PREFIX_SQL))
    assert plain == prefix and plain

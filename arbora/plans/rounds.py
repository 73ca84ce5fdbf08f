"""Round loops: mutual rounds, hub rounds, and one merge a round.

A round is one plan from the edge table of the round before; its mapping and its new edges are
written to shared storage, so lineage stays short and executors may be lost.  Per round the driver
sees a handful of counts.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from ..operators import graph as G
from ..operators import partition as P
from ..operators.sequential import COMPONENT_EDGES, DENDROGRAM, merged_components
from ..sources.storage import forget, kept, materialise, sweep

TRACE = "round int, clusters_in long, edges_in long, hubs long, merges long, part_rows long, shuffle_rows long, shuffle_bytes long, secs double"
EDGE_BYTES = 72
#: Rounds whose mappings are applied to the items in one go.
RELABEL = 8
#: With `finish`: a round is slow when it merges less than this part of its clusters; rounds between two looks for small components.
SLOW, WAIT = 50, 8
#: Clusters dealt to a random partition; arrays of all their pairs take some 130 MB.
RANDOM_MEMBERS = 1_500


@dataclass
class Clustering:
    membership: DataFrame
    edges: DataFrame
    rounds: list[dict] = field(default_factory=list)
    mappings: list[DataFrame] = field(default_factory=list)

    def trace(self, spark: SparkSession) -> DataFrame:
        names = [x.split()[0] for x in TRACE.split(", ")]
        return spark.createDataFrame([tuple(r[n] for n in names) for r in self.rounds], TRACE)


def _relabelled(membership: DataFrame, mappings: list[DataFrame]) -> DataFrame:
    for mapping in mappings:
        membership = G.relabel(membership, mapping)
    return materialise(membership, "membership")


def _counted(mapping: DataFrame) -> tuple[DataFrame, dict]:
    """The mapping as written, its rows (n) and clusters (k)."""
    seen = Observation()
    mapping = materialise(mapping.observe(seen, F.count("*").alias("n"), F.count_if(F.col("member") == F.col("label")).alias("k")), "mapping")
    return mapping, seen.get


def _loop(edges: DataFrame, items: DataFrame, theta: int, linkage: G.Linkage, step, max_rounds: int, prune: bool, finish: int = 0, slow: int = SLOW) -> Clustering:
    """Rounds until a step merges nothing.

    With `finish`, components of at most so many edges are merged to their end in one round by the
    sequential method once a round was slow (before the first one if slow is 0): long chains of single
    merges need no round each.  Components never meet, so the clusters are the same.

    Only the edges of the last round stay on disk.  Counts of a round come with the write of its mapping and from one pass over its edges; items
    get their labels at the end, RELABEL rounds at a time, so no round moves all items.
    """
    live = edges.where(F.col("lo").isNotNull())
    if prune:
        live = G.prune_dead(live, linkage, theta)
    spark = edges.sparkSession
    live, path = kept(live, "edges")
    sweep(spark)
    membership = items.select("item", F.col("item").alias("label"))
    out = Clustering(membership, live)
    waiting: list[DataFrame] = []
    look = finish and not slow
    looked = -WAIT
    while len(out.rounds) < max_rounds:
        began = time.perf_counter()
        counts = {"n": 0}
        if look and len(out.rounds) >= looked + WAIT:
            looked = len(out.rounds)
            mapping, counts = _counted(merged_components(live, theta, linkage, finish))
            facts = {}
        if not counts["n"]:
            mapping, facts = step(live)
            mapping, counts = _counted(mapping)
            for held in facts.get("held", ()):
                forget(spark, held)
        if not counts["n"]:
            if G.has_work(live, linkage, theta):
                raise RuntimeError("a round merged nothing although an edge is not above the threshold")
            break
        ends = live.select(F.explode(F.array("lo", "hi")).alias("v")).groupBy("v").count()
        sums = ends.agg(F.count("*").alias("clusters"), F.sum("count").alias("ends")).first()
        new = G.update_graph(live, mapping)
        if prune:
            new = G.prune_dead(new, linkage, theta)
        # the edges of the round before are read no more
        (live, path), old = kept(new, "edges"), path
        new = ends = None
        forget(spark, old)
        waiting.append(mapping)
        if len(waiting) == RELABEL:
            membership, waiting = _relabelled(membership, waiting), []
        edges_in, clusters_in = sums["ends"] // 2, sums["clusters"]
        look = finish and (not slow or (counts["n"] - counts["k"]) * slow < clusters_in)
        moved = 2 * edges_in + clusters_in + edges_in + facts.get("entries", 0)
        out.rounds.append({"round": len(out.rounds) + 1, "clusters_in": clusters_in, "edges_in": edges_in, "hubs": facts.get("hubs", counts["k"]), "merges": counts["n"] - counts["k"], "part_rows": facts.get("rows", 0), "shuffle_rows": moved, "shuffle_bytes": moved * EDGE_BYTES, "secs": time.perf_counter() - began})
        out.mappings.append(mapping)
        out.edges = live
    out.membership = _relabelled(membership, waiting) if waiting else membership
    return out


def cluster_mutual_rounds(edges: DataFrame, items: DataFrame, theta: int, linkage: G.Linkage, max_rounds: int = 10_000, prune: bool = False, finish: int = 0, slow: int = SLOW) -> Clustering:
    """Each round merges every pair of mutual nearest neighbours."""

    def step(live: DataFrame):
        pairs = G.mutual_pairs(G.nearest(live, linkage), theta)
        return G.pair_mapping(pairs, live), {}

    return _loop(edges, items, theta, linkage, step, max_rounds, prune, finish, slow)


def dendrogram_of_rounds(edges: DataFrame, items: DataFrame, theta: int, linkage: G.Linkage, max_rounds: int = 10_000) -> DataFrame:
    """step, left, right, dist, label, size of all mutual rounds, for graphs of any size.

    The merges are those of the sequential method.  Steps are not gapless: they rise from round to
    round, and within a round with the label, so every merge comes after those of its parts.
    """
    pairs: list[DataFrame] = []

    def step(live: DataFrame):
        pairs.append(materialise(G.mutual_pairs(G.nearest(live, linkage), theta), "pairs"))
        return G.pair_mapping(pairs[-1], live), {}

    run = _loop(edges, items, theta, linkage, step, max_rounds, False)
    width = (items.agg(F.max("item").alias("m")).first()["m"] or 0) + 1
    out = edges.sparkSession.createDataFrame([], DENDROGRAM)
    for i, (met, mapping) in enumerate(zip(pairs, run.mappings, strict=False)):  # the last step met nothing
        size = mapping.where(F.col("member") == F.col("label")).select(F.col("label").alias("hi"), "size")
        merged = met.join(size, "hi").select((F.lit(i * width) + F.col("hi")).alias("step"), F.col("lo").alias("left"), F.col("hi").alias("right"), F.col("w.dist").alias("dist"), F.col("hi").alias("label"), "size")
        out = out.unionByName(merged)
    return out


def cluster_one_merge_rounds(edges: DataFrame, items: DataFrame, theta: int, linkage: G.Linkage, max_rounds: int = 10_000) -> Clustering:
    """Each round merges the lightest pair alone: what a plain distribution of the sequential method does."""

    def step(live: DataFrame):
        first = live.withColumn("w", linkage.weight()).where(F.col("w.dist") <= theta).orderBy("w").limit(1).select("lo", "hi")
        return G.pair_mapping(first, live), {}

    return _loop(edges, items, theta, linkage, step, max_rounds, False)


def hub_partitions(edges: DataFrame, linkage: G.Linkage, theta: int, kind: str = "capped", k_n: int = 500, k_l: int = 500, factor: int = 10, parts: int = 8, near_only: bool = False, hold=lambda x: x) -> DataFrame:
    if kind == "capped":
        return P.capped_partitions(edges, linkage, theta, k_n, k_l, near_only, hold)
    if kind == "radius":
        return P.radius_partitions(edges, linkage, theta, factor)
    if kind == "random":
        return P.random_partitions(edges, linkage, theta, parts, 0, k_l)
    raise ValueError(f"unknown partitions {kind}")


def cluster_hub_rounds(edges: DataFrame, items: DataFrame, theta: int, linkage: G.Linkage, kind: str = "capped", k_n: int = 500, k_l: int = 500, factor: int = 10, parts: int = 8, max_rounds: int = 10_000, prune: bool = False, presplit: bool = False, measure: bool = False, near_only: bool = False, finish: int = 0, slow: int = SLOW) -> Clustering:
    """Each round merges, inside partitions around hubs, all that is certain to be right.

    Random partitions may find nothing in a round; mutual pairs are merged then, so it ends.  There are
    at least `parts` of them, and more where one would get above RANDOM_MEMBERS clusters.
    presplit finishes small components in one group each first; large ones are left to the rounds.
    """
    if presplit:
        finish, slow = finish or COMPONENT_EDGES, 0

    def step(live: DataFrame):
        dealt = parts
        if kind == "random":
            dealt = max(parts, -(-live.select(F.explode(F.array("lo", "hi")).alias("v")).distinct().count() // RANDOM_MEMBERS))
        facts = {"held": []}

        def hold(lists: DataFrame) -> DataFrame:
            lists, path = kept(lists, "lists")
            facts["held"].append(path)
            sweep(live.sparkSession)
            return lists

        p = hub_partitions(live, linkage, theta, kind, k_n, k_l, factor, dealt, near_only, hold)
        if measure:
            p = materialise(p, "parts")
            n = p.agg(F.countDistinct("hub").alias("h"), F.count("*").alias("r"), F.sum(F.size("nbrs")).alias("e")).first()
            facts |= {"hubs": n["h"], "rows": n["r"], "entries": n["e"] or 0}
        mapping = P.integrate(P.local_merge(p, theta, linkage))
        if kind == "random":
            mapping = materialise(mapping, "mapping")
            if mapping.isEmpty():
                mapping = G.pair_mapping(G.mutual_pairs(G.nearest(live, linkage), theta), live)
        return mapping, facts

    return _loop(edges, items, theta, linkage, step, max_rounds, prune, finish, slow)

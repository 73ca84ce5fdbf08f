"""The dependency graph of merges: which merge had to wait for which.

Nodes are initial and merged clusters, named by (label, size) of a dendrogram; edges are subset
edges (part to whole) and weight edges (a merge that first removed a nearer neighbour).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.storage import materialise

NODES = "node long, left long, right long, label long, size long, dist double"


def nodes(dendro: DataFrame, items: DataFrame) -> DataFrame:
    """One row for each cluster: items keep their number, merge s is numbered above them; parts are nodes."""
    top = items.agg(F.max("item").alias("m")).first()["m"] or 0
    merged = dendro.select((F.col("step") + top).alias("node"), "left", "right", "label", "size", "dist", "step")
    # a label stands for its latest cluster before the step
    state = merged.select("label", "step", "node")
    def part(side: str) -> DataFrame:
        j = merged.select("node", "step", F.col(side).alias("x")).join(state.select(F.col("label").alias("x"), F.col("step").alias("s2"), F.col("node").alias("n2")), "x", "left")
        return j.groupBy("node", "x").agg(F.max(F.when(F.col("s2") < F.col("step"), F.struct("s2", "n2"))).alias("b")).select("node", F.coalesce("b.n2", "x").alias(side))
    out = merged.select("node", "label", "size", "dist").join(part("left"), "node").join(part("right"), "node")
    first = items.select(F.col("item").alias("node"), F.lit(None).cast("long").alias("left"), F.lit(None).cast("long").alias("right"), F.col("item").alias("label"), F.lit(1).cast("long").alias("size"), F.lit(0.0).alias("dist"))
    return out.select(*first.columns).unionByName(first)


def subset_edges(nodes: DataFrame) -> DataFrame:
    merged = nodes.where("left is not null")
    return merged.select(F.explode(F.array("left", "right")).alias("src"), F.col("node").alias("dst"))


def contents(nodes: DataFrame) -> DataFrame:
    """node, item: all items below each node; as many steps as the tree is deep."""
    held = materialise(nodes.where("left is null").select("node", F.col("node").alias("item"), F.col("node").alias("top")), "held")
    up = materialise(subset_edges(nodes), "up")
    out, edge = held.select("node", "item"), held.select("node", "item")
    while True:
        edge = materialise(edge.join(up, edge["node"] == up["src"]).select(F.col("dst").alias("node"), "item"), "held")
        if edge.isEmpty():
            return out.distinct()
        out = out.unionByName(edge)


def _nearer(nodes: DataFrame, edges: DataFrame, delta: int) -> tuple[DataFrame, DataFrame]:
    """(node, dst): clusters outside dst that are nearer to a part of dst than its sibling; and the items of all clusters.

    Average linkage over stored item distances; pairs of clusters are aggregated, so it is for small graphs.
    """
    held = materialise(contents(nodes), "contents")
    named = nodes.select("node", "label", "size")
    part = relatives(nodes).select(F.col("node").alias("part"), F.col("parent").alias("dst"), "sibling")
    both = edges.select(F.col("lo").alias("a"), F.col("hi").alias("b"), "dsum").unionByName(edges.select(F.col("hi").alias("a"), F.col("lo").alias("b"), "dsum"))
    a = held.select("node", F.col("item").alias("a"))
    b = held.join(part.select(F.col("part").alias("node")), "node", "left_semi").select(F.col("node").alias("part"), F.col("item").alias("b"))
    sums = both.join(a, "a").join(b, "b").groupBy("node", "part").agg(F.sum("dsum").alias("s"), F.count("*").alias("n"))
    x = named.select("node", F.col("label").alias("lx"), F.col("size").alias("nx"))
    y = named.select(F.col("node").alias("part"), F.col("label").alias("ly"), F.col("size").alias("ny"))
    pairs = F.col("nx") * F.col("ny")
    dist = (F.col("s") + (pairs - F.col("n")) * delta).cast("double") / pairs.cast("double")
    seen = sums.join(x, "node").join(y, "part").select("node", "part", F.struct(dist.alias("dist"), F.least("lx", "ly").alias("l1"), F.greatest("lx", "ly").alias("l2")).alias("w"))
    ends = nodes.select(F.col("node").alias("dst"), "dist").join(part, "dst")
    z = named.select(F.col("node").alias("sibling"), F.col("label").alias("lz"))
    own = ends.join(y, "part").join(z, "sibling").select("dst", "part", F.struct("dist", F.least("ly", "lz").alias("l1"), F.greatest("ly", "lz").alias("l2")).alias("own"))
    met = seen.join(own, "part").where(F.col("w") < F.col("own")).select("node", "dst").distinct()
    return materialise(_disjoint(met, held), "nearer"), held


def _disjoint(pairs: DataFrame, held: DataFrame) -> DataFrame:
    x, y = held.select("node", "item"), held.select(F.col("node").alias("dst"), "item")
    common = pairs.join(x, "node").join(y, ["dst", "item"]).select("node", "dst").distinct()
    return pairs.join(common, ["node", "dst"], "left_anti")


def weight_edges(nodes: DataFrame, edges: DataFrame, delta: int) -> DataFrame:
    """src, dst: disjoint merged clusters of which a part of src was nearer to a part of dst than that part's sibling."""
    near, held = _nearer(nodes, edges, delta)
    up = relatives(nodes).select("node", "parent")
    met = near.join(up, "node").select(F.col("parent").alias("node"), "dst").where("node <> dst").distinct()
    return _disjoint(met, held).select(F.col("node").alias("src"), "dst")


def path_violations(nodes: DataFrame, edges: DataFrame, delta: int) -> DataFrame:
    """node, dst of nearer clusters whose parent has no weight edge to dst: none if every one must merge first."""
    near, _ = _nearer(nodes, edges, delta)
    up = relatives(nodes).select("node", F.col("parent").alias("src"))
    return near.join(up, "node", "left").join(weight_edges(nodes, edges, delta), ["src", "dst"], "left_anti").select("node", "dst")


def lengths(nodes: DataFrame, edges: DataFrame, start: DataFrame | None = None) -> DataFrame:
    """node, len: edges on the longest path from an initial cluster (or from a frontier `start`: node)."""
    arcs = materialise(edges.select("src", "dst"), "arcs")
    first = start if start is not None else nodes.where("left is null").select("node")
    if start is not None:  # only the first cluster of a path may be in the frontier
        arcs = arcs.join(start.withColumnRenamed("node", "dst"), "dst", "left_anti")
    level = materialise(first.select("node", F.lit(0).alias("len")), "len")
    out = level
    n = nodes.count()
    for _ in range(n):
        level = materialise(level.join(arcs, level["node"] == arcs["src"]).select(F.col("dst").alias("node"), (F.col("len") + 1).alias("len")).distinct(), "len")
        if level.isEmpty():
            return out.groupBy("node").agg(F.max("len").alias("len"))
        out = out.unionByName(level)
    raise ValueError("the dependency graph has a cycle")


def is_acyclic(nodes: DataFrame, edges: DataFrame) -> bool:
    """Every edge leads to a heavier merge."""
    d = nodes.select("node", "dist", "label")
    ends = edges.join(d.select(F.col("node").alias("src"), F.col("dist").alias("d1")), "src").join(d.select(F.col("node").alias("dst"), F.col("dist").alias("d2")), "dst")
    return ends.where("d1 > d2").isEmpty()


def relatives(nodes: DataFrame) -> DataFrame:
    """node, parent, sibling."""
    merged = nodes.where("left is not null")
    return merged.select(F.explode(F.array(F.struct(F.col("left").alias("node"), F.col("right").alias("sibling")), F.struct(F.col("right").alias("node"), F.col("left").alias("sibling")))).alias("p"), F.col("node").alias("parent")).select("p.node", "parent", "p.sibling")


def frontier(membership: DataFrame, mappings: list[DataFrame], items: DataFrame) -> DataFrame:
    """round, label: the clusters at the start of each round and after the last one."""
    state = items.select("item", F.col("item").alias("label"))
    out = state.select(F.lit(1).alias("round"), "label").distinct()
    for i, mapping in enumerate(mappings, 2):
        new = mapping.select(F.col("member").alias("label"), F.col("label").alias("to"))
        state = state.join(new, "label", "left").select("item", F.coalesce("to", "label").alias("label"))
        out = out.unionByName(state.select(F.lit(i).alias("round"), "label").distinct())
    return out


__all__ = ["nodes", "subset_edges", "contents", "weight_edges", "path_violations", "lengths", "is_acyclic", "relatives", "frontier"]

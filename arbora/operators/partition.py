"""Overlapping partitions around hubs, the merge in each of them, and their integration."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .graph import Linkage, directed, hubs, nearest
from .local_merge import INF, MAX_MEMBERS, Members, merge_partitions

PARTS = "hub, member, size, nbrs, far"
#: List entries that a worker gathers before it merges the partitions they make up.
ENTRIES = 500_000
OUT = "hub long, member long, new_label long, new_size long"


def _entry(linkage: Linkage) -> Column:
    """dist, u, nu and value; in one list the order by (dist, u) is that of the weights."""
    return F.struct(F.col("w.dist").alias("dist"), "u", "nu", linkage.value().alias("value"))


def _far(nbrs: Column, more: Column, delta: int) -> Column:
    """What is heavier: with edges left out, the last one kept; else absent pairs, all at delta."""
    last = F.element_at(nbrs, -1)
    whole = F.struct(F.lit(float(delta)).alias("dist"), F.lit(INF).alias("label"))
    return F.when(more, F.struct(last["dist"].alias("dist"), last["u"].alias("label"))).otherwise(whole)


def edge_lists(edges: DataFrame, linkage: Linkage, k_l: int) -> DataFrame:
    """v, size, nbrs (at most k_l, lightest first), far.  The limit by rank runs before the shuffle too.

    Edges of one v are in the order of their weights by (dist, u), so neither weights nor states move.
    """
    order = Window.partitionBy("v").orderBy("dist", "u")
    slim = directed(edges, linkage).select("v", "nv", _entry(linkage).alias("e")).select("v", "nv", "e.*")
    top = slim.withColumn("r", F.row_number().over(order)).where(F.col("r") <= k_l + 1)
    lists = top.groupBy("v").agg(F.max("nv").alias("size"), F.array_sort(F.collect_list(F.struct("dist", "u", "nu", "value"))).alias("all"))
    cut = lists.select("v", "size", F.slice("all", 1, k_l).alias("nbrs"), (F.size("all") > k_l).alias("more"))
    return cut.select("v", "size", "nbrs", _far(F.col("nbrs"), F.col("more"), linkage.delta).alias("far"))


def members(lists: DataFrame, theta: int, k_n: int, near_only: bool = False) -> DataFrame:
    """hub, member: each hub with its nearest k_n neighbours; near_only leaves out those beyond theta.

    A smaller partition can only merge less, never wrongly: near_only trades rounds for shuffle.
    """
    u = F.col("nbrs")[0]["u"]
    weight = F.struct(F.col("nbrs")[0]["dist"].alias("dist"), F.least("v", u).alias("l1"), F.greatest("v", u).alias("l2"))
    hub_rows = hubs(lists.select("v", u.alias("u"), weight.alias("w")), theta)
    own = hub_rows.select(F.col("hub").alias("v")).join(lists.select("v", "nbrs"), "v")
    close = F.slice("nbrs", 1, k_n)
    near = F.transform(F.filter(close, lambda e: e["dist"] <= theta) if near_only else close, lambda e: e["u"])
    return own.select(F.col("v").alias("hub"), F.explode(F.concat(F.array("v"), near)).alias("member"))


def capped_partitions(edges: DataFrame, linkage: Linkage, theta: int, k_n: int = 500, k_l: int = 500, near_only: bool = False, hold: Callable[[DataFrame], DataFrame] = lambda x: x) -> DataFrame:
    """hub, member, size, nbrs, far with at most k_n + 1 members and k_l edges each.

    The edge lists are read three times; `hold` may write them, so all edges are shuffled once.
    """
    lists = hold(edge_lists(edges, linkage, k_l))
    return members(lists, theta, k_n, near_only).join(lists.withColumnRenamed("v", "member"), "member").select(*PARTS.split(", "))


def radii(edges: DataFrame, linkage: Linkage, factor: int = 10) -> DataFrame:
    """v, r: factor times the distance of the second nearest; an absent second counts as delta."""
    order = Window.partitionBy("v").orderBy("w")
    top = directed(edges, linkage).withColumn("n", F.row_number().over(order)).where("n <= 2")
    return top.groupBy("v").agg((F.coalesce(F.max(F.when(F.col("n") == 2, F.col("w.dist"))), F.lit(float(linkage.delta))) * factor).alias("r"))


def hub_radii(edges: DataFrame, linkage: Linkage, theta: int, factor: int = 10) -> DataFrame:
    """hub, r: the largest reach of the hub's own radius and of those neighbours' that cover it."""
    r = radii(edges, linkage, factor)
    h = hubs(nearest(edges, linkage), theta).select("hub")
    near = directed(edges, linkage).hint("merge").join(h, F.col("v") == F.col("hub")).select("hub", "u", F.col("w.dist").alias("d"))
    reach = near.hint("merge").join(r.withColumnRenamed("v", "u"), "u").where("d <= r").groupBy("hub").agg(F.max(F.col("r") + F.col("d")).alias("m"))
    return h.hint("merge").join(r.withColumnRenamed("v", "hub"), "hub").hint("merge").join(reach, "hub", "left").select("hub", F.greatest("r", F.coalesce("m", F.lit(0.0))).alias("r"))


def radius_partitions(edges: DataFrame, linkage: Linkage, theta: int, factor: int = 10, max_members: int = MAX_MEMBERS) -> DataFrame:
    """Members within the hub's radius, and of each member the edges within the same radius.

    Such partitions have no bound of their own; one above max_members fails the job.  Edges are never
    sent whole to every task: their files are far smaller than their rows, so estimates are too low.
    """
    reach = hub_radii(edges, linkage, theta, factor)
    d = directed(edges, linkage).hint("merge")
    near = d.join(reach, F.col("v") == F.col("hub")).where(F.col("w.dist") <= F.col("r")).select("hub", "r", F.col("u").alias("member"))
    held = near.unionByName(reach.select("hub", "r", F.col("hub").alias("member")))
    size = held.groupBy("hub").agg(F.count("*").alias("n"))
    held = held.hint("merge").join(size, "hub").where(F.when(F.col("n") <= max_members, F.lit(True)).otherwise(F.raise_error(F.lit("a radius partition has too many members")).cast("boolean")))
    inside = held.join(d.withColumnRenamed("v", "member"), "member")
    rows = inside.groupBy("hub", "member").agg(
        F.max("nv").alias("size"),
        F.max("r").alias("r"),
        F.array_sort(F.collect_list(F.when(F.col("w.dist") <= F.col("r"), _entry(linkage)))).alias("nbrs"),
        F.max(F.col("w.dist") > F.col("r")).alias("more"),
    )
    edge_of = F.struct(F.when(F.col("more"), F.col("r")).otherwise(F.lit(float(linkage.delta))).alias("dist"), F.lit(INF).alias("label"))
    return rows.select("hub", "member", "size", "nbrs", edge_of.alias("far"))


def random_partitions(edges: DataFrame, linkage: Linkage, theta: int, parts: int = 8, seed: int = 0, k_l: int = 500) -> DataFrame:
    """Clusters dealt by a hash: the comparison that shows what neighbourhoods are worth."""
    lists = edge_lists(edges, linkage, k_l)
    return lists.select(F.pmod(F.xxhash64(F.col("v"), F.lit(seed)), F.lit(parts)).alias("hub"), F.col("v").alias("member"), "size", "nbrs", "far")


def local_merge(parts: DataFrame, theta: int, linkage: Linkage) -> DataFrame:
    """hub, member, new_label, new_size from each partition; partitions stream through a worker, some at a time.

    A partition's numbers come as Arrow arrays and stay arrays; no row becomes a Python object.
    """
    columns = ["hub", "member", "size", F.col("far.dist").alias("dist"), F.col("far.label").alias("label"), "nbrs.u", "nbrs.nu", "nbrs.value"]

    def merge(pieces: list[pa.RecordBatch]) -> pa.RecordBatch:
        flat = lambda c: np.concatenate([p.column(c).flatten().to_numpy(zero_copy_only=False) for p in pieces])
        plain = lambda c: np.concatenate([p.column(c).to_numpy(zero_copy_only=False) for p in pieces])
        counts = np.concatenate([np.diff(p.column("u").offsets.to_numpy()) for p in pieces])
        first = np.concatenate(([0], np.cumsum(counts)))
        found = Members(plain("hub"), plain("member"), plain("size"), plain("dist"), plain("label"), first, flat("u"), flat("nu"), flat("value"))
        out = merge_partitions(found, theta, linkage.kind, linkage.delta)
        return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in out], names=[x.split()[0] for x in OUT.split(", ")])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        entries = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            hub = batch.column("hub").to_numpy()
            # whole partitions are merged; the last one may go on in the next batch
            cut = len(hub) - int((hub[::-1] != hub[-1]).argmax()) if hub[0] != hub[-1] else 0
            held.append(batch.slice(0, cut))
            entries += len(batch.column("u").flatten())
            if cut and entries > ENTRIES:
                yield merge(held)
                held, entries = [], 0
            held.append(batch.slice(cut))
        if held:
            yield merge(held)

    return parts.select(*columns).repartition("hub").sortWithinPartitions("hub", "member").mapInArrow(run, OUT)


def integrate(local_out: DataFrame) -> DataFrame:
    """member, label, size of the maximal clusters: the sets around a member are nested, so the largest wins."""
    best = local_out.groupBy("member").agg(F.max(F.struct(F.col("new_size").alias("size"), F.col("new_label").alias("label"))).alias("b"))
    return best.select("member", "b.label", "b.size")


def crossing_outputs(local_out: DataFrame) -> DataFrame:
    """Members whose largest two clusters share a size but no label, or do not nest (none when all is right)."""
    sizes = local_out.select("member", "new_label", "new_size").distinct()
    return sizes.groupBy("member", "new_size").agg(F.countDistinct("new_label").alias("n")).where("n > 1")

"""The sequential reference: merge the lightest pair, again and again, on one machine.

Large inputs are refused; with `by_component` the graph is split into the components of its edges
up to the threshold, which never merge with one another, and each is clustered in a group of its own.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .graph import STATE, Linkage

#: Edges of a component that one group takes; some 600 bytes each there.
COMPONENT_EDGES = 200_000
#: Edges of a component that one task merges by rounds on arrays, some 250 bytes each, and those of several together.
FINISH_EDGES, TOGETHER = 2_000_000, 200_000
DENDROGRAM = "step long, left long, right long, dist double, label long, size long"


def cluster_rows(rows: list[tuple[int, int, int, int, int, int, int, int]], theta: int, kind: str, delta: int) -> list[tuple[int, int, float, int, int]]:
    """(left, right, dist, label, size) of every merge, in order."""
    size: dict[int, int] = {}
    near: dict[int, dict[int, tuple[int, int, int, int]]] = {}
    for lo, hi, nlo, nhi, *state in rows:
        size[lo], size[hi] = nlo, nhi
        near.setdefault(lo, {})[hi] = near.setdefault(hi, {})[lo] = tuple(state)

    def weight(a: int, b: int) -> tuple[float, int, int]:
        total, pairs, least, most = near[a][b]
        n = size[a] * size[b]
        d = (total + (n - pairs) * delta) / n if kind == "average" else float(least) if kind == "minimum" else float(most if pairs == n else delta)
        return d, min(a, b), max(a, b)

    heap = [weight(a, b) for a in near for b in near[a] if a < b]
    heapq.heapify(heap)
    merges = []
    while heap and heap[0][0] <= theta:
        w = heapq.heappop(heap)
        _, a, b = w
        if a not in near or b not in near or b not in near[a] or weight(a, b) != w:
            continue
        joined = {}
        for y in (a, b):
            for x, s in near.pop(y).items():
                if x in (a, b):
                    continue
                near[x].pop(y, None)
                t = joined.get(x)
                joined[x] = s if t is None else (s[0] + t[0], s[1] + t[1], min(s[2], t[2]), max(s[3], t[3]))
        size[b] = size.pop(a) + size[b]
        near[b] = joined
        for x, s in joined.items():
            near[x][b] = s
            heapq.heappush(heap, weight(x, b))
        merges.append((a, b, w[0], b, size[b]))
    return merges


def dendrogram(edges: DataFrame, theta: int, linkage: Linkage, max_edges: int = 2_000_000, by_component: bool = False) -> DataFrame:
    """step, left, right, dist, label, size; steps run within the group when split by component."""
    columns = ["lo", "hi", "nlo", "nhi", *STATE]
    if by_component:
        from .components import components

        comp = components(edges, linkage, theta)
        groups = edges.join(comp.withColumnRenamed("item", "lo"), "lo", "left").withColumn("g", F.coalesce("label", "lo")).select("g", *columns)
    else:
        groups = edges.select(F.lit(0).cast("long").alias("g"), *columns)

    def run(group: pd.DataFrame) -> pd.DataFrame:
        if len(group) > max_edges:
            raise ValueError(f"{len(group)} edges are too many for the sequential method; the limit is {max_edges}")
        merges = cluster_rows(list(group[columns].itertuples(index=False, name=None)), theta, linkage.kind, linkage.delta)
        out = pd.DataFrame(merges, columns=["left", "right", "dist", "label", "size"])
        out.insert(0, "step", range(1, len(out) + 1))
        return out

    return groups.groupBy("g").applyInPandas(run, DENDROGRAM)


def merged_components(edges: DataFrame, theta: int, linkage: Linkage, most: int = COMPONENT_EDGES) -> DataFrame:
    """member, label, size of all that merges in components of at most `most` edges; larger components are left as they are."""
    from .components import components
    from .sparse import merged

    comp = components(edges, linkage, theta)
    columns = ["lo", "hi", "nlo", "nhi", *STATE]
    inside = edges.join(comp.select(F.col("item").alias("lo"), F.col("label").alias("g")), "lo").join(comp.select(F.col("item").alias("hi"), F.col("label").alias("g2")), "hi").where("g = g2")
    small = inside.groupBy("g").count().where(F.col("count") <= most).select("g")
    groups = inside.join(small, "g", "left_semi").select("g", *columns)

    def found(pieces: list[pa.RecordBatch]) -> pa.RecordBatch:
        own = [np.concatenate([p.column(c).to_numpy() for p in pieces]) for c in columns]
        pieces.clear()  # large components: their edges are held once
        return pa.RecordBatch.from_arrays([pa.array(x) for x in merged(*own, theta, linkage.kind, linkage.delta)], names=["member", "label", "size"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: list[pa.RecordBatch] = []
        rows = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            if rows >= TOGETHER:
                g = batch.column("g").to_numpy()
                # the last component may go on in this batch
                cut = int(np.searchsorted(g, kept[-1].column("g")[-1].as_py(), "right"))
                if cut < len(g):
                    kept.append(batch.slice(0, cut))
                    yield found(kept)
                    kept, rows, batch = [], 0, batch.slice(cut)
            kept.append(batch)
            rows += batch.num_rows
        if kept:
            yield found(kept)

    return groups.repartition("g").sortWithinPartitions("g").mapInArrow(run, "member long, label long, size long")


def membership_of(dendro: DataFrame, items: DataFrame) -> DataFrame:
    """item, label: follow each item up to the last merge that holds it."""
    from .components import connected

    links = dendro.select(F.col("left").alias("a"), F.col("right").alias("b"))
    up = connected(links, largest=True)
    return items.join(up.withColumnRenamed("node", "item"), "item", "left").select("item", F.coalesce("label", "item").alias("label"))


def cut(dendro: DataFrame, items: DataFrame, theta: int) -> DataFrame:
    """Clusters at a lower threshold; merge distances never fall along a branch."""
    return membership_of(dendro.where(F.col("dist") <= theta), items)


def cluster_sequential(edges: DataFrame, items: DataFrame, theta: int, linkage: Linkage, most: int = COMPONENT_EDGES, **options) -> DataFrame:
    """item, label.  A graph too large for one group is split by component; mutual pairs, which this
    method merges too, merge in a component until it fits."""
    from ..sources.storage import materialise

    if edges.count() > most:
        from ..plans.rounds import cluster_mutual_rounds

        return cluster_mutual_rounds(edges, items, theta, linkage, prune=True, finish=most, slow=0).membership
    return membership_of(materialise(dendrogram(edges, theta, linkage, **options), "dendrogram"), items)

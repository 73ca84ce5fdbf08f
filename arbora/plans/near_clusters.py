"""Clusters of sets straight from the candidates of a Jaccard join.

Candidates are pairs of sets, and a set stands for all its edited copies, so their components are
found on a graph far smaller than that of the items.  A component that fits one task is compared and
merged there; only larger ones get edges, and go through the rounds of the method asked for.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import connected
from ..operators.dense import Dense, blocks_of
from ..operators.graph import Linkage, item_edges
from ..sources.blocks import AT_ONCE, _picked, _Sets, near_pairs
from ..sources.near import _flat
from ..sources.small import Files, _wide, small_links, small_pairs
from ..sources.storage import materialise

#: Items and tokens of a component that one task takes: 400 MB for all distances of so many items.
MEMBERS, COMPONENT_TOKENS = 7_000, 3_000_000
#: Tokens of whole components that a worker gathers, or sets and pairs; small sets.
TOKENS, ROWS, SMALL_SETS = 400_000, 40_000, 4_000


def _merged(pieces: list[pa.RecordBatch], limit: int, theta: int, kind: str, delta: int) -> Iterator[pa.RecordBatch]:
    one = lambda c: np.concatenate([p.column(c).to_numpy() for p in pieces])
    group, item, item2, role = one("g"), one("item"), one("item2"), one("role")
    flat = {c: [np.concatenate(x) for x in zip(*(_flat(p.column(c)) for p in pieces), strict=True)] for c in ("h", "gone", "more")}
    own = np.flatnonzero(role == 0)
    sets = _Sets(item[own], *(_picked(*flat[c], own) for c in ("h", "gone", "more")))
    of = group[own][np.argsort(item[own])]
    ids = np.repeat(sets.item, sets.copies) + np.arange(sets.copies.sum()) - np.repeat(sets.start, sets.copies)
    g = np.unique(np.repeat(of, sets.copies), return_inverse=True)[1]
    order = np.lexsort((ids, g))
    ids, g = ids[order], g[order]
    count = np.bincount(g)
    place = np.arange(len(ids)) - np.repeat(np.cumsum(count) - count, count)
    by_id = np.argsort(ids)
    sorted_ids = ids[by_id]
    a, b = np.searchsorted(sets.item, item[role == 1]), np.searchsorted(sets.item, item2[role == 1])
    code = g[by_id[np.searchsorted(sorted_ids, sets.item)]]
    for held in blocks_of(count):
        m = int(count[held].max())
        dense = Dense(len(held), m, kind, delta)
        row = np.full(len(count), -1)
        row[held] = np.arange(len(held))
        pick = np.flatnonzero(row[code[a]] >= 0)
        x, y = a[pick], b[pick]
        work = np.cumsum(np.minimum(sets.n[x], sets.n[y]) + sets.copies[x] * sets.copies[y])
        low = 0
        while low < len(x):
            high = max(low + 1, int(np.searchsorted(work, (work[low - 1] if low else 0) + AT_ONCE, "right")))
            near = sets.near(x[low:high], y[low:high], limit)
            lo, hi = (by_id[np.searchsorted(sorted_ids, near.column(c).to_numpy())] for c in ("lo", "hi"))
            dense.put(row[g[lo]], place[lo], place[hi], near.column("d").to_numpy())
            low = high
        root = dense.run(count[held], theta)
        mine = np.flatnonzero(row[g] >= 0)
        start = np.cumsum(count) - count
        last = ids[start[g[mine]] + root[row[g[mine]], place[mine]]]
        moved = last != ids[mine]
        yield pa.RecordBatch.from_arrays([pa.array(ids[mine][moved]), pa.array(last[moved])], names=["item", "label"])


def _merged_small(pieces: list[pa.RecordBatch], limit: int, theta: int, kind: str, delta: int) -> Iterator[pa.RecordBatch]:
    one = lambda c: np.concatenate([p.column(c).to_numpy() for p in pieces])
    h, n = (np.concatenate(x) for x in zip(*(_flat(p.column("h")) for p in pieces), strict=True))
    item, wide = one("item"), _wide(h, n)
    g = np.unique(one("g"), return_inverse=True)[1]
    order = np.lexsort((item, g))
    item, wide, n, g = item[order], wide[order], n[order], g[order]
    count = np.bincount(g)
    start = np.cumsum(count) - count
    for held in blocks_of(count):
        dense = Dense(len(held), int(count[held].max()), kind, delta)
        row = np.full(len(count), -1)
        row[held] = np.arange(len(held))
        mine = np.flatnonzero(row[g] >= 0)
        # places stand for items here
        for lo, hi, d in Files(mine, wide[mine], n[mine], limit).pairs():
            dense.put(row[g[lo]], lo - start[g[lo]], hi - start[g[hi]], d)
        root = dense.run(count[held], theta)
        last = item[start[g[mine]] + root[row[g[mine]], mine - start[g[mine]]]]
        moved = last != item[mine]
        yield pa.RecordBatch.from_arrays([pa.array(item[mine][moved]), pa.array(last[moved])], names=["item", "label"])


def _cluster_small(items: DataFrame, sets: DataFrame, limit: int, theta: int, linkage: Linkage, rounds: Callable[[DataFrame, DataFrame], DataFrame], members: int) -> DataFrame:
    """cluster_near of small sets: their components come without pairs."""
    of = materialise(connected(small_links(sets, limit)).select(F.col("node").alias("item"), F.col("label").alias("g")), "components")
    large = materialise(of.groupBy("g").count().where(F.col("count") > members).select("g"), "large")
    kind, delta = linkage.kind, linkage.delta

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: list[pa.RecordBatch] = []
        rows = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            group = batch.column("g").to_numpy()
            bounds = np.append(0, np.flatnonzero(group[1:] != group[:-1]) + 1)
            for a, b in zip(bounds, np.append(bounds[1:], len(group)), strict=True):
                # a component may go on in the next batch
                if rows > SMALL_SETS and kept[-1].column("g")[-1].as_py() != group[a]:
                    yield from _merged_small(kept, limit, theta, kind, delta)
                    kept, rows = [], 0
                kept.append(batch.slice(a, b - a))
                rows += b - a
        if kept:
            yield from _merged_small(kept, limit, theta, kind, delta)

    fits = sets.join(of.join(large, "g", "left_anti"), "item").select("g", "item", "h")
    labels = materialise(fits.repartition("g").sortWithinPartitions("g").mapInArrow(run, "item long, label long"), "mapping")
    if not large.isEmpty():
        rest = materialise(of.join(large, "g").select("item"), "items")
        edges = materialise(item_edges(small_pairs(materialise(sets.join(rest, "item"), "sets"), limit)), "edges")
        labels = labels.unionByName(rounds(edges, rest).select("item", "label"))
    return items.join(labels, "item", "left").select("item", F.coalesce("label", "item").alias("label"))


def cluster_near(items: DataFrame, sets: DataFrame, met: DataFrame | None, limit: int, theta: int, linkage: Linkage, rounds: Callable[[DataFrame, DataFrame], DataFrame], members: int = MEMBERS) -> DataFrame:
    """item, label of the items; sets and met (with all pairs that may be within `limit`, None for small sets) as for near_pairs.

    rounds(edges, items) gives item, label of the components of more than `members` items.
    """
    if met is None:
        return _cluster_small(items, sets, limit, theta, linkage, rounds, members)
    links = met.where("item <> item2").select(F.col("item").alias("a"), F.col("item2").alias("b"))
    found = connected(links).select(F.col("node").alias("item"), "label")
    facts = sets.select("item", (F.size("gone") / 2 + 1).cast("long").alias("copies"), F.size("h").alias("tokens"))
    of = facts.join(found, "item", "left").where((F.col("copies") > 1) | F.col("label").isNotNull()).select("item", "copies", "tokens", F.coalesce("label", "item").alias("g"))
    of = materialise(of, "components")
    most = of.groupBy("g").agg(F.sum("copies").alias("n"), F.sum("tokens").alias("t"))
    large = materialise(most.where((F.col("n") > members) | (F.col("t") > COMPONENT_TOKENS)).select("g"), "large")
    fits = of.join(large, "g", "left_anti").select("item", "g")
    none = F.array().cast("array<bigint>")
    own = sets.join(fits, "item").select("g", F.lit(0).alias("role"), "item", F.lit(0).cast("long").alias("item2"), "h", "gone", "more")
    pairs = met.join(fits, "item").select("g", F.lit(1).alias("role"), "item", "item2", none.alias("h"), none.alias("gone"), none.alias("more"))
    kind, delta = linkage.kind, linkage.delta

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: list[pa.RecordBatch] = []
        tokens = rows = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            group = batch.column("g").to_numpy()
            bounds = np.append(0, np.flatnonzero(group[1:] != group[:-1]) + 1)
            for a, b in zip(bounds, np.append(bounds[1:], len(group)), strict=True):
                # a component may go on in the next batch
                if kept and (tokens > TOKENS or rows > ROWS) and kept[-1].column("g")[-1].as_py() != group[a]:
                    yield from _merged(kept, limit, theta, kind, delta)
                    kept, tokens, rows = [], 0, 0
                kept.append(batch.slice(a, b - a))
                tokens += len(kept[-1].column("h").flatten())
                rows += b - a
        if kept:
            yield from _merged(kept, limit, theta, kind, delta)

    moved = own.unionByName(pairs).repartition("g").sortWithinPartitions("g", "role")
    labels = materialise(moved.mapInArrow(run, "item long, label long"), "mapping")
    if not large.isEmpty():
        rest = of.join(large, "g").select("item", "copies")
        edges = materialise(item_edges(near_pairs(materialise(met.join(rest.select("item"), "item", "left_semi"), "met"), sets, limit)), "edges")
        ends = rest.select("item", F.explode(F.sequence(F.lit(0).cast("long"), F.col("copies") - 1)).alias("k")).select((F.col("item") + F.col("k")).alias("item"))
        labels = labels.unionByName(rounds(edges, materialise(ends, "items")).select("item", "label"))
    return items.join(labels, "item", "left").select("item", F.coalesce("label", "item").alias("label"))

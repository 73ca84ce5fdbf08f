"""Distances of pairs of sets, by blocks of pairs: a set moves once for each block, not for each of its pairs.

Pairs that may be near come in groups that almost all meet one another, so a pair goes to the group of
the least set that its first one meets.  A group with very many pairs is cut by hashes of both ends.

A row may stand for a set and edited copies of it: `gone` and `more` hold, two by two, what copy 1, 2,
... lacks and has besides (0: nothing).  Copies of two rows are compared by what they changed alone.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .near import MICRO, _flat
from .storage import materialise

#: Pairs of a group that are not cut.
PAIRS = 20_000
#: Tokens of whole blocks that a worker gathers, and tokens or pairs of copies that it compares in one go.
TOKENS, AT_ONCE = 400_000, 2_000_000
OUT = "lo long, hi long, d long"


def blocks(met: DataFrame) -> DataFrame:
    """block, item, item2: each pair of met in one block."""
    ends = F.array(F.struct(F.col("item").alias("v"), F.col("item2").alias("u")), F.struct(F.col("item2").alias("v"), F.col("item").alias("u")))
    group = met.select(F.explode(ends).alias("e")).groupBy(F.col("e.v").alias("item")).agg(F.min(F.least("e.u", "e.v")).alias("g"))
    pairs = met.join(group, "item")
    many = pairs.groupBy("g").count().where(F.col("count") > PAIRS).select("g", F.ceil(F.sqrt(F.col("count") / PAIRS)).alias("cuts"))
    cut = lambda c: F.pmod(F.xxhash64(c), F.coalesce("cuts", F.lit(1)))
    return pairs.join(many, "g", "left").select(F.xxhash64("g", cut("item"), cut("item2")).alias("block"), "item", "item2")


class _Sets:
    """Sets of some blocks, as sorted keys of set and token."""

    def __init__(self, item, lists, gone, more):
        self.item, one = np.unique(item, return_index=True)  # a set of two blocks came twice
        tokens, count = _picked(*lists, one)
        self.n = count
        changed = [_picked(*x, one) for x in (gone, more)]
        self.copies = changed[0][1] // 2 + 1
        known, code = np.unique(np.concatenate([tokens, changed[0][0], changed[1][0]]), return_inverse=True)
        self.c, t = len(known), len(tokens)
        self.code, self.first = code[:t], np.cumsum(count) - count
        self.keys = np.sort(np.repeat(np.arange(len(count)), count) * self.c + self.code)
        # two changes of each copy of each set; copy 0 has none
        self.start = np.cumsum(self.copies) - self.copies
        self.gone, self.more = (np.full((int(self.copies.sum()), 2), -1) for _ in range(2))
        later = np.ones(len(self.gone), bool)
        later[self.start] = False
        for own, (values, _), place in ((self.gone, changed[0], t), (self.more, changed[1], t + len(changed[0][0]))):
            own[later] = np.where(values == 0, -1, code[place : place + len(values)]).reshape(-1, 2)
        self.grown = (self.more >= 0).sum(1) - (self.gone >= 0).sum(1)

    def holds(self, row: np.ndarray, code: np.ndarray) -> np.ndarray:
        key = row * self.c + code
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return (self.keys[at] == key) & (code >= 0)

    def common(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Tokens in both sets of each pair."""
        x, y = np.where(self.n[a] <= self.n[b], a, b), np.where(self.n[a] <= self.n[b], b, a)
        n = self.n[x]
        ends = np.cumsum(n)
        place = np.arange(ends[-1]) - np.repeat(ends - n, n) + np.repeat(self.first[x], n)
        return np.add.reduceat(self.holds(np.repeat(y, n), self.code[place]).astype(np.int64), ends - n)

    def moved(self, row: np.ndarray, copy: np.ndarray) -> np.ndarray:
        """What the changes of a copy add to its overlap with the set `row`."""
        inside = lambda x: self.holds(row, x[copy, 0]).astype(np.int64) + self.holds(row, x[copy, 1])
        return inside(self.more) - inside(self.gone)

    def crossed(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """What the changes of two copies add to their overlap besides."""
        out = np.zeros(len(x), np.int64)
        for left, sign in ((self.gone, 1), (self.more, -1)):
            for right, turn in ((self.gone, 1), (self.more, -1)):
                for i in (0, 1):
                    for j in (0, 1):
                        out += sign * turn * ((left[x, i] == right[y, j]) & (left[x, i] >= 0))
        return out

    def near(self, a: np.ndarray, b: np.ndarray, limit: int) -> pa.RecordBatch:
        """lo, hi, d of the copies of pairs within the limit; a pair of a set with itself gives those of its copies."""
        met = self.common(a, b)
        ka, kb = self.copies[a], self.copies[b]

        def spread(count, row, other):  # (pair, copy of row): what it adds against the other
            pair = np.repeat(np.arange(len(count)), count)
            k = np.arange(len(pair)) - np.repeat(np.cumsum(count) - count, count)
            return self.moved(other[pair], self.start[row[pair]] + k), np.cumsum(count) - count

        u, at_u = spread(ka, a, b)
        v, at_v = spread(kb, b, a)
        count = ka * kb
        pair = np.repeat(np.arange(len(count)), count)
        e = np.arange(len(pair)) - np.repeat(np.cumsum(count) - count, count)
        k, m = e // kb[pair], e % kb[pair]
        x, y = self.start[a[pair]] + k, self.start[b[pair]] + m
        i = met[pair] + u[at_u[pair] + k] + v[at_v[pair] + m]
        both = self.n[a[pair]] + self.n[b[pair]] + self.grown[x] + self.grown[y]
        apart = lambda i, both: MICRO * (both - 2 * i) // np.maximum(both - i, 1)
        # changes of two copies agree in four tokens at most
        keep = ((a[pair] != b[pair]) | (k < m)) & (apart(i + 4, both) <= limit)
        x, y, i, both, pair = x[keep], y[keep], i[keep], both[keep], pair[keep]
        i = i + self.crossed(x, y)
        d = apart(i, both)
        p, q = self.item[a[pair]] + x - self.start[a[pair]], self.item[b[pair]] + y - self.start[b[pair]]
        own = d <= limit
        return pa.RecordBatch.from_arrays([pa.array(z[own]) for z in (np.minimum(p, q), np.maximum(p, q), d)], names=["lo", "hi", "d"])


def _picked(values: np.ndarray, count: np.ndarray, one: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The lists numbered `one`, one after the other."""
    first, n = (np.cumsum(count) - count)[one], count[one]
    return values[np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first, n)], n.astype(np.int64)


def _compared(pieces: list[pa.RecordBatch], limit: int) -> Iterator[pa.RecordBatch]:
    one = lambda c: np.concatenate([p.column(c).to_numpy() for p in pieces])
    item, item2, role = one("item"), one("item2"), one("role")
    flat = {c: [np.concatenate(x) for x in zip(*(_flat(p.column(c)) for p in pieces), strict=True)] for c in ("h", "gone", "more")}
    own = np.flatnonzero(role == 0)
    sets = _Sets(item[own], *(_picked(*flat[c], own) for c in ("h", "gone", "more")))
    a, b = np.searchsorted(sets.item, item[role == 1]), np.searchsorted(sets.item, item2[role == 1])
    work = np.cumsum(np.minimum(sets.n[a], sets.n[b]) + sets.copies[a] * sets.copies[b])
    low = 0
    while low < len(a):
        high = max(low + 1, int(np.searchsorted(work, (work[low - 1] if low else 0) + AT_ONCE, "right")))
        yield sets.near(a[low:high], b[low:high], limit)
        low = high


def near_pairs(met: DataFrame, held: DataFrame, limit: int) -> DataFrame:
    """lo, hi, d of the pairs of met (item, item2) within the limit; held: item, h (distinct tokens), gone, more.

    Copy k of an item has the id item + k.
    """
    pairs = materialise(blocks(met), "blocks")
    asked = pairs.select("block", F.explode(F.array("item", "item2")).alias("item")).distinct()
    sets = held.join(asked.hint("shuffle_hash"), "item").select("block", F.lit(0).alias("role"), "item", F.lit(0).cast("long").alias("item2"), "h", "gone", "more")
    none = F.array().cast("array<bigint>")
    moved = sets.unionByName(pairs.select("block", F.lit(1).alias("role"), "item", "item2", none.alias("h"), none.alias("gone"), none.alias("more")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: list[pa.RecordBatch] = []
        tokens = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            block = batch.column("block").to_numpy()
            last = kept[-1].column("block")[-1].as_py() if kept else block[0]
            # whole blocks are compared; the last one may go on in the next batch
            cut = 0 if block[-1] == last else int((block == block[-1]).argmax())
            if cut:
                kept.append(batch.slice(0, cut))
                tokens += len(kept[-1].column("h").flatten())
                if tokens > TOKENS:
                    yield from _compared(kept, limit)
                    kept, tokens = [], 0
            elif kept and block[0] != last and tokens > TOKENS:
                yield from _compared(kept, limit)
                kept, tokens = [], 0
            kept.append(batch.slice(cut))
            tokens += len(kept[-1].column("h").flatten())
        if kept:
            yield from _compared(kept, limit)

    return moved.repartition("block").sortWithinPartitions("block", "role").mapInArrow(run, OUT)

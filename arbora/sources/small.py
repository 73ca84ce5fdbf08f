"""Pairs of small sets within a Jaccard distance, by the subsets that they have to share.

Two sets of n and m tokens are near when they share `overlap` tokens, so each one is filed under all
its subsets of so many tokens, for each pair of sizes.  Sets under the same subset are near: a group of
many sets is linked by a star, and no pair is looked at that is not one of the result.

A subset is named by a sum of hashes; equal sums of different subsets add members to a group, which
comparing the tokens takes out again where pairs are asked for.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .near import MICRO, _flat

#: Most tokens of a set that is filed by subsets; pairs that are compared in one go, and files that a worker gathers.
MOST, AT_ONCE, FILES = 8, 500_000, 200_000


def overlap(limit: int, n: int, m: int) -> int:
    """Tokens that near sets of n and m tokens share at least."""
    keep = MICRO - 1 - limit
    return keep * (n + m) // (MICRO + keep) + 1


def _wide(h: np.ndarray, n: np.ndarray) -> np.ndarray:
    """(set, MOST): the tokens of each set in ascending order, then zeros."""
    row = np.repeat(np.arange(len(n)), n)
    h = h[np.lexsort((h, row))]
    out = np.zeros((len(n), MOST), np.int64)
    out[row, np.arange(len(h)) - np.repeat(np.cumsum(n) - n, n)] = h
    return out


def _class_name(n: int, m: int) -> np.int64:
    return np.int64(((n << 8) + m) * 0x1E3779B97F4A7C15 & (1 << 62) - 1)


def filed(wide: np.ndarray, n: np.ndarray, sizes: list[int], limit: int) -> Iterator[tuple[np.ndarray, np.ndarray, int, int]]:
    """rows, names of one subset of each, and the two sizes of sets that it is for."""
    for a in sizes:
        for b in sizes:
            need = overlap(limit, a, b)
            if a > b or need > a:
                continue
            for size in {a, b}:
                rows = np.flatnonzero(n == size)
                for subset in combinations(range(size), need):
                    yield rows, wide[np.ix_(rows, subset)].sum(1) + _class_name(a, b), a, b


def _partners(name: np.ndarray, right: np.ndarray, same: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of each entry (sorted by name, then `right`) the places of the later ones that it is to meet: first and end."""
    start = np.flatnonzero(np.append(True, name[1:] != name[:-1]))
    end = np.append(start[1:], len(name))
    of = np.repeat(np.arange(len(start)), end - start)
    lefts = np.add.reduceat((~right).astype(np.int64), start)
    own = np.arange(len(name))
    first = np.where(same, own + 1, (start + lefts)[of])
    return np.where(same | ~right, first, end[of]), end[of]


def stars(name: np.ndarray, right: np.ndarray, same: np.ndarray, item: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links (a, b) that connect the members of each group that has a pair."""
    start = np.flatnonzero(np.append(True, name[1:] != name[:-1]))
    count = np.diff(np.append(start, len(name)))
    lefts = np.add.reduceat((~right).astype(np.int64), start)
    met = np.where(same[start], count > 1, (lefts > 0) & (lefts < count))
    least = np.minimum.reduceat(item, start)
    a, kept = np.repeat(least, count), np.repeat(met, count)
    kept &= a != item
    return a[kept], item[kept]


def pairs(name: np.ndarray, right: np.ndarray, same: np.ndarray, row: np.ndarray, item: np.ndarray, wide: np.ndarray, n: np.ndarray, limit: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """lo, hi, d of near pairs, each one at the subset of the least tokens that it shares; row: the set of each entry."""
    first, end = _partners(name, right, same)
    count = np.maximum(end - first, 0)
    ends = np.cumsum(count)
    low = 0
    keep = MICRO - 1 - limit
    while low < len(name):
        high = max(low + 1, int(np.searchsorted(ends, (ends[low - 1] if low else 0) + AT_ONCE, "right")))
        c = count[low:high]
        x = np.repeat(np.arange(low, high), c)
        y = np.arange(c.sum()) - np.repeat(np.cumsum(c) - c, c) + np.repeat(first[low:high], c)
        a, b, own = row[x], row[y], name[x]
        low = high
        if not len(a):
            continue
        left, other, na, nb = wide[a], wide[b], n[a], n[b]
        common = np.zeros(left.shape, bool)
        for j in range(int(nb.max())):
            common |= (left == other[:, j, None]) & (j < nb)[:, None]
        common &= np.arange(MOST) < na[:, None]
        i = common.sum(1)
        need = keep * (na + nb) // (MICRO + keep) + 1
        least = common & (np.cumsum(common, 1) <= need[:, None])
        lo, hi = np.minimum(na, nb), np.maximum(na, nb)
        names = np.zeros(len(a), np.int64)
        for s in np.unique(lo * 256 + hi):
            names[lo * 256 + hi == s] = _class_name(int(s) >> 8, int(s) & 255)
        near = (i >= need) & (np.where(least, left, 0).sum(1) + names == own)
        a, b, i, both = item[a[near]], item[b[near]], i[near], (na + nb)[near]
        yield np.minimum(a, b), np.maximum(a, b), MICRO * (both - 2 * i) // (both - i)


def is_small(sets: DataFrame, limit: int) -> bool:
    """Whether all sets (item, s, h) can be filed by subsets."""
    most = sets.agg(F.max(F.size("h")).alias("n"), F.max("s").alias("s")).first()
    return limit < MICRO - 1 and (most["n"] or 0) <= MOST and not most["s"]


def sizes_of(sets: DataFrame) -> list[int]:
    return sorted(r["n"] for r in sets.select(F.size("h").alias("n")).distinct().collect())


class Files:
    """The sets of some records under all their subsets, in groups by name."""

    def __init__(self, item: np.ndarray, wide: np.ndarray, n: np.ndarray, limit: int, sizes: list[int] | None = None):
        self.item, self.wide, self.n, self.limit = item, wide, n, limit
        own = [(rows, name, (n[rows] == b) & (a != b), np.full(len(rows), a == b)) for rows, name, a, b in filed(wide, n, sizes or np.unique(n).tolist(), limit)]
        none = (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, bool), np.zeros(0, bool))
        self.row, self.name, self.right, self.same = (np.concatenate(x) for x in zip(none, *own, strict=True))

    def pairs(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        order = np.lexsort((self.right, self.name))
        if len(order):
            yield from pairs(self.name[order], self.right[order], self.same[order], self.row[order], self.item, self.wide, self.n, self.limit)


def _moved(sets: DataFrame, limit: int, with_tokens: bool) -> DataFrame:
    """name, right, same, item (and h): the files of all sets, groups together."""
    sizes = sizes_of(sets)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            h, n = _flat(batch.column("h"))
            files = Files(batch.column("item").to_numpy(), _wide(h, n), n, limit, sizes)
            columns = [files.name, files.right, files.same, files.item[files.row]]
            out = {c: pa.array(x) for c, x in zip(("name", "right", "same", "item"), columns, strict=True)}
            if with_tokens:
                out["h"] = batch.column("h").take(pa.array(files.row))
            yield pa.RecordBatch.from_pydict(out)

    wanted = sets.select("item", "h").mapInArrow(run, "name long, right boolean, same boolean, item long" + ", h array<long>" * with_tokens)
    return wanted.repartition("name").sortWithinPartitions("name", "right")


def _gathered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Whole groups of a name, at least FILES of their rows at once."""
    kept: list[pa.RecordBatch] = []
    rows = 0

    def whole():
        return pa.Table.from_batches(kept).combine_chunks().to_batches()[0]

    for batch in batches:
        if not batch.num_rows:
            continue
        name = batch.column("name").to_numpy()
        if rows >= FILES:
            last = kept[-1].column("name")[-1].as_py()
            cut = int(np.searchsorted(name, last, "right"))
            if cut < len(name):
                kept.append(batch.slice(0, cut))
                yield whole()
                kept, rows, batch = [], 0, batch.slice(cut)
        kept.append(batch)
        rows += batch.num_rows
    if kept:
        yield whole()


def _read(group: pa.RecordBatch) -> list[np.ndarray]:
    return [group.column(c).to_numpy(zero_copy_only=False) for c in ("name", "right", "same", "item")]


def small_links(sets: DataFrame, limit: int) -> DataFrame:
    """a, b: links with the components of the graph of all near pairs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in _gathered(batches):
            a, b = stars(*_read(group))
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

    return _moved(sets, limit, False).mapInArrow(run, "a long, b long")


def small_pairs(sets: DataFrame, limit: int) -> DataFrame:
    """lo, hi, d of all pairs of sets (item, h) within the limit."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in _gathered(batches):
            name, right, same, item = _read(group)
            h, n = _flat(group.column("h"))
            for x in pairs(name, right, same, np.arange(len(item)), item, _wide(h, n), n, limit):
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in x], names=["lo", "hi", "d"])

    return _moved(sets, limit, True).mapInArrow(run, "lo long, hi long, d long")

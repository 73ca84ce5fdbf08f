"""Candidates of a Jaccard self-join: pairs of sets whose rare tokens agree often enough.

Tokens are ordered rare first by a table of counts of their hashes; any order is right, this one
keeps the lists short.  Of two sets that are near, most of the common tokens lie in both prefixes:
a token beyond the end of one prefix lies in the rest of that set, so the prefixes share what the
overlap needs less the longer rest.  Only prefixes move, as 32-bit hashes: a set is kept in the
cell of its size and asks the cells of all sizes that it can be near to.  Equal hashes of different
tokens add candidates and lose none.

Where the hits of all prefixes are many more, a set asks by the tokens alone that can be the first
one it shares with a near set, and its hits are not counted.

Each set also carries the parities of its tokens' hashes in `WORDS` words of bits.  Two sets differ
in at least as many tokens as bits, so most candidates that share rare tokens only go there and then.

An entry may stand for several sets that each differ from it by at most `s` tokens in either
direction; its candidates are then those of all of them.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import materialise

MICRO = 1_000_000
#: Counts of tokens are kept by so many bits of the hash.
TABLE = 1 << 20
#: Cells of one size span the ratio of near sizes in so many steps.
STEPS = 2
#: Tokens that one cell keeps; more are dealt over several.
KEPT = 2_000_000
#: Places that are counted in one go.
HITS = 2_000_000
#: A hit as a seed costs as much as so many others; no rest of a set is longer.
SEED, MOST = 4, 2**32 - 1
#: Words of 64 bits that hold a set's parities, and sets that get theirs in one go.
WORDS, SOME = 16, 2_000


def least(limit: int, n):
    """Tokens of the union of which more must be common, rounded down."""
    return (MICRO - 1 - limit) * n // MICRO


def _bucket(limit: int, n: np.ndarray) -> np.ndarray:
    keep = MICRO - 1 - limit
    if keep <= 0:
        return np.zeros(len(n), np.int64)
    return np.floor(np.log(np.maximum(n, 1)) * STEPS / math.log(MICRO / keep)).astype(np.int64)


def _flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Values of a list column and the length of each list."""
    return column.flatten().to_numpy(zero_copy_only=False), np.diff(column.offsets.to_numpy())


def _parities(h: np.ndarray, row: np.ndarray, rows: int) -> pa.ListArray:
    """Of each row's hashes, by their bits from 20 on, how many are in each class modulo 2."""
    out = np.zeros((rows, WORDS), np.int64)
    width = 64 * WORDS
    for a in range(0, rows, SOME):
        b = min(rows, a + SOME)
        t, u = np.searchsorted(row, (a, b))
        odd = np.bincount((row[t:u] - a) * width + (h[t:u] >> 20) % width, minlength=(b - a) * width) & 1
        out[a:b] = np.packbits(odd.astype(np.uint8).reshape(b - a, width), axis=1).view(np.int64)
    return pa.ListArray.from_arrays(np.arange(rows + 1, dtype=np.int32) * WORDS, pa.array(out.ravel()))


def _prefixes(entries: DataFrame, limit: int, slack: int) -> DataFrame:
    """item, n, s, p, ids (hashes of the p rarest tokens), odd (parities), b and low (its cell and the least one it asks)."""
    spark = entries.sparkSession
    seen = entries.select(F.explode("h").alias("h")).groupBy(F.col("h").bitwiseAND(F.lit(TABLE - 1)).cast("int").alias("b")).count().toArrow()
    table = np.zeros(TABLE, np.int64)
    table[seen.column("b").to_numpy()] = seen.column("count").to_numpy()
    shared = spark.sparkContext.broadcast(np.minimum(table, 2**31 - 1).astype(np.int32))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = shared.value
        for batch in batches:
            if not batch.num_rows:
                continue
            h, n = _flat(batch.column("h"))
            s = batch.column("s").to_numpy()
            row = np.repeat(np.arange(len(n)), n)
            odd = _parities(h, row, len(n))
            h = h[np.lexsort((h, counts[h & (TABLE - 1)], row))]
            other = np.where(n + slack > least(limit, n - s), slack, 0)
            need = np.maximum(least(limit, n - s) + 1 - s - other, 1)
            p = np.maximum(n - need + 1, 0)
            kept = np.arange(len(h)) - np.repeat(np.cumsum(n) - n, n) < np.repeat(p, n)
            ids = pa.ListArray.from_arrays(np.append(0, np.cumsum(p)).astype(np.int32), pa.array((h[kept] >> 32).astype(np.int32)))
            low = _bucket(limit, np.maximum(least(limit, n - s) + 1 - slack, 1))
            whole = lambda x: pa.array(x.astype(np.int64))
            yield pa.RecordBatch.from_arrays([batch.column("item"), whole(n), whole(s), whole(p), ids, odd, whole(_bucket(limit, n)), whole(low)], names=["item", "n", "s", "p", "ids", "odd", "b", "low"])

    return entries.select("item", F.col("s").cast("long").alias("s"), "h").mapInArrow(run, "item long, n long, s long, p long, ids array<int>, odd array<long>, b long, low long")


class _Kept:
    """The sets of one cell by the tokens of their prefixes."""

    def __init__(self, pieces: list[pa.RecordBatch]):
        one = lambda c: np.concatenate([p.column(c).to_numpy() for p in pieces])
        self.item, self.n, self.s, self.p = (one(c) for c in ("item", "n", "s", "p"))
        self.odd = np.concatenate([_flat(p.column("odd"))[0] for p in pieces]).reshape(-1, WORDS)
        flat = [_flat(p.column("ids")) for p in pieces]
        ids, row = np.concatenate([x[0] for x in flat]), np.repeat(np.arange(len(self.item)), np.concatenate([x[1] for x in flat]))
        # what follows a token in its set: the tokens of one hash come with the longest rest first
        rest = self.n[row] - 1 - (np.arange(len(ids)) - (np.cumsum(self.p) - self.p)[row])
        keys = (ids.astype(np.int64) << 32) + (MOST - rest)
        order = np.argsort(keys, kind="stable")
        self.keys, self.row = keys[order], row[order]

    def _seeds(self, n, s, limit, base, start, hits, count, first) -> tuple[np.ndarray, np.ndarray]:
        """Asking sets that are better off with seeds, and the hits of each token as one.

        The first token that two sets share is followed in both by all the others that they share.
        """
        keep = MICRO - 1 - limit
        shared = keep * (np.maximum(n - s, 0) + np.maximum(self.n - self.s, 0).min()) // (MICRO + keep) + 1 - s - self.s.max()
        least_rest = np.repeat(np.maximum(shared - 1, 0), count)
        rest = np.repeat(n - 1, count) - (np.arange(len(base)) - np.repeat(first[:-1], count))
        seeds = np.searchsorted(self.keys, base + (MOST - np.minimum(least_rest, MOST)), "right") - start
        seeds = np.where(rest >= least_rest, seeds, 0)
        sums = lambda x: np.diff(np.append(0, np.cumsum(x))[first])
        return (shared >= 1) & (sums(seeds) * SEED < sums(hits)), seeds

    def ask(self, piece: pa.RecordBatch, limit: int) -> Iterator[pa.RecordBatch]:
        item, n, s, p = (piece.column(c).to_numpy() for c in ("item", "n", "s", "p"))
        ids, count = _flat(piece.column("ids"))
        odd = _flat(piece.column("odd"))[0].reshape(-1, WORDS)
        base = ids.astype(np.int64) << 32
        start = np.searchsorted(self.keys, base, "left")
        hits = np.searchsorted(self.keys, base + MOST, "right") - start
        first = np.append(0, np.cumsum(count))
        few, seeds = self._seeds(n, s, limit, base, start, hits, count, first)
        hits = np.where(np.repeat(few, count), seeds, hits)
        ends = np.append(0, np.cumsum(hits))
        total = ends[first]  # hits before each asking set
        a = 0
        while a < len(item):
            b = max(a + 1, int(np.searchsorted(total, total[a] + HITS, "right")) - 1)
            t, u = first[a], first[b]
            own = hits[t:u]
            place = np.repeat(start[t:u] - (np.cumsum(own) - own), own) + np.arange(own.sum())
            key = np.repeat(np.repeat(np.arange(b - a), count[a:b]), own) * len(self.item) + self.row[place]
            if (b - a) * len(self.item) <= 4 * len(key):
                c = np.bincount(key)
                key = np.flatnonzero(c)
                c = c[key]
            else:
                key, c = np.unique(key, return_counts=True)
            i, j = a + key // len(self.item), key % len(self.item)
            size, small = n[i] - s[i], np.maximum(self.n[j] - self.s[j], 0)
            keep = MICRO - 1 - limit
            overlap = keep * (np.maximum(size, 0) + small) // (MICRO + keep) + 1 - s[i] - self.s[j]
            near = (self.n[j] < n[i]) | (self.n[j] == n[i]) & (self.item[j] < item[i])
            near &= self.n[j] + self.s[j] > least(limit, size)
            near &= few[i] | (c + np.maximum(n[i] - p[i], self.n[j] - self.p[j]) >= overlap)
            i, j = i[near], j[near]
            both = n[i] + self.n[j] + s[i] + self.s[j]
            apart = both - 2 * (keep * both // (MICRO + keep) + 1) + 2 * (s[i] + self.s[j])
            near = np.bitwise_count((odd[i] ^ self.odd[j]).view(np.uint64)).sum(1, dtype=np.int64) <= apart
            x, y = item[i[near]], self.item[j[near]]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y))], names=["item", "item2"])
            a = b


def near_candidates(entries: DataFrame, limit: int, slack: int = 0) -> DataFrame:
    """item, item2: every pair of entries (item, s, h: 64-bit hashes of the distinct tokens) that may have sets within `limit`.

    `s` is 0 or `slack`; an entry with slack has more than slack tokens that its sets must share with a near one.
    """
    rows = materialise(_prefixes(entries, limit, slack), "prefixes")
    sizes = {r["b"]: -(-r["k"] // KEPT) for r in rows.groupBy("b").agg(F.sum("p").alias("k")).collect()}
    cells = F.create_map(*[F.lit(x) for b, k in sizes.items() for x in (b, max(k, 1))]) if sizes else F.create_map(F.lit(0), F.lit(1))
    # a cell without sets is asked nothing
    asked = rows.withColumn("c", F.explode(F.filter(F.sequence("low", "b"), lambda b: F.coalesce(cells[b], F.lit(0)) > 0)))
    asked = asked.withColumn("slice", F.explode(F.sequence(F.lit(0), (cells[F.col("c")] - 1).cast("int")))).withColumn("role", F.lit(1))
    kept = rows.withColumn("c", F.col("b")).withColumn("slice", F.pmod(F.xxhash64("item"), cells[F.col("b")]).cast("int")).withColumn("role", F.lit(0))
    columns = ["c", "slice", "role", "item", "n", "s", "p", "ids", "odd"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cell, held, found = None, [], None
        for batch in batches:
            if not batch.num_rows:
                continue
            names = np.stack([batch.column(c).to_numpy() for c in ("c", "slice", "role")])
            bounds = np.append(np.flatnonzero(np.append(True, (names[:, 1:] != names[:, :-1]).any(axis=0))), batch.num_rows)
            for a, b in zip(bounds[:-1], bounds[1:], strict=True):
                c, part, role = names[:, a]
                if cell != (c, part):
                    cell, held, found = (c, part), [], None
                if role == 0:
                    held.append(batch.slice(a, b - a))
                elif held:
                    found = found or _Kept(held)
                    yield from found.ask(batch.slice(a, b - a), limit)

    moved = kept.select(*columns).unionByName(asked.select(*columns)).repartition("c", "slice").sortWithinPartitions("c", "slice", "role", "item")
    return moved.mapInArrow(run, "item long, item2 long")

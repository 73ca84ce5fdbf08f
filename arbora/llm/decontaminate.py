"""Benchmark decontamination by winnowing.

Words are runs of letters and digits (any non-ASCII byte counts as a letter), A-Z lower-cased.
From each window of `window` words the least hash of its k-grams is kept (k = 5, so 6 k-grams in a
window of 10): a span of `window` words that two texts share always shares a kept fingerprint.
Fingerprints of the documents are joined with those of the benchmark; each hit is extended to the
full windows it stands for, which are then compared by two further hashes.  Items shorter than a
window are one window each and are looked up at their own length.

The benchmark is the stated query set: it is taken in blocks of at most `block_bytes` of text.
One block is broadcast at a time, so memory does not follow the benchmark; results of further
blocks are joined by document.

Defined cases: null or empty text has no words and is clean; null item ids are ignored; repeated
items count once; repeated document rows each get their row; empty tables give empty or clean
results; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import text as T
from .frames import settle, table

GRAM = 5
BLOCK_BYTES = 16 << 20
RESULT = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean"
_HITS = "doc_id long, text_hash long, n_words long, spans array<long>, items array<long>"


@dataclass
class Windows:
    """Sorted window hashes of one length, their second hashes and items (all aligned)."""

    width: int
    keys: np.ndarray
    check: np.ndarray
    items: np.ndarray


@dataclass
class Block:
    window: int
    prints: np.ndarray
    full: Windows
    short: list[Windows]


def _windows(words: T.Words, starts: np.ndarray, ids: np.ndarray, width: int) -> Windows:
    keys, check = T.grams(words.hash, width)[starts], T.grams(words.hash, width, 77)[starts]
    rows = np.unique(np.rec.fromarrays([keys, check, ids[words.doc()[starts]]]))
    return Windows(width, rows["f0"].copy(), rows["f1"].copy(), rows["f2"].copy())


def build_block(items: list[tuple[int, str]], window: int = 10) -> Block:
    ids = np.array([x[0] for x in items], np.int64)
    words = T.find_words(*T.buffer(pa.array([x[1] for x in items], pa.string())), T.NOT_ALNUM, lower=True)
    starts = T.valid(words.first, window)
    picked = T.winnow(T.grams(words.hash, GRAM), starts, window - GRAM + 1)
    short = []
    for width in range(1, window):
        one = words.first[:-1][words.counts == width]
        if len(one):
            short.append(_windows(words, one, ids, width))
    return Block(window, np.unique(T.grams(words.hash, GRAM)[picked]), _windows(words, starts, ids, window), short)


def _found(table: np.ndarray, keys: np.ndarray) -> np.ndarray:
    if not len(table):
        return np.zeros(len(keys), bool)
    at = np.searchsorted(table, keys)
    at[at == len(table)] = 0
    return table[at] == keys


def _match(words: T.Words, starts: np.ndarray, w: Windows) -> tuple[np.ndarray, np.ndarray]:
    """(start, item) for every window at the starts that equals one of w's."""
    keys = T.grams(words.hash, w.width)[starts]
    starts = starts[(hit := _found(w.keys, keys))]
    keys = keys[hit]
    if not len(starts):
        return starts, np.zeros(0, np.int64)
    check = T.grams(words.hash, w.width, 77)[starts]
    low, high = np.searchsorted(w.keys, keys), np.searchsorted(w.keys, keys, "right")
    many = high - low
    rows = np.repeat(low - (np.cumsum(many) - many), many) + np.arange(many.sum())
    starts, check = np.repeat(starts, many), np.repeat(check, many)
    same = w.check[rows] == check
    return starts[same], w.items[rows[same]]


def match_words(words: T.Words, block: Block) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, widths and items of all windows of the block that occur in the documents."""
    found = []
    starts = T.valid(words.first, block.window)
    if len(starts) and len(block.prints):
        gram = T.grams(words.hash, GRAM)
        picked = T.winnow(gram, starts, block.window - GRAM + 1)
        distinct = np.unique(picked)
        hot = np.zeros(len(gram), bool)
        hot[distinct[_found(block.prints, gram[distinct])]] = True
        found.append((*_match(words, starts[hot[picked]], block.full), block.window))
    for w in block.short:
        starts = T.valid(words.first, w.width)
        if len(starts):
            found.append((*_match(words, starts, w), w.width))
    if not found:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    return np.concatenate([x[0] for x in found]), np.concatenate([np.full(len(x[0]), x[2]) for x in found]), np.concatenate([x[1] for x in found])


def _union(starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Disjoint spans with the same cover."""
    order = np.argsort(starts, kind="stable")
    starts, ends = starts[order], np.maximum.accumulate(ends[order])
    new = np.ones(len(starts), bool)
    new[1:] = starts[1:] > ends[:-1]
    last = np.append(np.flatnonzero(new)[1:] - 1, len(starts) - 1)
    return starts[new], ends[last]


def digest(items) -> str:
    return hashlib.sha256(",".join(sorted({str(x) for x in items})).encode()).hexdigest()


def find_hits(docs: DataFrame, block, everything: bool) -> DataFrame:
    """Hit spans (word numbers, flat start and end pairs) and items of each document, see _HITS."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = block.value
        for batch in batches:
            for part in T.chunks(batch):
                words = T.find_words(*T.buffer(part.column(1)), T.NOT_ALNUM, lower=True)
                starts, widths, items = match_words(words, known)
                owner = np.searchsorted(words.first, starts, "right") - 1
                order = np.argsort(owner, kind="stable")
                starts, widths, items, owner = starts[order], widths[order], items[order], owner[order]
                spans: list[list[int]] = [[] for _ in range(part.num_rows)]
                names: list[list[int]] = [[] for _ in range(part.num_rows)]
                hit, low = np.unique(owner, return_index=True)
                for d, a, b in zip(hit.tolist(), low.tolist(), [*low[1:].tolist(), len(owner)], strict=False):
                    x, y = _union(starts[a:b] - words.first[d], starts[a:b] + widths[a:b] - words.first[d])
                    spans[d] = np.stack([x, y], 1).ravel().tolist()
                    names[d] = np.unique(items[a:b]).tolist()
                out = pa.RecordBatch.from_arrays(
                    [part.column(0), part.column(2), pa.array(words.counts, pa.int64()), pa.array(spans, pa.list_(pa.int64())), pa.array(names, pa.list_(pa.int64()))],
                    names=["doc_id", "text_hash", "n_words", "spans", "items"],
                )
                yield out if everything else out.take(pa.array(hit, pa.int64()))

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("text_hash")).mapInArrow(run, _HITS)


def summarise(hits: DataFrame) -> DataFrame:
    """RESULT from rows with lists of spans and items, one of each for each block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        none = digest([])
        for batch in batches:
            n_hit, n_items, sha = [], [], []
            for spans, items in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                if not items:
                    n_hit.append(0), n_items.append(0), sha.append(none)
                    continue
                flat = np.array(spans, np.int64).reshape(-1, 2)
                a, b = _union(flat[:, 0], flat[:, 1])
                n_hit.append(int((b - a).sum())), n_items.append(len(set(items))), sha.append(digest(items))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(n_hit, pa.int64()), pa.array(n_items, pa.int64()), pa.array(sha, pa.string()), pa.array([x > 0 for x in n_hit], pa.bool_())],
                names=["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"],
            )

    return hits.select("doc_id", "n_words", "spans", "items").mapInArrow(run, RESULT)


def blocks(benchmark: DataFrame, window: int, block_bytes: int = BLOCK_BYTES) -> Iterator:
    """The benchmark in broadcast blocks of bounded size, one at a time."""
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").where("item_id is not null and text is not null")
    size = items.agg(F.sum(F.octet_length("text")).alias("b"), F.count("*").alias("n")).first()
    n = max(1, math.ceil((size["b"] or 0) / block_bytes), math.ceil(size["n"] / 200_000))
    for i in range(n):
        rows = [(r["item_id"], r["text"]) for r in items.where(F.pmod(F.xxhash64("item_id"), F.lit(n)) == i).collect()]
        yield benchmark.sparkSession.sparkContext.broadcast(build_block(rows, window))


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = 10, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """RESULT for every row."""
    base = more = None
    for block in blocks(benchmark, window, block_bytes):
        found = find_hits(docs, block, everything=base is None)
        if base is None:
            base = found
        else:
            more = found if more is None else more.unionByName(found)
    if more is not None:
        more = more.distinct().groupBy("doc_id", "text_hash").agg(F.flatten(F.collect_list("spans")).alias("more_spans"), F.flatten(F.collect_list("items")).alias("more_items"))
        base = base.alias("b").join(more.alias("m"), F.expr("b.doc_id <=> m.doc_id and b.text_hash = m.text_hash"), "left").selectExpr(
            "b.doc_id", "n_words", "concat(spans, coalesce(more_spans, array())) spans", "concat(items, coalesce(more_items, array())) items"
        )
    return summarise(base)


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, window: int = 10, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """The rows in which no window of the benchmark occurs, columns as they were."""
    at = docs.columns.index("text")

    def clean(block):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            known = block.value
            for batch in batches:
                for part in T.chunks(batch):
                    words = T.find_words(*T.buffer(part.column(at)), T.NOT_ALNUM, lower=True)
                    starts, _, _ = match_words(words, known)
                    keep = np.ones(part.num_rows, bool)
                    keep[np.searchsorted(words.first, starts, "right") - 1] = False
                    yield part.filter(pa.array(keep))

        return run

    out, previous = docs, None
    for block in blocks(benchmark, window, block_bytes):
        if previous is not None:
            out = settle(out, "decontaminated")  # so that a worker holds one block at a time
        out, previous = out.mapInArrow(clean(block), docs.schema), block
    return out


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))

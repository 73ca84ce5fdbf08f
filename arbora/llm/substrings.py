"""Substring deduplication with a log-structured fingerprint index.

A window is `window` consecutive words of one document.  A word goes when a window that covers it
also starts in a document with a smaller id; windows are judged on the input.

Index: documents come in batches of ascending ids, and every batch in buckets by a hash of the id.
A bucket sends one sorted run of hashes for each hash range.  Two passes over the same buckets:

1. Prints.  A print is the least hash of the k-grams in a window (k = 6, so 8 k-grams in a window
   of 13): equal windows have equal prints, and only about two words in nine start one.  The reply
   names the prints that occur in more than one document.
2. Windows.  Only windows whose print is shared send their key, a second hash and the least document
   of the bucket.  A hash range is a log (`Runs`): sorted immutable runs of the windows of earlier
   batches.  Each batch is merge-joined with them, equal keys are verified by the second hash, what
   is new is appended as the batch's run, and runs of like size are compacted.  The reply names the
   first document of each window that several documents hold.

Within a run a print or window stands once, however many documents of the batch hold it, so a
passage of a third of all documents costs one entry a bucket.  `Log` keeps the same runs in a
folder for batches that come later: it has no prints of what is to come, so all windows enter it.

Defined cases: null text has no words; documents shorter than a window lose nothing; rows that
share a doc_id are one document as an origin, and each gets its row; null ids form a document that
is never smaller than another; other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import text as T
from .frames import bucketed, cuts, planned_buckets, range_bits, shared_path, table

GRAM, WINDOW = 6, 13
BUCKET_BYTES = 12 << 20
#: Batches of ascending ids that a table is ingested in.
BATCHES = 4
LAST = np.int64(2**63 - 1)
RESULT = "doc_id long, n_words long, n_removed long, kept_sha256 string"


def _parts(group: pa.Table) -> Iterator[tuple[np.ndarray, T.Words, list[bytes] | None]]:
    """(ids, words) of chunks of a bucket."""
    for batch in group.select(["doc_id", "text"]).to_batches():
        for part in T.chunks(batch):
            ids = part.column(0).fill_null(int(LAST)).to_numpy(zero_copy_only=False)
            yield ids, T.find_words(*T.buffer(part.column(1))), part.column(1)


def _prints(words: T.Words) -> tuple[np.ndarray, np.ndarray]:
    """Window starts and the print of each."""
    starts = T.valid(words.first, WINDOW)
    gram = T.grams(words.hash, GRAM)
    return starts, gram[T.winnow(gram, starts, WINDOW - GRAM + 1)] if len(starts) else np.zeros(0, np.uint64)


def _first_documents(docs: np.ndarray, *keys: np.ndarray) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """Distinct keys (equal in all arrays) in order, the least document of each, and whether it has several."""
    order = np.lexsort((docs, *reversed(keys)))
    keys, docs = [k[order] for k in keys], docs[order]
    new = np.ones(len(docs), bool)
    new[1:] = np.logical_or.reduce([k[1:] != k[:-1] for k in keys])
    low = np.flatnonzero(new)
    high = docs[np.append(low[1:], len(docs)) - 1] if len(low) else docs
    return [k[low] for k in keys], docs[low], docs[low] != high


def _member(table_: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """Whether each key is in a sorted table."""
    if not len(table_):
        return np.zeros(len(keys), bool)
    return table_[np.minimum(np.searchsorted(table_, keys), len(table_) - 1)] == keys


def _find(table_: np.ndarray, checks: np.ndarray, keys: np.ndarray, own: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Whether each key is in a sorted table with the same check, and where; other windows may have the key."""
    hit, at = np.zeros(len(keys), bool), np.searchsorted(table_, keys)
    left = np.arange(len(keys))
    while len(left):
        left = left[at[left] < len(table_)]
        left = left[table_[at[left]] == keys[left]]
        same = checks[at[left]] == own[left]
        hit[left[same]] = True
        left = left[~same]
        at[left] += 1
    return hit, at


class Runs:
    """The log of one hash range: sorted immutable runs of (key, check, first document)."""

    def __init__(self, runs: list[tuple[np.ndarray, np.ndarray, np.ndarray]] | None = None):
        self.runs = list(runs or [])

    def ingest(self, keys: np.ndarray, checks: np.ndarray, docs: np.ndarray) -> np.ndarray:
        """The first document of each entry of a batch, history included; what the log did not know is appended."""
        (k, c), first, _ = _first_documents(docs, keys, checks)
        known = np.zeros(len(k), bool)
        least = first.copy()
        for run, check, low in self.runs:
            hit, at = _find(run, check, k, c)
            known[hit] |= low[at[hit]] <= first[hit]
            least[hit] = np.minimum(least[hit], low[at[hit]])
        if not known.all():
            self.runs.append((k[~known], c[~known], first[~known]))
        return least[_find(k, c, keys, checks)[1]]

    def compact(self, like: float = 2.0) -> None:
        """Merges the last two runs while the older one is less than `like` times as long."""
        while len(self.runs) > 1 and len(self.runs[-2][0]) < like * len(self.runs[-1][0]):
            old, new = self.runs[-2:]
            (k, c), first, _ = _first_documents(np.concatenate([old[2], new[2]]), *[np.concatenate(x) for x in zip(old[:2], new[:2], strict=True)])
            self.runs[-2:] = [(k, c, first)]


def _runs(group: pa.Table, bits: int, keys: np.ndarray, **arrays: np.ndarray) -> pa.Table:
    at = cuts(keys, bits).tolist()
    spans = [(r, a, b) for r, (a, b) in enumerate(zip(at[:-1], at[1:], strict=True)) if b > a]
    bucket = group.column("bucket")[0].as_py()
    columns = {"range": pa.array([r for r, _, _ in spans], pa.int32()), "bucket": pa.array([bucket] * len(spans), pa.int32()), "keys": pa.array([keys[a:b].tobytes() for _, a, b in spans], pa.binary())}
    return pa.table(columns | {k: pa.array([v[a:b].tobytes() for _, a, b in spans], pa.binary()) for k, v in arrays.items()})


def print_runs(dealt: DataFrame, bits: int) -> DataFrame:
    """Runs of prints; `many` tells the prints of several documents of the batch."""

    def run(group: pa.Table) -> pa.Table:
        keys, docs = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
        for ids, words, _ in _parts(group):
            starts, prints = _prints(words)
            owner = ids[np.searchsorted(words.first, starts, "right") - 1]
            if len(prints):  # neighbours mostly share a print
                new = np.ones(len(prints), bool)
                new[1:] = (prints[1:] != prints[:-1]) | (owner[1:] != owner[:-1])
                keys.append(prints[new])
                docs.append(owner[new])
        (found,), _, many = _first_documents(np.concatenate(docs), np.concatenate(keys))
        return _runs(group, bits, found, many=many)

    return dealt.groupBy("bucket").applyInArrow(run, "range int, bucket int, keys binary, many binary")


def shared_prints(runs: DataFrame) -> DataFrame:
    """bucket, keys: prints of the batch that several documents hold."""

    def merge(group: pa.Table) -> pa.Table:
        keys = [np.frombuffer(x, np.uint64) for x in group.column("keys").to_pylist()]
        many = np.concatenate([np.frombuffer(x, np.uint8) for x in group.column("many").to_pylist()])
        flat = np.concatenate(keys)
        order = np.argsort(flat, kind="stable")
        ranked = flat[order]
        same = np.zeros(len(flat), bool)
        same[1:] = ranked[1:] == ranked[:-1]
        shared = many > 0
        back = np.zeros(len(flat), bool)
        back[order] = same | np.append(same[1:], False)
        shared |= back
        ends = np.cumsum([len(x) for x in keys]).tolist()
        spans = [(i, a, b) for i, (a, b) in enumerate(zip([0, *ends[:-1]], ends, strict=True)) if shared[a:b].any()]
        bucket = group.column("bucket").to_pylist()
        return pa.table({"bucket": pa.array([bucket[i] for i, _, _ in spans], pa.int32()), "keys": pa.array([flat[a:b][shared[a:b]].tobytes() for _, a, b in spans], pa.binary())})

    return runs.groupBy("range").applyInArrow(merge, "bucket int, keys binary")


WINDOW_RUNS = "range int, bucket int, keys binary, checks binary, low binary, many binary"
REPLY = "bucket int, keys binary, checks binary, low binary"


def _window_hashes(words: T.Words, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Key and check of the windows from `starts`."""
    return T.grams(words.hash, WINDOW, 5)[starts], T.grams(words.hash, WINDOW, 1013)[starts]


def _bucket_windows(group: pa.Table, prints: np.ndarray | None, bits: int) -> pa.Table:
    keys, checks, docs = [np.zeros(0, np.uint64)], [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
    for ids, words, _ in _parts(group):
        if prints is None:
            starts = T.valid(words.first, WINDOW)
        else:
            starts, own = _prints(words)
            new = np.ones(len(own), bool)
            new[1:] = own[1:] != own[:-1]
            starts = starts[_member(prints, own[new])[np.cumsum(new) - 1]]
        if not len(starts):
            continue
        key, check = _window_hashes(words, starts)
        keys.append(key)
        checks.append(check)
        docs.append(ids[np.searchsorted(words.first, starts, "right") - 1])
    (found, check), low, many = _first_documents(np.concatenate(docs), np.concatenate(keys), np.concatenate(checks))
    return _runs(group, bits, found, checks=check, low=low, many=many)


def window_runs(dealt: DataFrame, shared: DataFrame | None, bits: int) -> DataFrame:
    """Runs of all windows or of those whose print is shared, with the bucket's least document; `many`: it has several."""
    if shared is None:
        return dealt.groupBy("bucket").applyInArrow(lambda group: _bucket_windows(group, None, bits), WINDOW_RUNS)

    def run(group: pa.Table, reply: pa.Table) -> pa.Table:
        prints = np.unique(np.concatenate([np.frombuffer(x, np.uint64) for x in reply.column("keys").to_pylist()] or [np.zeros(0, np.uint64)]))
        if not group.num_rows or not len(prints):
            return pa.table({"range": pa.array([], pa.int32()), "bucket": pa.array([], pa.int32()), **{k: pa.array([], pa.binary()) for k in ("keys", "checks", "low", "many")}})
        return _bucket_windows(group, prints, bits)

    return dealt.groupBy("bucket").cogroup(shared.groupBy("bucket")).applyInArrow(run, WINDOW_RUNS)


def _arrays(rows: list[dict], name: str, dtype) -> list[np.ndarray]:
    return [np.frombuffer(r[name], dtype) for r in rows]


def _ingest(index: Runs, rows: list[dict]) -> list[dict]:
    """Replies to the buckets of one batch of a range."""
    if not rows:
        return []
    keys, checks = _arrays(rows, "keys", np.uint64), _arrays(rows, "checks", np.uint64)
    low, many = np.concatenate(_arrays(rows, "low", np.int64)), np.concatenate(_arrays(rows, "many", bool))
    first = index.ingest(np.concatenate(keys), np.concatenate(checks), low)
    late = many | (low > first)
    out, a = [], 0
    for r, k, c in zip(rows, keys, checks, strict=True):
        pick = late[a : a + len(k)]
        if pick.any():
            out.append({"bucket": r["bucket"], "keys": k[pick].tobytes(), "checks": c[pick].tobytes(), "low": first[a : a + len(k)][pick].tobytes()})
        a += len(k)
    return out


def _reply_table(rows: list[dict], **more: pa.DataType) -> pa.Table:
    kinds = {"bucket": pa.int32(), "keys": pa.binary(), "checks": pa.binary(), "low": pa.binary()}
    return pa.table({k: pa.array([r[k] for r in rows], t) for k, t in (more | kinds).items()})


def first_documents(runs: DataFrame, per: int) -> DataFrame:
    """REPLY: windows of a bucket that begin in an earlier document, and the first one; `per` buckets make a batch."""

    def merge(group: pa.Table) -> pa.Table:
        batches: dict[int, list[dict]] = {}
        for r in group.to_pylist():
            batches.setdefault(r["bucket"] // per, []).append(r)
        index, out = Runs(), []
        for b in sorted(batches):
            out += _ingest(index, batches.pop(b))
            index.compact()
        return _reply_table(out)

    return runs.groupBy("range").applyInArrow(merge, REPLY)


def removed_words(ids: np.ndarray, words: T.Words, keys: np.ndarray, checks: np.ndarray, low: np.ndarray) -> np.ndarray:
    """Words of a chunk that lie in a window whose first document is smaller than their own."""
    starts = T.valid(words.first, WINDOW)
    if not len(starts) or not len(keys):
        return np.zeros(len(words.starts), bool)
    hit, at = _find(keys, checks, *_window_hashes(words, starts))
    starts, at = starts[hit], at[hit]
    later = low[at] < ids[np.searchsorted(words.first, starts, "right") - 1]
    return T.covered(starts[later], WINDOW, len(words.starts))


def remove_repeats(dealt: DataFrame, reply: DataFrame) -> DataFrame:
    """doc_id, n_words, n_removed, kept text as a digest and as words joined by one space."""

    def run(group: pa.Table, found: pa.Table) -> pa.Table:
        rows = found.to_pylist()
        keys, checks, low = (np.concatenate([np.zeros(0, t), *_arrays(rows, k, t)]) for k, t in (("keys", np.uint64), ("checks", np.uint64), ("low", np.int64)))
        order = np.argsort(keys, kind="stable")
        keys, checks, low = keys[order], checks[order], low[order]
        n_words, n_removed, kept = [], [], []
        for ids, words, column in _parts(group):
            gone = removed_words(ids, words, keys, checks, low)
            counts = T.per_document(gone, words.first)
            n_words += words.counts.tolist()
            n_removed += counts.tolist()
            for raw, a, b, n in zip(T.texts(column), words.first[:-1].tolist(), words.first[1:].tolist(), counts.tolist(), strict=True):
                own = raw.split()
                kept.append(b" ".join(compress(own, (~gone[a:b]).tolist()) if n else own))
        return pa.table(
            {
                "doc_id": group.column("doc_id"),
                "n_words": pa.array(n_words, pa.int64()),
                "n_removed": pa.array(n_removed, pa.int64()),
                "kept_sha256": pa.array([hashlib.sha256(x).hexdigest() for x in kept], pa.string()),
                "kept": pa.array([x.decode(errors="replace") for x in kept], pa.string()),
            }
        )

    return dealt.groupBy("bucket").cogroup(reply.groupBy("bucket")).applyInArrow(run, RESULT + ", kept string")


def ascending(docs: DataFrame, n: int, batches: int) -> tuple[DataFrame, int, int]:
    """doc_id, text and bucket, the buckets of a batch and of all: a later batch has no smaller id than an earlier one.

    Cuts between batches are approximate quantiles of the ids; null ids are in the last batch.
    """
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    between = sorted({int(x) for x in plain.approxQuantile("doc_id", [i / batches for i in range(1, batches)], 0.01)}) if batches > 1 else []
    per = max(1, -(-n // (len(between) + 1)))
    batch = sum((F.coalesce(F.col("doc_id") >= x, F.lit(True)).cast("int") for x in between), F.lit(0))
    bucket = batch * per + F.pmod(F.xxhash64("doc_id"), F.lit(per)).cast("int")
    return plain.withColumn("bucket", bucket.cast("int")).repartition(per * (len(between) + 1), "bucket"), per, per * (len(between) + 1)


def dedup_substrings(docs: DataFrame, bucket_bytes: int = BUCKET_BYTES, batches: int = BATCHES) -> DataFrame:
    dealt, per, n = ascending(docs, planned_buckets(docs, bucket_bytes), batches)
    bits = range_bits(n)
    shared = shared_prints(print_runs(dealt, bits)).repartition(n, "bucket")
    first = first_documents(window_runs(dealt, shared, bits), per).repartition(n, "bucket")
    return remove_repeats(dealt, first)


class Log:
    """Incremental use: the runs of every hash range in a folder, one folder of Parquet for each batch.

    Batches must come in an order in which later ones have larger ids.  A run is written once and
    never changed.  `ingest` sends the packed runs of a range to the batch's runs of that range;
    `compact` replaces the live runs by one.  `bits` (2**bits ranges) holds for the log's life.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, bits: int = 8):
        self.spark, self.path, self.bits = spark, path or shared_path(spark, "window-log"), bits
        self.runs: list[str] = []
        self.written = 0

    def _new(self, kind: str) -> str:
        """A folder that no run had before, compacted ones included."""
        self.written += 1
        return f"{self.path}/{kind}-{self.written:06d}"

    def _history(self) -> DataFrame:
        """range, place, keys, checks, low: rows of all live runs."""
        schema = "range int, place int, " + REPLY
        if not self.runs:
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).parquet(*self.runs).where("bucket is null")

    def ingest(self, batch: DataFrame, bucket_bytes: int = BUCKET_BYTES) -> DataFrame:
        """doc_id, n_words, n_removed, kept_sha256, kept of the batch against itself and all before it."""
        n = planned_buckets(batch, bucket_bytes)
        dealt = bucketed(batch, n)
        place = self.written

        def merge(new: pa.Table, old: pa.Table) -> pa.Table:
            index = Runs(_held(old))
            before = len(index.runs)
            out = [{"range": None, "place": None} | r for r in _ingest(index, new.to_pylist())]
            for k, c, low in index.runs[before:]:
                out.append({"range": new.column("range")[0].as_py(), "place": place, "bucket": None, "keys": k.tobytes(), "checks": c.tobytes(), "low": low.tobytes()})
            return _reply_table(out, range=pa.int32(), place=pa.int32())

        path = self._new("run")
        merged = window_runs(dealt, None, self.bits).groupBy("range").cogroup(self._history().groupBy("range"))
        merged.applyInArrow(merge, "range int, place int, " + REPLY).write.parquet(path)
        self.runs.append(path)
        reply = self.spark.read.schema("range int, place int, " + REPLY).parquet(path).where("bucket is not null")
        return remove_repeats(dealt, reply.select("bucket", "keys", "checks", "low").repartition(n, "bucket"))

    def compact(self) -> None:
        def merge(group: pa.Table) -> pa.Table:
            index = Runs(_held(group))
            index.compact(float("inf"))
            return _reply_table([{"range": group.column("range")[0].as_py(), "place": 0, "bucket": None, "keys": k.tobytes(), "checks": c.tobytes(), "low": low.tobytes()} for k, c, low in index.runs], range=pa.int32(), place=pa.int32())

        if len(self.runs) > 1:
            path = self._new("compact")
            self._history().groupBy("range").applyInArrow(merge, "range int, place int, " + REPLY).write.parquet(path)
            self.runs = [path]


def _held(rows: pa.Table) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """The runs of one range, oldest first."""
    held = sorted(rows.to_pylist(), key=lambda r: r["place"])
    return list(zip(_arrays(held, "keys", np.uint64), _arrays(held, "checks", np.uint64), _arrays(held, "low", np.int64), strict=True))


def op8_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_substrings(table(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_removed", "kept_sha256")

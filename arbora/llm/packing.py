"""Packing of token sequences by Karmarkar-Karp multiway differencing.

A document's ids (with a final separator) are cut into full windows of `capacity`, which need no
padding, and a rest.  Rests are gathered in groups of bounded size.  A few rests give up small
pieces in powers of two ("fillers"), then the group is packed into k = ceil(sum / capacity)
windows: every item starts as a partial partition (one load and k - 1 empty ones), the two
partial partitions with the largest imbalance merge again and again with opposing order, and the
loads end nearly equal.  When a window comes out above the capacity, k rises and the group is
packed anew.

Nothing is shuffled: packing is local to a partition, memory is bounded by the group, and a lost
task repeats with the same result.  Null text: empty, so the separator alone.  Empty table: no
rows.  Rows that share a doc_id are packed one by one.  Extra columns are ignored.
"""

from __future__ import annotations

import heapq
import json
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession

from . import text as T
from .frames import table

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


class Encoder:
    """Ids of whole texts.  Words between ASCII spaces are encoded once and kept by their hash.

    The vocabulary drops white space and never merges across it, so the ids of a text are the
    ids of its words in order.  Words in Latin letters are lower-cased and split here by the
    vocabulary's own pattern and only merged by its model; all others take its whole chain.
    """

    SLOTS = 20
    POOL = 1 << 22

    def __init__(self, path: str, end_id: int):
        import regex
        from tokenizers import Regex, Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_padding()
        self.tokenizer.no_truncation()
        self.end_id = end_id
        spec = json.loads(self.tokenizer.to_str())
        # the short way holds only for this chain of normalising and splitting
        steps = [x["type"] for x in (spec.get("normalizer") or {}).get("normalizers", [])]
        split = [x for x in (spec.get("pre_tokenizer") or {}).get("pretokenizers", []) if x["type"] == "Split"]
        self.short = steps == ["NFC", "Replace", "Lowercase"] and len(split) == 1 and split[0]["behavior"] == "Removed" and spec["model"].get("end_of_word_suffix") == "</w>" and all(x["content"].startswith("<|") for x in spec["added_tokens"])
        if self.short:
            self.beyond = regex.compile("[^\\u0001-\\u012f\\u0131-\\u017f]|<[|]")
            self.pieces = regex.compile(split[0]["pattern"]["Regex"])
            self.merger = Tokenizer(self.tokenizer.model)
            self.merger.pre_tokenizer = pre_tokenizers.Split(Regex(" "), "removed")
            shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
            hidden = [i for i in range(256) if i not in set(shown)]
            self.printable = {i: chr(i) for i in shown} | {x: chr(256 + n) for n, x in enumerate(hidden)}
            self.last = np.zeros(self.tokenizer.get_vocab_size(), bool)
            for token, i in self.tokenizer.get_vocab().items():
                self.last[i] = token.endswith("</w>")
        self._reset()

    def _reset(self) -> None:
        self.keys = np.zeros(1 << self.SLOTS, np.uint64)
        self.at = np.zeros(1 << self.SLOTS, np.int64)
        self.many = np.zeros(1 << self.SLOTS, np.int32)
        self.pool = np.empty(1 << 20, np.uint32)
        self.pool[0] = self.end_id
        self.used = 1

    def _learn(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Encode words; where each one's ids begin in the pool, and how many there are."""
        pieces, owner, slow = [], [], []
        lowered = b" ".join(words).decode(errors="replace")
        if self.short and not self.beyond.search(lowered):
            lowered = lowered.lower().split(" ")
        else:
            lowered = [None if not self.short or self.beyond.search(x) else x.lower() for x in (w.decode(errors="replace") for w in words)]
        for n, low in enumerate(lowered):
            if low is None:
                slow.append(n)
            elif low.isalpha():
                pieces.append(low)
                owner.append(n)
            else:
                found = self.pieces.findall(low)
                pieces += found
                owner += [n] * len(found)
        ids = np.zeros(0, np.uint32)
        owners = np.zeros(0, np.int64)
        if pieces:
            texts = [" ".join(pieces[i : i + 500]) for i in range(0, len(pieces), 500)]
            texts = [x if x.isascii() else x.encode().decode("latin-1").translate(self.printable | {32: " "}) for x in texts]
            ids = np.concatenate([np.array(e.ids, np.uint32) for e in self.merger.encode_batch_fast(texts, add_special_tokens=False)])
            ends = np.flatnonzero(self.last[ids])
            if len(ends) != len(pieces):
                raise ValueError("the vocabulary does not end each piece with one final token")
            owners = np.repeat(np.array(owner), np.diff(ends, prepend=-1))
        if slow:
            more = [e.ids for e in self.tokenizer.encode_batch_fast([words[n].decode(errors="replace") for n in slow], add_special_tokens=False)]
            ids = np.concatenate([ids, np.array([i for x in more for i in x], np.uint32)])
            owners = np.concatenate([owners, np.repeat(np.array(slow), [len(x) for x in more])])
            order = np.argsort(owners, kind="stable")
            ids, owners = ids[order], owners[order]
        counts = np.bincount(owners, minlength=len(words))
        while self.used + len(ids) > len(self.pool):
            self.pool = np.concatenate([self.pool, np.empty_like(self.pool)])
        self.pool[self.used : self.used + len(ids)] = ids
        begin = self.used + np.cumsum(counts) - counts
        self.used += len(ids)
        return begin, counts

    def encode(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids, a document's separator last, and the offsets of the documents in them."""
        words = T.find_words(*T.buffer(column))
        if self.used > self.POOL:
            self._reset()
        slot = (words.hash >> np.uint64(64 - self.SLOTS)).astype(np.int64)
        at, many = self.at[slot], self.many[slot].astype(np.int64)
        missing = np.flatnonzero(self.keys[slot] != words.hash)
        if len(missing):
            _, one, back = np.unique(words.hash[missing], return_index=True, return_inverse=True)
            one = missing[one]
            raw = words.data.tobytes()
            begin, counts = self._learn([raw[a:b] for a, b in zip(words.starts[one].tolist(), words.ends[one].tolist(), strict=True)])
            at[missing], many[missing] = begin[back], counts[back]
            self.keys[slot[one]], self.at[slot[one]], self.many[slot[one]] = words.hash[one], begin, counts
        at = np.insert(at, words.first[1:], 0)
        many = np.insert(many, words.first[1:], 1)
        ends = np.cumsum(many)
        ids = self.pool[np.repeat(at - ends + many, many) + np.arange(ends[-1] if len(ends) else 0)]
        docs = words.first + np.arange(len(words.first))
        return ids, np.concatenate(([0], ends))[docs]


_encoders: dict[tuple[str, int], Encoder] = {}


def encoder(path: str, end_id: int) -> Encoder:
    """One encoder for each worker process; its kept words change no result."""
    if (path, end_id) not in _encoders:
        _encoders[path, end_id] = Encoder(path, end_id)
    return _encoders[path, end_id]


def differencing(sizes: list[int], k: int) -> list[list[int]]:
    """Karmarkar-Karp for k parts: item numbers of each part, loads nearly equal.

    A state is the sorted loads of k parts (relative to the least) with their items.  Zero loads
    are not stored: a state keeps only the parts that hold something above the least load.
    """
    heap: list[tuple[int, int, list[tuple[int, list[int]]], list[list[int]]]] = []
    for n, size in enumerate(sizes):
        heapq.heappush(heap, (-size, n, [(size, [n])], []))
    serial = len(sizes)
    while len(heap) > 1:
        _, _, a, base_a = heapq.heappop(heap)
        _, _, b, base_b = heapq.heappop(heap)
        if len(a) + len(b) + len(base_a) + len(base_b) <= k and not base_a and not base_b:
            parts = a + b  # the empty parts of one take all that the other holds
            rest: list[list[int]] = []
        else:
            full_a = a + [(0, x) for x in base_a] + [(0, []) for _ in range(k - len(a) - len(base_a))]
            full_b = b + [(0, x) for x in base_b] + [(0, []) for _ in range(k - len(b) - len(base_b))]
            parts = [(x[0] + y[0], x[1] + y[1]) for x, y in zip(full_a, reversed(full_b), strict=True)]
            least = min(p[0] for p in parts)
            parts, rest = [(p[0] - least, p[1]) for p in parts if p[0] > least], [p[1] for p in parts if p[0] == least and p[1]]
        parts.sort(key=lambda p: -p[0])
        serial += 1
        spread = parts[0][0] - (parts[-1][0] if len(parts) == k else 0) if parts else 0
        heapq.heappush(heap, (-spread, serial, parts, rest))
    if not heap:
        return []
    _, _, parts, rest = heap[0]
    return [p[1] for p in parts] + rest


def pack_group(items: list[tuple[int, int, int]], capacity: int, fillers: int) -> list[list[tuple[int, int, int]]]:
    """items: (document, start, length).  Windows of such pieces, none longer than the capacity.

    fillers: how many rests for each 100 windows give up small pieces, which even out the loads.
    """
    total = sum(x[2] for x in items)
    k = -(-total // capacity)
    pieces: list[tuple[int, int, int]] = []
    givers = fillers * k // 100
    for n, (doc, start, length) in enumerate(sorted(items, key=lambda x: -x[2])):
        step = capacity >> 5
        while n < givers and step and length > 2 * step:
            pieces.append((doc, start, step))
            start, length, step = start + step, length - step, step >> 2
        pieces.append((doc, start, length))
    while True:
        parts = differencing([x[2] for x in pieces], k)
        if all(sum(pieces[i][2] for i in p) <= capacity for p in parts):
            return [[pieces[i] for i in p] for p in parts if p]
        k += 1


def pack_ids(documents: Iterable[tuple[int, np.ndarray]], capacity: int = 2048, windows: int = 24, fillers: int = 200, slack: int = 4) -> Iterator[tuple[int, int, int, int, int, int, int]]:
    """(doc_id, start, length, crc32, doc_tokens, window number, offset) for arrays of ids.

    A group is closed when its rests fill `windows` windows but for `slack` ids each: the rest
    that would go beyond is cut there, and what is left of it opens the next group.
    """
    window, room = 0, windows * (capacity - slack)
    held: list[tuple[int, int, int]] = []
    kept: list[tuple[int, int, int, bytes]] = []
    free = room

    def flush():
        nonlocal window
        for pieces in pack_group(held, capacity, fillers):
            at = 0
            for n, start, length in pieces:
                doc_id, tokens, base, raw = kept[n]
                yield doc_id, start, length, zlib.crc32(raw[4 * (start - base) : 4 * (start - base + length)]), tokens, window, at
                at += length
            window += 1
        held.clear()
        kept.clear()

    for doc_id, ids in documents:
        tokens = len(ids)
        full = tokens // capacity * capacity
        for i in range(0, full, capacity):
            yield doc_id, i, capacity, zlib.crc32(ids[i : i + capacity].tobytes()), tokens, window, 0
            window += 1
        start, rest = full, ids[full:].astype("<u4").tobytes()
        while start < tokens:
            length = min(tokens - start, free)
            held.append((len(kept), start, length))
            kept.append((doc_id, tokens, full, rest))
            start, free = start + length, free - length
            if not free:
                yield from flush()
                free = room
    if held:
        yield from flush()


def pack_documents(docs: DataFrame, tokenizer_path: str, capacity: int = 2048, end_id: int = 1, windows: int = 24) -> DataFrame:
    """One row per piece, see PIECES.  sequence_id holds the partition in its high bits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = encoder(tokenizer_path, end_id)
        high = TaskContext.get().partitionId() << 36

        def ids():
            for batch in batches:
                for part in T.chunks(batch):
                    ids, offsets = known.encode(part.column(1))
                    for doc_id, a, b in zip(part.column(0).to_pylist(), offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
                        yield doc_id, ids[a:b]

        rows: list[tuple] = []
        schema = pa.schema([(c.split()[0], pa.int64()) for c in PIECES.split(", ")])
        for row in pack_ids(ids(), capacity, windows):
            rows.append(row)
            if len(rows) == 20_000:
                yield _batch(rows, high, schema)
                rows = []
        if rows:
            yield _batch(rows, high, schema)

    return docs.selectExpr("cast(doc_id as bigint) doc_id", "text").mapInArrow(run, PIECES)


def _batch(rows: list[tuple], high: int, schema: pa.Schema) -> pa.RecordBatch:
    columns = [list(c) for c in zip(*rows, strict=True)]
    columns[5] = [high + x for x in columns[5]]
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], schema=schema)


def default_tokenizer() -> str:
    from arbora import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"), default_tokenizer())

"""Vectorised word and n-gram hashing over Arrow text columns (numpy, no per-word Python objects).

All functions work on whole texts.  A chunk of documents is one byte buffer with document
offsets; words are found with a byte table, hashed with a polynomial over the bytes and mixed.
Null texts count as empty ones.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_trim = getattr(ctypes.CDLL(None), "malloc_trim", None)

#: Bytes that end a word: white space x20, x09-x0D.
SPACE = np.zeros(256, bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
#: Bytes that end a word of letters and digits once A-Z are lower-cased.
NOT_ALNUM = np.zeros(256, bool)
NOT_ALNUM[:0x30] = True
NOT_ALNUM[0x3A:0x61] = True
NOT_ALNUM[0x7B:0x80] = True
#: A-Z to a-z, all other bytes unchanged.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32

_TABLE = np.random.Generator(np.random.PCG64(20240229)).integers(1, 2**64 - 1, 256, np.uint64) | np.uint64(1)
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_BLOCK = 1 << 19
_powers: list[np.ndarray] = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers[0]) < n:
        size = max(n, _BLOCK + 65536)
        for i, base in enumerate((_BASE, _INVERSE)):
            steps = np.full(size, base, np.uint64)
            steps[0] = 1
            _powers[i] = np.multiply.accumulate(steps)
    return _powers[0], _powers[1]


def mix(h: np.ndarray, seed: int = 0) -> np.ndarray:
    """Avalanche of 64-bit values (a public finaliser), wrapped multiplication intended."""
    h = h + np.uint64(seed)
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


@dataclass
class Words:
    """Words of a chunk: byte spans, hashes, and first[d] = index of document d's first word."""

    data: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    hash: np.ndarray
    first: np.ndarray

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def doc(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), self.counts)


def chunks(batch: pa.RecordBatch, column: str = "text", limit: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Slices of a batch with about `limit` text bytes each; a longer document is a slice alone.

    Behind the last one free memory goes back to the system: workers are used again by later
    stages, beside the memory of their executor.
    """
    if not batch.num_rows:
        return
    sizes = pc.fill_null(pc.binary_length(batch.column(batch.schema.get_field_index(column))), 0).to_numpy(zero_copy_only=False)
    low, total = 0, 0
    for i, size in enumerate(sizes):
        if i > low and total + size > limit:
            yield batch.slice(low, i - low)
            low, total = i, 0
        total += int(size)
    yield batch.slice(low)
    release()


def release() -> None:
    """Give memory that arrays have left to the system, where the C library can."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def buffer(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts one after the other, and offsets of the documents."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2] or b"", np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def texts(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of each text."""
    data, offsets = buffer(column)
    raw = data.tobytes()
    return [raw[a:b] for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)]


def find_words(data: np.ndarray, offsets: np.ndarray, breaks: np.ndarray = SPACE, lower: bool = False, hashes: bool = True) -> Words:
    if lower:
        data = LOWER[data]
    inside = ~breaks[data]
    begin, finish = inside.copy(), inside.copy()
    if len(data):
        begin[1:] &= ~inside[:-1]
        finish[:-1] &= ~inside[1:]
        edges = offsets[(offsets > 0) & (offsets < len(data))]
        begin[edges] = inside[edges]
        finish[edges - 1] = inside[edges - 1]
    starts = np.flatnonzero(begin)
    ends = np.flatnonzero(finish) + 1
    first = np.searchsorted(starts, offsets)
    return Words(data, starts, ends, word_hashes(data, starts, ends) if hashes else np.zeros(0, np.uint64), first)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    out, i = np.empty(len(starts), np.uint64), 0
    while i < len(starts):
        low = starts[i]
        j = max(i + 1, int(np.searchsorted(starts, low + _BLOCK)))
        high = ends[j - 1]
        power, inverse = _power_tables(int(high - low) + 1)
        sums = np.zeros(high - low + 1, np.uint64)
        np.cumsum(_TABLE[data[low:high]] * power[: high - low], out=sums[1:])
        a, b = starts[i:j] - low, ends[i:j] - low
        out[i:j] = (sums[b] - sums[a]) * inverse[a] + (b - a).astype(np.uint64)
        i = j
    return mix(out)


def hash_word(word: bytes) -> int:
    """The hash that find_words gives to one word."""
    data = np.frombuffer(word, np.uint8)
    return int(word_hashes(data, np.array([0]), np.array([len(data)]))[0])


def grams(hashes: np.ndarray, k: int, seed: int = 0) -> np.ndarray:
    """Hash of words i..i+k-1 for each i; windows that cross documents are included, see valid()."""
    n = len(hashes) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    base = np.uint64((0xD6E8FEB86659FD93 + 2 * seed) | 1)
    out = hashes[k - 1 :].copy()
    for j in range(k - 2, -1, -1):
        out = out * base + hashes[j : j + n]
    return mix(out, k + seed)


def valid(first: np.ndarray, k: int) -> np.ndarray:
    """Starts i of windows of k words that lie in one document."""
    total = int(first[-1])
    if total < k:
        return np.zeros(0, np.int64)
    ok = np.ones(total - k + 1, bool)
    inner = first[1:-1]
    for j in range(1, k):  # a document that begins at i + j cuts the window
        cut = inner - j
        ok[cut[(cut >= 0) & (cut < len(ok))]] = False
    return np.flatnonzero(ok)


def winnow(gram: np.ndarray, starts: np.ndarray, span: int) -> np.ndarray:
    """For each start of a run of `span` k-grams, the position of the run's least hash."""
    if not len(starts):
        return np.zeros(0, np.int64)
    view = np.lib.stride_tricks.sliding_window_view(gram, span)
    if len(starts) == len(view):
        return starts + view.argmin(axis=1)
    return starts + view[starts].argmin(axis=1)


def covered(starts: np.ndarray, width, total: int) -> np.ndarray:
    """Which of `total` words lie in a window of `width` words from one of the starts."""
    steps = np.zeros(total + 1, np.int64)
    np.add.at(steps, starts, 1)
    np.add.at(steps, starts + width, -1)
    return np.cumsum(steps[:-1]) > 0


def per_document(flags: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Number of set flags for each document."""
    sums = np.concatenate(([0], np.cumsum(flags, dtype=np.int64)))
    return sums[first[1:]] - sums[first[:-1]]

"""Language-model scoring: hashed maximum entropy over word classes, counts within classes.

P(word | history) = P(class | history) P(word | class).  The class of a word follows from its
ending and length; endings are clustered by the endings around them (random-indexing sketches,
k-means), the end of a text is a class of its own.  P(class | history) is a softmax whose features
are hashed: the word before, its ending, the word two before (skip) and the classes of both.
P(word | class) is an additively smoothed count of the whole training corpus.

Counts: texts are dealt into buckets; each bucket sends one sorted run of word hashes with counts
for each hash range; the runs of a range are merged, and every bucket gets the global counts of
its own words back, so neither vocabulary nor counts are ever gathered in one place or broadcast.
A frequent word costs one entry a bucket, however many texts hold it.

Training: the classes are learned from all training documents.  Then come `rounds` rounds, each over
its own hash slice of the training documents; together the slices are all of them.  Each task makes
gradient steps from the shared weights; the results are averaged by tokens, block by block.

Defined cases: null text is empty and scores its end alone; no training document: N = V = 0 and
the base is log10(0.1 / 0.1) = 0 a token; repeated rows each get their row; other columns are
ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import text as T
from .frames import bucketed, cuts, held_out, planned_buckets, range_bits, sum_arrays, table, text_bytes

CLASSES = 32
ENDING_BITS, ENDING_DIM = 12, 32
TABLE_BITS = 14
BLOCKS = 16
SMOOTH = 0.1
BUCKET_BYTES = 12 << 20
TASK_BYTES = 24 << 20
END = np.uint64(0x5E17E5E17E5E17E5)
END_CLASS = 0
NO_WORD = np.uint64(0x0B0B0B0B0B0B0B0B)


@dataclass
class Model:
    classes: np.ndarray  # class of each hashed ending
    weights: np.ndarray  # hashed feature x class
    bias: np.ndarray


@dataclass
class Tokens:
    """Tokens of a chunk, an end after each text: hash, ending row, and text bounds."""

    hash: np.ndarray
    ending: np.ndarray
    first: np.ndarray


def tokens(column: pa.Array) -> Tokens:
    words = T.find_words(*T.buffer(column), T.SPACE, lower=True)
    last = words.ends - 1
    value = np.zeros(len(last), np.uint64)
    for back in range(3):
        inside = last - back >= words.starts
        value = value * np.uint64(257) + np.where(inside, words.data[np.maximum(last - back, 0)].astype(np.uint64) + np.uint64(1), np.uint64(0))
    value = value * np.uint64(5) + np.minimum(words.ends - words.starts, 4).astype(np.uint64)
    ending = (T.mix(value) >> np.uint64(64 - ENDING_BITS)).astype(np.int64)
    at = words.first[1:]
    return Tokens(np.insert(words.hash, at, END), np.insert(ending, at, -1), words.first + np.arange(len(words.first)))


def word_classes(t: Tokens, classes: np.ndarray) -> np.ndarray:
    return np.where(t.ending < 0, END_CLASS, classes[t.ending])


def _before(values: np.ndarray, first: np.ndarray, step: int, blank) -> np.ndarray:
    """The value `step` tokens earlier in the same text."""
    out = np.full(len(values), blank, values.dtype)
    out[step:] = values[:-step] if len(values) > step else values[:0]
    starts = first[:-1]
    for j in range(step):
        at = starts + j
        out[at[at < first[1:]]] = blank
    return out


def feature_rows(t: Tokens, cls: np.ndarray) -> np.ndarray:
    """Hashed rows of the four features of each token."""
    one, two = _before(t.hash, t.first, 1, NO_WORD), _before(t.hash, t.first, 2, NO_WORD)
    ending = _before(t.ending, t.first, 1, -2).astype(np.uint64)
    c1, c2 = _before(cls, t.first, 1, CLASSES).astype(np.uint64), _before(cls, t.first, 2, CLASSES).astype(np.uint64)
    keys = (T.mix(one, 1), T.mix(ending, 2), T.mix(two, 3), T.mix(c1 * np.uint64(CLASSES + 1) + c2, 4))
    return np.stack([(k >> np.uint64(64 - TABLE_BITS)).astype(np.int64) for k in keys], axis=1)


def _raw(rows: np.ndarray, model: Model) -> np.ndarray:
    """Logits of every class, the largest 0."""
    z = model.bias + model.weights[rows[:, 0]]
    for j in range(1, rows.shape[1]):
        z += model.weights[rows[:, j]]
    z -= z.max(axis=1, keepdims=True)
    return z


def class_shares(rows: np.ndarray, model: Model, block: int = 4096) -> np.ndarray:
    """Probability of every class."""
    out = np.empty((len(rows), len(model.bias)), np.float32)
    for low in range(0, len(rows), block):
        z = _raw(rows[low : low + block], model)
        np.exp(z, out=z)
        np.divide(z, z.sum(axis=1, keepdims=True), out=out[low : low + block])
    return out


def log_class(rows: np.ndarray, cls: np.ndarray, model: Model, block: int = 8192) -> np.ndarray:
    """Natural log probability of each token's class, in blocks that stay in a core's cache."""
    out = np.empty(len(cls))
    for low in range(0, len(cls), block):
        z, c = _raw(rows[low : low + block], model), cls[low : low + block]
        own = z[np.arange(len(c)), c]
        np.exp(z, out=z)
        out[low : low + block] = own - np.log(z.sum(axis=1))
    return out


def _slice(docs: DataFrame, n: int, slices: int) -> DataFrame:
    return docs.where(F.pmod(F.xxhash64(F.col("doc_id"), F.lit(31)), F.lit(slices)) == n)


def _emit(arrays: list[np.ndarray], dtype=np.float32) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(range(len(arrays)), pa.int32()), pa.array([np.ascontiguousarray(a, dtype).tobytes() for a in arrays], pa.binary())], names=["block", "data"])


def learn_classes(docs: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Class of each hashed ending, and how many tokens each ending has; sums are whole numbers, exact in any order."""
    rows = 1 << ENDING_BITS
    h = T.mix(np.arange(rows + 1, dtype=np.uint64), 9)
    place = np.stack([((h >> np.uint64(8 * j)) % np.uint64(ENDING_DIM)).astype(np.int64) for j in range(4)], axis=1)
    sign = np.stack([np.where((h >> np.uint64(40 + j)) & np.uint64(1), 1.0, -1.0) for j in range(4)], axis=1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        context, counts = np.zeros((rows, 2 * ENDING_DIM), np.float64), np.zeros(rows + 1)
        for batch in batches:
            for part in T.chunks(batch, limit=1 << 20):
                t = tokens(part.column(0))
                e = np.where(t.ending < 0, rows, t.ending)
                at = np.concatenate([e[1:, None] * (2 * ENDING_DIM) + place[e[:-1]], e[:-1, None] * (2 * ENDING_DIM) + ENDING_DIM + place[e[1:]]])
                sums = np.bincount(at.ravel(), np.concatenate([sign[e[:-1]], sign[e[1:]]]).ravel(), (rows + 1) * 2 * ENDING_DIM)
                context += sums.reshape(rows + 1, -1)[:rows]
                counts += np.bincount(e, minlength=rows + 1)
        yield _emit([context, counts], np.float64)

    found = sum_arrays(docs.select("text").mapInArrow(run, "block int, data binary"), np.float64, 2)
    if not found:
        return np.ones(rows, np.int64), np.zeros(rows + 1)
    context, counts = found[0].reshape(rows, -1), found[1]
    points = context / np.maximum(np.linalg.norm(context, axis=1, keepdims=True), 1e-9)
    weight = counts[:rows]
    centres = points[np.argsort(-weight, kind="stable")[: CLASSES - 1]]
    for _ in range(12):
        near = (points @ centres.T).argmax(axis=1)
        for c in range(len(centres)):
            v = (points[near == c] * np.sqrt(weight[near == c])[:, None]).sum(axis=0)
            if (n := np.linalg.norm(v)) > 0:
                centres[c] = v / n
    return (points @ centres.T).argmax(axis=1) + 1, counts


def gradient_round(docs: DataFrame, model: Model, rate: float, batch_tokens: int = 16_384) -> Model:
    """One round: local steps in every task, then the mean of the weights by tokens."""
    known = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = known.value
        mine = Model(m.classes, m.weights.copy(), m.bias.copy())
        scale = np.full(len(mine.weights), 1e-2, np.float32)
        seen = 0
        for batch in batches:
            for part in T.chunks(batch, limit=1 << 20):
                t = tokens(part.column(0))
                cls = word_classes(t, m.classes)
                rows = feature_rows(t, cls)
                for low in range(0, len(cls), batch_tokens):
                    r, y = rows[low : low + batch_tokens], cls[low : low + batch_tokens]
                    g = class_shares(r, mine)
                    g[np.arange(len(y)), y] -= 1
                    flat = r.ravel().astype(np.uint16)  # rows below 2**TABLE_BITS: a radix sort
                    order = np.argsort(flat, kind="stable")
                    ranked = flat[order]
                    begin = np.flatnonzero(np.concatenate(([True], ranked[1:] != ranked[:-1])))
                    one = ranked[begin]
                    total = np.add.reduceat(g[order // r.shape[1]], begin, axis=0)
                    scale[one] += (total**2).mean(axis=1)
                    mine.weights[one] -= rate * total / np.sqrt(scale[one])[:, None]
                    mine.bias -= rate * g.mean(axis=0)
                    seen += len(y)
        blocks = np.split(mine.weights * np.float32(seen), BLOCKS)
        yield _emit([*blocks, mine.bias * seen, np.array([seen])])

    found = sum_arrays(docs.select("text").mapInArrow(run, "block int, data binary"), np.float32, BLOCKS + 2)
    if not found or found[BLOCKS + 1][0] == 0:
        return model
    n = found[BLOCKS + 1][0]
    weights = np.concatenate([found[b].reshape(-1, CLASSES) for b in range(BLOCKS)]) / n
    return Model(model.classes, weights.astype(np.float32), (found[BLOCKS] / n).astype(np.float32))


def tasks_for(docs: DataFrame) -> int:
    """Every task of a round sends a table of weights, so small partitions are read in one task of about TASK_BYTES."""
    return max(1, -(-text_bytes(docs) // TASK_BYTES))


def train(docs: DataFrame, rounds: int = 6, rate: float = 0.35) -> Model:
    docs = docs.coalesce(tasks_for(docs))
    classes, counts = learn_classes(docs)
    prior = np.bincount(np.append(classes, END_CLASS), counts, CLASSES) + 1
    model = Model(classes, np.zeros((1 << TABLE_BITS, CLASSES), np.float32), np.log(prior / prior.sum()).astype(np.float32))
    for n in range(rounds):
        model = gradient_round(_slice(docs, n, rounds), model, rate / (1 + n))
    return model


def _bucket_tokens(column) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes, endings and text bounds of a whole bucket."""
    parts = [tokens(p.column(0)) for b in pa.table({"text": column}).to_batches() for p in T.chunks(b)]
    if not parts:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(1, np.int64)
    counts = np.concatenate([np.diff(p.first) for p in parts])
    return np.concatenate([p.hash for p in parts]), np.concatenate([p.ending for p in parts]), np.concatenate(([0], np.cumsum(counts)))


def count_runs(dealt: DataFrame, bits: int, classes) -> DataFrame:
    """range, bucket, and the counts of the bucket's distinct tokens in training texts."""

    def run(group: pa.Table) -> pa.Table:
        h, ending, first = _bucket_tokens(group.column("text"))
        learn = np.repeat(np.asarray(group.column("train").to_pylist(), bool), np.diff(first))
        keys, one, back = np.unique(h, return_index=True, return_inverse=True)
        counts = np.bincount(back[learn], minlength=len(keys)).astype(np.uint32)
        kind = np.where(ending[one] < 0, END_CLASS, classes.value[ending[one]]).astype(np.uint8)
        at = cuts(keys, bits).tolist()
        spans = list(zip(at[:-1], at[1:], strict=True))
        bucket = group.column("bucket")[0].as_py()
        return pa.table(
            {
                "range": pa.array(range(len(spans)), pa.int32()),
                "bucket": pa.array([bucket] * len(spans), pa.int32()),
                "keys": pa.array([keys[a:b].tobytes() for a, b in spans], pa.binary()),
                "counts": pa.array([counts[a:b].tobytes() for a, b in spans], pa.binary()),
                "kinds": pa.array([kind[a:b].tobytes() for a, b in spans], pa.binary()),
            }
        )

    return dealt.groupBy("bucket").applyInArrow(run, "range int, bucket int, keys binary, counts binary, kinds binary")


def merge_counts(runs: DataFrame) -> DataFrame:
    """bucket, range, global counts of the run's tokens, and the range's distinct and total by class."""

    def merge(group: pa.Table) -> pa.Table:
        keys = [np.frombuffer(x, np.uint64) for x in group.column("keys").to_pylist()]
        counts = np.concatenate([np.frombuffer(x, np.uint32) for x in group.column("counts").to_pylist()])
        kinds = np.concatenate([np.frombuffer(x, np.uint8) for x in group.column("kinds").to_pylist()])
        _, one, back = np.unique(np.concatenate(keys), return_index=True, return_inverse=True)
        total = np.bincount(back, counts, len(one)).astype(np.int64)
        distinct = np.bincount(kinds[one], total > 0, CLASSES).astype(np.int64)
        summed = np.bincount(kinds[one], total, CLASSES).astype(np.int64)
        ends = np.cumsum([len(x) for x in keys]).tolist()
        n = group.num_rows
        return pa.table(
            {
                "bucket": group.column("bucket"),
                "range": group.column("range"),
                "counts": pa.array([total[back[a:b]].tobytes() for a, b in zip([0, *ends[:-1]], ends, strict=True)], pa.binary()),
                "distinct": pa.array([distinct.tobytes()] * n, pa.binary()),
                "summed": pa.array([summed.tobytes()] * n, pa.binary()),
            }
        )

    return runs.groupBy("range").applyInArrow(merge, "bucket int, range int, counts binary, distinct binary, summed binary")


RESULT = "doc_id long, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def score_texts(docs: DataFrame, train_rows, model: Model | None = None, bucket_bytes: int = BUCKET_BYTES) -> DataFrame:
    """RESULT for every row; `train_rows` is the condition that marks training rows."""
    spark = docs.sparkSession
    if model is None:
        model = train(docs.where(train_rows))
    known, classes = spark.sparkContext.broadcast(model), spark.sparkContext.broadcast(model.classes)
    n = planned_buckets(docs, bucket_bytes)
    dealt = bucketed(docs, n, train=train_rows)
    back = merge_counts(count_runs(dealt, range_bits(n), classes)).repartition(n, "bucket")

    def score(group: pa.Table, reply: pa.Table) -> pa.Table:
        m = known.value
        order = np.argsort(reply.column("range").to_numpy())
        raw = reply.column("counts").to_pylist()
        counts = np.concatenate([np.frombuffer(raw[i], np.int64) for i in order]) if len(raw) else np.zeros(0, np.int64)
        distinct = sum(np.frombuffer(x, np.int64) for x in reply.column("distinct").to_pylist())
        summed = sum(np.frombuffer(x, np.int64) for x in reply.column("summed").to_pylist())
        total, kinds = int(summed.sum()), int(distinct.sum())
        h, ending, first = _bucket_tokens(group.column("text"))
        _, back = np.unique(h, return_inverse=True)
        c = counts[back]
        base = np.log10((c + SMOOTH) / (total + SMOOTH * (kinds + 1)))
        own = np.empty(len(h))
        i = 0
        while i + 1 < len(first):  # whole texts of about 200,000 tokens at a time
            j = max(i + 1, int(np.searchsorted(first, first[i] + 200_000, "right")) - 1)
            low, high = int(first[i]), int(first[j])
            t = Tokens(h[low:high], ending[low:high], first[i : j + 1] - low)
            cls = word_classes(t, m.classes)
            own[low:high] = log_class(feature_rows(t, cls), cls, m) / np.log(10) + np.log10((c[low:high] + SMOOTH) / (summed[cls] + SMOOTH * (distinct[cls] + 1)))
            i = j
        sums = lambda x: np.add.reduceat(x, first[:-1]) if len(first) > 1 else np.zeros(0)  # noqa: E731  every text has its end
        return pa.table(
            {
                "doc_id": group.column("doc_id"),
                "n_tokens": pa.array(np.diff(first), pa.int64()),
                "n_known": pa.array(sums((c > 0).astype(np.int64)), pa.int64()),
                "train_tokens": pa.array(np.full(len(first) - 1, total), pa.int64()),
                "base_score": pa.array(sums(base), pa.float64()),
                "score": pa.array(sums(own), pa.float64()),
            }
        )

    return dealt.groupBy("bucket").cogroup(back.groupBy("bucket")).applyInArrow(score, RESULT)


def op10_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    scored = score_texts(table(spark, sf_dir, "documents"), ~held_out(0, 10))
    return scored.select("doc_id", held_out(0, 10).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")

"""Quality classifier: random-indexing vectors pooled per document, two layers, calibrated.

Every word has a sparse ternary index vector given by its hash; its context vector is the sum of
the index vectors of the words around it in the fitting sample.  The same is done for word shapes
(which classes of bytes a word holds).  A document is the weighted mean of its words' vectors, the
mean of its shapes' vectors, and how much its words repeat, which shows in the length of its mean
index vector and in how often neighbours agree.  A network of two layers gives a logit, divided by
a temperature that is chosen on rows kept out of the training of the weights.

The fit takes at most `sample_rows` labelled rows and `sample_bytes` of text (least hashes of the
id first, no text of more than an eighth of the bytes) and runs in one task; the driver gets the
model alone.  Scoring reads every whole text once and shuffles nothing.  Scores depend on the text
alone.

Defined cases: null text counts as empty; empty texts are scored like any other; a very long text
is scored whole, alone in its chunk; a label given more than once counts once (the least); labels
without an id count for nothing; no usable label: score 0.5 everywhere; rows without an id and
repeated rows each get their row; all other columns pass through untouched; empty tables give
empty results.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as ST

from . import text as T
from .frames import bounded_texts, fit_in_task, fold, free_name, held_out, table

BITS, DIM, NONZERO, SHAPE_DIM = 16, 32, 4, 24
SAMPLE_ROWS, SAMPLE_BYTES = 6000, 40 << 20
THRESHOLD = 0.3
#: Classes of bytes: upper, lower, digit, symbol, exclamation, sentence mark, other ASCII, the rest.
CLASSES = np.zeros(256, np.uint8)
CLASSES[0x21:0x7F] = 64
CLASSES[0x41:0x5B], CLASSES[0x61:0x7B], CLASSES[0x30:0x3A] = 1, 2, 4
CLASSES[[ord(c) for c in "#*$%&|<>"]] = 8
CLASSES[ord("!")] = 16
CLASSES[[ord(c) for c in ".,;:?"]] = 32
CLASSES[0x80:] = 128


def index_vectors(rows: int, dim: int, seed: int) -> np.ndarray:
    """Sparse ternary vectors, each a function of the row number."""
    out = np.zeros((rows, dim), np.float32)
    h = T.mix(np.arange(rows, dtype=np.uint64), seed)
    for j in range(NONZERO):
        out[np.arange(rows), ((h >> np.uint64(12 * j)) % np.uint64(dim)).astype(np.int64)] += np.where((h >> np.uint64(12 * j + 11)) & np.uint64(1), 1.0, -1.0)
    return out


@dataclass
class QualityModel:
    words: np.ndarray
    weights: np.ndarray
    shapes: np.ndarray
    mean: np.ndarray
    scale: np.ndarray
    layers: tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray] | None
    temperature: float

    def score(self, features: np.ndarray) -> np.ndarray:
        if self.layers is None:
            return np.full(len(features), 0.5)
        return _sigmoid(_logits((features - self.mean) / self.scale, self.layers)[1] / self.temperature)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


def _logits(x: np.ndarray, layers) -> tuple[np.ndarray, np.ndarray]:
    w1, b1, w2, b2 = layers
    hidden = np.tanh(x @ w1 + b1)
    return hidden, hidden @ w2 + b2[0]


def _parts(column: pa.Array) -> tuple[T.Words, np.ndarray, np.ndarray]:
    words = T.find_words(*T.buffer(column))
    shape = np.bitwise_or.reduceat(CLASSES[words.data], words.starts) if len(words.starts) else np.zeros(0, np.uint8)
    return words, (words.hash >> np.uint64(64 - BITS)).astype(np.int64), shape.astype(np.int64)


def _contexts(rows: np.ndarray, doc: np.ndarray, index: np.ndarray, into: np.ndarray, counts: np.ndarray, reach: int = 2) -> None:
    """Add to each row the index vectors of the words within `reach` of its occurrences."""
    n = len(rows)
    if not n:
        return
    near = np.zeros((n, index.shape[1]), np.float32)
    own = index[rows]
    for step in range(1, min(reach, n - 1) + 1):
        same = (doc[step:] == doc[:-step])[:, None]
        near[step:] += own[:-step] * same
        near[:-step] += own[step:] * same
    order = np.argsort(rows, kind="stable")
    one, low = np.unique(rows[order], return_index=True)
    into[one] += np.add.reduceat(near[order], low, axis=0)
    counts += np.bincount(rows, minlength=len(counts))


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-6)


_index = index_vectors(1 << BITS, DIM, 1)
_shape_index = index_vectors(256, SHAPE_DIM, 2)


def features(column: pa.Array, words_table: np.ndarray, weights: np.ndarray, shapes_table: np.ndarray) -> np.ndarray:
    words, rows, shape = _parts(column)
    docs = len(words.first) - 1
    n = words.counts
    full = np.flatnonzero(n)
    out = np.zeros((docs, DIM + SHAPE_DIM + 4))
    if not len(full):
        return out
    low = words.first[full]
    weight = weights[rows]
    pooled = np.add.reduceat(words_table[rows] * weight[:, None], low, axis=0) / np.maximum(np.add.reduceat(weight, low), 1e-9)[:, None]
    own = _index[rows]
    mean = np.add.reduceat(own, low, axis=0) / n[full, None]
    doc = words.doc()
    agree = np.zeros(len(rows))
    agree[1:] = (rows[1:] == rows[:-1]) & (doc[1:] == doc[:-1])
    shapes = np.bincount(doc * 256 + shape, minlength=docs * 256).reshape(docs, 256)[full] / n[full, None]
    out[full, :DIM] = pooled
    out[full, DIM : DIM + SHAPE_DIM] = shapes @ shapes_table
    out[full, -4] = (mean**2).sum(axis=1) / NONZERO - 1 / n[full]
    out[full, -3] = np.add.reduceat(agree, low) / n[full]
    out[full, -2] = np.log1p(n[full])
    out[full, -1] = np.log1p((words.ends[words.first[full + 1] - 1] - words.starts[low]) / n[full])
    return out


def fit(column: pa.Array, labels: list[int], seed: int = 11, hidden: int = 32, epochs: int = 60) -> QualityModel:
    context, counts = np.zeros((1 << BITS, DIM), np.float32), np.zeros(1 << BITS)
    shape_context, shape_counts = np.zeros((256, SHAPE_DIM), np.float32), np.zeros(256)
    parts = [p.column(0) for b in pa.table({"text": column}).to_batches() for p in T.chunks(b, limit=1 << 18)]
    for part in parts:
        words, rows, shape = _parts(part)
        _contexts(rows, words.doc(), _index, context, counts)
        _contexts(shape, words.doc(), _shape_index, shape_context, shape_counts)
    table_ = _unit(_unit(context) + 0.5 * _unit(_index)).astype(np.float32)
    weights = (1e-3 / (1e-3 + counts / max(counts.sum(), 1))).astype(np.float32)
    shapes = _unit(_shape_index + 0.5 * _unit(shape_context))
    y = np.array(labels, float)
    x = np.concatenate([features(p, table_, weights, shapes) for p in parts]) if parts else np.zeros((0, DIM + SHAPE_DIM + 4))
    if len(y) < 2:
        return QualityModel(table_, weights, shapes, np.zeros(x.shape[1]), np.ones(x.shape[1]), None, 1.0)
    mean, scale = x.mean(axis=0), np.maximum(x.std(axis=0), 1e-3)
    x = np.clip((x - mean) / scale, -8, 8)
    rng = np.random.default_rng(seed)
    keep = rng.permutation(len(y))
    check, train = keep[: len(y) // 5], keep[len(y) // 5 :]
    layers = [rng.normal(0, x.shape[1] ** -0.5, (x.shape[1], hidden)), np.zeros(hidden), rng.normal(0, hidden**-0.5, hidden), np.zeros(1)]
    moments = [(np.zeros_like(w), np.zeros_like(w)) for w in layers]
    step = 0
    for _ in range(epochs):
        order = rng.permutation(train)
        for low in range(0, len(order), 128):
            rows = order[low : low + 128]
            h, z = _logits(x[rows], layers)
            dz = (_sigmoid(z) - y[rows]) / len(rows)
            dh = np.outer(dz, layers[2]) * (1 - h * h)
            grads = [x[rows].T @ dh + 1e-4 * layers[0], dh.sum(axis=0), h.T @ dz + 1e-4 * layers[2], np.array([dz.sum()])]
            step += 1
            for w, g, (m, v) in zip(layers, grads, moments, strict=True):
                m += 0.1 * (g - m)
                v += 0.001 * (g * g - v)
                w -= 0.005 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    temperature = 1.0
    if len(check):
        z = _logits(x[check], layers)[1]
        grid = np.exp(np.linspace(np.log(0.25), np.log(8), 60))
        loss = [-(np.log(np.maximum(p := _sigmoid(z / t), 1e-9)) * y[check] + np.log(np.maximum(1 - p, 1e-9)) * (1 - y[check])).mean() for t in grid]
        temperature = float(grid[int(np.argmin(loss))])
    return QualityModel(table_, weights, shapes, mean, scale, tuple(layers), temperature)


def labelled_sample(docs: DataFrame, labels: DataFrame, train, sample_rows: int = SAMPLE_ROWS, sample_bytes: int = SAMPLE_BYTES) -> DataFrame:
    """_id, _text, _place, _q of the labelled ids with the least hashes."""
    place = F.xxhash64(F.col("_id"), F.lit(17))
    usable = labels.where(train & F.col("quality").isNotNull() & F.col("doc_id").isNotNull())
    ids = usable.groupBy(F.col("doc_id").cast("long").alias("_id")).agg(F.min("quality").cast("int").alias("_q")).select("_id", place.alias("_place"), "_q").orderBy("_place", "_id").limit(sample_rows)
    rows = [tuple(r) for r in ids.collect()]  # ids and labels, at most sample_rows
    columns = "_id long, _place long, _q int"
    return bounded_texts(docs, docs.sparkSession.createDataFrame(rows, columns), columns, sample_bytes)


def score_documents(docs: DataFrame, model: QualityModel, name: str = "score") -> DataFrame:
    """All columns of docs, and the score."""
    known = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = known.value
        for batch in batches:
            for part in T.chunks(batch, limit=1 << 18):
                values = m.score(np.clip(features(part.column(at), m.words, m.weights, m.shapes), m.mean - 8 * m.scale, m.mean + 8 * m.scale))
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(values, pa.float64())], names=[*part.schema.names, name])

    return docs.mapInArrow(run, ST.StructType([*docs.schema.fields, ST.StructField(name, ST.DoubleType())]))


def _fit_table(rows: pa.Table) -> QualityModel:
    rows = rows.sort_by([("_place", "ascending"), ("_id", "ascending")])
    return fit(rows.column("_text").combine_chunks(), [1 if q else 0 for q in rows.column("_q").to_pylist()])


def fit_quality(docs: DataFrame, labels: DataFrame, train=None, **bounds) -> QualityModel:
    sample = labelled_sample(docs, labels, fold("doc_id", 5) != 0 if train is None else train, **bounds)
    return fit_in_task(sample, _fit_table) or fit(pa.array([], pa.string()), [])


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The documents that the classifier accepts, columns as they were."""
    name = free_name(docs.columns, "quality_score")
    return score_documents(docs, fit_quality(docs, labels), name).where(F.col(name) >= threshold).drop(name)


def op1_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = score_documents(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), fit_quality(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out(0, 5).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))

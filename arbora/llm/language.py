"""Language identification: script ranges narrow the candidates, then Viterbi over words.

Fit: for each learned language, smoothed log probabilities of hashed byte trigrams inside words
(with word edges), and the scripts its words are written in.  The fit takes a bounded sample of
the labelled rows (`sample_rows`, chosen by a hash of the id) and is one pass of numpy.

Prediction: a word's score in a language is the sum over its trigrams; languages never seen in
the word's script are ruled out for it.  The best path over the words pays `penalty` at every
switch of language.  A path that never switches is optimal, and taken at once, when no other
language gains more than half the penalty over any stretch of words: m foreign stretches need
m - 1 switches at least, and a single one over all words cannot beat the best language.  Only the
other documents are walked word by word.  The language with most letters on the path is predicted.

The fit runs in one task, so the driver gets the model alone.

Defined cases: null text, or text without a letter: `und`, score 0.  No labelled row at all:
`und` everywhere.  A very long text is predicted whole, alone in its chunk.  Rows without an id and
repeated rows each get their row; other columns are ignored; empty tables give empty results.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import text as T
from .frames import bounded_texts, fit_in_task, fold, held_out, table

BITS = 16
SAMPLE_ROWS, SAMPLE_BYTES = 4000, 48 << 20
PENALTY = 12.0
UNDETERMINED = "und"
#: Bytes that are no letters: neither A-Z, a-z nor part of a non-ASCII character.
NOT_LETTER = np.ones(256, bool)
NOT_LETTER[0x41:0x5B] = NOT_LETTER[0x61:0x7B] = NOT_LETTER[0x80:] = False
#: Scripts by the first byte of a UTF-8 character (fixed ranges): Latin 0, Greek 1, Cyrillic 2,
#: Armenian and Hebrew 3, Arabic and its neighbours 4, Indic and South-East Asian 5, kana and
#: Han 6, Hangul 7, the rest 8.  _kinds() splits first bytes that hold several scripts.
SCRIPT = np.full(256, 8, np.int8)
for _low, _high, _script in ((0x00, 0xCD, 0), (0xCE, 0xCF, 1), (0xD0, 0xD4, 2), (0xD5, 0xD7, 3), (0xD8, 0xDF, 4), (0xE0, 0xE1, 5), (0xE3, 0xE9, 6), (0xEA, 0xED, 7)):
    SCRIPT[_low : _high + 1] = _script
SCRIPTS = 9


@dataclass
class LanguageModel:
    names: list[str]
    logp: np.ndarray  # hashed trigram x language
    allowed: np.ndarray  # script x language
    penalty: float


def _trigrams(data: np.ndarray) -> np.ndarray:
    """Hashed trigram that ends at each byte; bytes that are no letters count as one edge."""
    x = np.where(NOT_LETTER[data], np.uint8(32), data).astype(np.uint32)
    tri = x.copy()
    tri[1:] |= x[:-1] << 8
    tri[2:] |= x[:-2] << 16
    tri[:1] |= 32 << 8
    tri[:2] |= 32 << 16
    return ((tri * np.uint32(2654435761)) >> np.uint32(32 - BITS)).astype(np.int64)


def _kinds(data: np.ndarray, lead: np.ndarray) -> np.ndarray:
    """Script of each character that begins at `lead`, by its first two bytes (fixed ranges)."""
    first, second = data[lead], data[np.minimum(lead + 1, len(data) - 1)]
    kind = SCRIPT[first]
    for byte, low, high, script in ((0xCD, 0xB0, 0xBF, 1), (0xE1, 0x84, 0x87, 7), (0xE1, 0xB8, 0xBB, 0), (0xE1, 0xBC, 0xBF, 1), (0xEF, 0xA4, 0xAB, 6), (0xEF, 0xAC, 0xB7, 4), (0xF0, 0xA0, 0xBF, 6)):
        kind[(first == byte) & (second >= low) & (second <= high)] = script
    return kind


def without_marks(data: np.ndarray) -> np.ndarray:
    """The bytes with punctuation outside ASCII as blanks, so that it joins no words.

    Fixed ranges, none of which holds a letter: U+0080 to U+00BF but for three letters, U+00D7,
    U+00F7, U+2000 to U+205F, and the marks among U+3000 to U+3020.
    """
    data = data.copy()
    last = len(data) - 1
    for byte in (0xC2, 0xC3, 0xE2, 0xE3):
        at = np.flatnonzero(data == byte)
        at = at[at < last]
        second, third = data[at + 1], data[np.minimum(at + 2, last)]
        if byte == 0xC2:
            blank, width = (second != 0xAA) & (second != 0xB5) & (second != 0xBA), 2
        elif byte == 0xC3:
            blank, width = (second == 0x97) | (second == 0xB7), 2
        elif byte == 0xE2:
            blank, width = (second == 0x80) | (second == 0x81) & (third < 0xA0), 3
        else:
            blank, width = (second == 0x80) & ((third <= 0x84) | (third >= 0x88) & (third <= 0xA0)), 3
        for j in range(width):
            data[at[blank] + j] = 0x20
    return data


def _scripts(words: T.Words) -> np.ndarray:
    """Script of each word: of its first non-ASCII character that is not Latin, else Latin."""
    out = np.zeros(len(words.starts), np.int8)
    lead = np.flatnonzero(words.data >= 0xC0)
    kind = _kinds(words.data, lead)
    lead, kind = lead[kind > 0], kind[kind > 0]
    if len(lead):
        at = np.searchsorted(words.starts, lead, "right") - 1
        out[at[::-1]] = kind[::-1]
    return out


def _find(column: pa.Array) -> tuple[np.ndarray, np.ndarray, T.Words]:
    data, offsets = T.buffer(column)
    return data, offsets, T.find_words(without_marks(data), offsets, NOT_LETTER, lower=True, hashes=False)


def fit(rows: list[tuple[str, str]], penalty: float = PENALTY) -> LanguageModel:
    names = sorted({lang for _, lang in rows})
    counts = np.full((1 << BITS, len(names)), 0.02)
    seen = np.zeros((SCRIPTS, len(names)))
    for j, name in enumerate(names):
        for batch in pa.table({"text": pa.array([t for t, lang in rows if lang == name], pa.string())}).to_batches():
            for part in T.chunks(batch, limit=1 << 20):
                _, _, words = _find(part.column(0))
                counts[:, j] += np.bincount(_trigrams(words.data)[_inside(words)], minlength=1 << BITS)
                seen[:, j] += np.bincount(_scripts(words), minlength=SCRIPTS)
    logp = np.log(counts / counts.sum(axis=0, keepdims=True)) if names else counts
    share = seen / np.maximum(seen.sum(axis=0, keepdims=True), 1)
    return LanguageModel(names, logp.astype(np.float32), share >= 0.001, penalty)


def _inside(words: T.Words) -> np.ndarray:
    """Bytes of words, and the byte after each word (its right edge)."""
    keep = ~NOT_LETTER[words.data]
    after = words.ends[words.ends < len(words.data)]
    keep[after] = True
    return keep


def word_scores(words: T.Words, model: LanguageModel) -> np.ndarray:
    n = len(words.starts)
    scores = np.zeros((n, len(model.names)))
    if not n:
        return scores
    tri = _trigrams(words.data)
    for j in range(len(model.names)):
        sums = np.concatenate(([0.0], np.cumsum(model.logp[:, j][tri], dtype=np.float64)))
        scores[:, j] = sums[np.minimum(words.ends + 1, len(words.data))] - sums[words.starts]
    kinds = _scripts(words)
    if not model.allowed.all():
        narrowed = model.allowed[kinds]
        narrowed |= ~narrowed.any(axis=1, keepdims=True)  # an unknown script rules nothing out
        scores[~narrowed] -= 50.0
    return scores


def viterbi(scores: np.ndarray, penalty: float) -> np.ndarray:
    """Best language of each word of one document."""
    n, k = scores.shape
    back = np.empty((n, k), np.int32)
    value = scores[0].tolist()
    for i, row in enumerate(scores.tolist()):
        if i == 0:
            continue
        best = max(value)
        arg = value.index(best)
        best -= penalty
        stay = [v >= best for v in value]
        back[i] = [j if s else arg for j, s in enumerate(stay)]
        value = [(v if s else best) + x for v, s, x in zip(value, stay, row, strict=True)]
    path = np.empty(n, np.int64)
    path[-1] = int(np.argmax(value))
    for i in range(n - 1, 0, -1):
        path[i - 1] = back[i, path[i]]
    return path


def constant(scores: np.ndarray, first: np.ndarray, penalty: float) -> tuple[np.ndarray, np.ndarray]:
    """Best single language of each document, and whether no switch can beat it."""
    docs = len(first) - 1
    sums = np.concatenate((np.zeros((1, scores.shape[1])), np.cumsum(scores, axis=0)))
    total = sums[first[1:]] - sums[first[:-1]]
    best = total.argmax(axis=1)
    sure = np.ones(docs, bool)
    counts = np.diff(first)
    full = np.flatnonzero(counts)
    if not len(full):
        return best, sure
    doc = np.repeat(np.arange(docs), counts)
    own = scores[np.arange(len(doc)), best[doc]]
    for k in range(scores.shape[1]):
        gain = scores[:, k] - own
        run = np.cumsum(gain)
        before = run - gain
        start = before[first[full]]
        run -= np.repeat(start, counts[full])
        before -= np.repeat(start, counts[full])
        apart = (2 * max(np.abs(run).max(), 1.0) + 1) * doc
        least = np.minimum.accumulate(before - apart) + apart
        sure[full] &= np.maximum.reduceat(run - least, first[full]) <= penalty / 2
    return best, sure


def has_letter(text: bytes) -> bool:
    return any(c.isalpha() for c in text.decode(errors="replace"))


def predict(column: pa.Array, model: LanguageModel) -> tuple[list[str], list[float], list[list[tuple[int, int, str]]]]:
    """Language, score and spans (first word, end word, language) of each text."""
    data, offsets, words = _find(column)
    docs = len(offsets) - 1
    names, values, spans = [UNDETERMINED] * docs, [0.0] * docs, [[] for _ in range(docs)]
    if not model.names:
        return names, values, spans
    scores = word_scores(words, model)
    best, sure = constant(scores, words.first, model.penalty)
    ascii_letters = np.concatenate(([0], np.cumsum(~NOT_LETTER[data] & (data < 0x80))))
    plain = (ascii_letters[offsets[1:]] - ascii_letters[offsets[:-1]]) > 0
    letters = words.ends - words.starts
    sums = np.concatenate((np.zeros((1, scores.shape[1])), np.cumsum(scores, axis=0)))
    total = sums[words.first[1:]] - sums[words.first[:-1]]
    bounds = words.first.tolist()
    for d in range(docs):
        a, b = bounds[d], bounds[d + 1]
        if a == b or not (plain[d] or has_letter(data[offsets[d] : offsets[d + 1]].tobytes())):
            continue
        if sure[d]:
            lead, share, spans[d] = int(best[d]), 1.0, [(0, b - a, model.names[best[d]])]
        else:
            path = viterbi(scores[a:b], model.penalty)
            weight = np.bincount(path, letters[a:b], len(model.names))
            lead = int(weight.argmax())
            share = float(weight[lead] / weight.sum())
            turn = [0, *(np.flatnonzero(np.diff(path)) + 1).tolist(), b - a]
            spans[d] = [(x, y, model.names[path[x]]) for x, y in zip(turn[:-1], turn[1:], strict=True)]
        odds = np.exp(np.minimum(0, (total[d] - total[d, lead]) / np.sqrt(b - a)))
        names[d], values[d] = model.names[lead], float(share / odds.sum())
    return names, values, spans


def training_rows(docs: DataFrame, train, sample_rows: int = SAMPLE_ROWS, sample_bytes: int = SAMPLE_BYTES) -> DataFrame:
    """_id, _text, _place, _lang of labelled rows with the least hashes of their ids; an id counts once."""
    labelled = docs.where(train & F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull())
    total = labelled.agg(F.approx_count_distinct("doc_id").alias("n")).first()["n"]
    place = F.pmod(F.xxhash64(F.col("doc_id").cast("long"), F.lit(5)), F.lit(1 << 30))
    share = int(min(1.0, 1.5 * sample_rows / max(total, 1) + 50 / max(total, 1)) * (1 << 30))
    picked = labelled.where(place <= share).groupBy(F.col("doc_id").cast("long").alias("_id")).agg(F.min(place).alias("_place"), F.min("lang").alias("_lang")).orderBy("_place", "_id").limit(sample_rows)
    columns = "_id long, _place long, _lang string"
    rows = docs.sparkSession.createDataFrame([tuple(r) for r in picked.collect()], columns)  # no texts
    return bounded_texts(docs.where(train & F.col("lang").isNotNull()), rows, columns, sample_bytes)


def _fit_table(rows: pa.Table) -> LanguageModel:
    rows = rows.sort_by([("_place", "ascending"), ("_id", "ascending")])
    return fit(list(zip(rows.column("_text").to_pylist(), rows.column("_lang").to_pylist(), strict=True)))


def fit_language(docs: DataFrame, train, **bounds) -> LanguageModel:
    return fit_in_task(training_rows(docs, train, **bounds), _fit_table) or fit([])


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """doc_id, lang_pred, score, spans for every row."""
    known = docs.sparkSession.sparkContext.broadcast(model)
    span = pa.struct([("first", pa.int64()), ("end", pa.int64()), ("lang", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in T.chunks(batch, limit=2 << 20):
                names, values, spans = predict(part.column(1), known.value)
                rows = [[{"first": a, "end": b, "lang": c} for a, b, c in s] for s in spans]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(names, pa.string()), pa.array(values, pa.float64()), pa.array(rows, pa.list_(span))], names=["doc_id", "lang_pred", "score", "spans"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, lang_pred string, score double, spans array<struct<first: long, end: long, lang: string>>")


def op4_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = fit_language(docs, fold("doc_id", 3) != 1)
    return identify(docs, model).select("doc_id", held_out(1, 3).alias("held_out"), "lang_pred", "score")

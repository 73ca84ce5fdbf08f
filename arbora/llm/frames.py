"""Spark-side helpers shared by the operators: folds, sizes, buckets and hash ranges."""

from __future__ import annotations

import math
import pickle
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .text import release


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fold(column, n: int):
    """Remainder of crc32 of an id's text; null ids fall in fold 0."""
    return F.coalesce(F.crc32(F.col(column).cast("string").cast("binary")) % n, F.lit(0))


def held_out(remainder: int, n: int, column: str = "doc_id"):
    return fold(column, n) == remainder


def shared_path(spark: SparkSession, name: str) -> str:
    """A new path in the folder that the driver and all executors share."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        base = found.get() if found.isDefined() else None
    if not base:
        base = spark.conf.get("spark.sql.warehouse.dir") + "/_scratch"
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def settle(df: DataFrame, name: str) -> DataFrame:
    """Write once to shared storage and read back: cuts lineage, survives lost executors."""
    path = shared_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def free_name(columns: list[str], name: str) -> str:
    """The name, made longer until no column has it."""
    while name in columns:
        name += "_"
    return name


def text_key(text: str = "text"):
    """With the id it tells the rows apart that share an id but not the text."""
    return F.xxhash64(F.coalesce(F.col(text), F.lit("")))


def text_bytes(docs: DataFrame) -> int:
    return docs.agg(F.sum(F.octet_length("text")).alias("n")).first()["n"] or 0


def planned_buckets(docs: DataFrame, bucket_bytes: int) -> int:
    """Buckets of about `bucket_bytes` of text, never fewer than the session's shuffle partitions."""
    least = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return max(1, least, math.ceil(text_bytes(docs) / bucket_bytes))


def bucketed(docs: DataFrame, n: int, **more) -> DataFrame:
    """doc_id, text, `more` and bucket: rows with one doc_id share a bucket, the unit of later work.

    Every user of one such frame reads the same shuffle of the texts.
    """
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", *(c.alias(k) for k, c in more.items()))
    return plain.withColumn("bucket", F.pmod(F.xxhash64("doc_id"), F.lit(n)).cast("int")).repartition(n, "bucket")


def range_bits(n: int) -> int:
    return max(0, math.ceil(math.log2(max(1, n))))


def cuts(keys: np.ndarray, bits: int) -> np.ndarray:
    """Where sorted 64-bit keys cross into each of 2**bits equal hash ranges; length 2**bits + 1."""
    if not bits:
        return np.array([0, len(keys)])
    edges = np.arange(1, 1 << bits, dtype=np.uint64) << np.uint64(64 - bits)
    return np.concatenate(([0], np.searchsorted(keys, edges), [len(keys)]))


def _added(parts: DataFrame, dtype, last=None) -> DataFrame:
    """Sums of the arrays (block int, data binary) of each partition by block, added up as a stream."""
    wide = np.int64 if np.issubdtype(dtype, np.integer) else dtype

    def add(batches):
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for block, raw in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                x = np.frombuffer(raw.as_buffer(), dtype)
                if block in sums:
                    sums[block] += x
                else:
                    sums[block] = x.astype(wide)
        for block, x in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([block], pa.int32()), pa.array([(x if last is None else last(x)).tobytes()], pa.binary())], names=["block", "data"])

    return parts.select("block", "data").mapInArrow(add, "block int, data binary")


def sum_arrays(parts: DataFrame, dtype, blocks: int, last=None) -> dict[int, np.ndarray]:
    """Sums of equal-length arrays (block int, data binary) by block number; integers become 64 bits wide.

    A tree: as many tasks as the session has shuffle partitions add what the map tasks made, then
    as many add these by block and the square root of that many groups, then one task a block adds
    the rest.  The driver gets each block once; `last` may shrink it before it goes.
    """
    width = int(parts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    wide = np.int64 if np.issubdtype(dtype, np.integer) else dtype
    level = _added(parts.repartition(width), dtype)
    if width > 16:
        group = F.pmod(F.spark_partition_id(), F.lit(math.isqrt(width)))
        level = _added(level.withColumn("part", group).repartition(width, "block", "part"), wide)
    level = _added(level.repartition(blocks, "block"), wide, last)
    return {r["block"]: np.frombuffer(r["data"], wide if last is None else np.uint8) for r in level.toLocalIterator()}


def bounded_texts(docs: DataFrame, wanted: DataFrame, columns: str, max_bytes: int) -> DataFrame:
    """Texts of the ids that `wanted` (`columns`: _id, _place and more, one row an id) lists, as far as `max_bytes` go.

    First only lengths and hashes of the texts are gathered; ids are taken in order of _place until
    the bound is reached, leaving out texts of more than an eighth of it.  Then the texts of those
    are read, so no more than the bound ever moves.  Rows that share an id count as their shortest
    text.  The result has _text, _place and the other columns, without rows that agree in all.
    """
    spark = docs.sparkSession
    of = docs.select(F.col("doc_id").cast("long").alias("_id"), F.coalesce("text", F.lit("")).alias("_text"))
    sized = of.select("_id", F.struct(F.octet_length("_text").cast("long").alias("n"), F.xxhash64("_text").alias("h")).alias("s"))
    shortest = sized.join(F.broadcast(wanted), "_id").groupBy("_id").agg(F.min("s").alias("s"), *[F.first(c).alias(c) for c in wanted.columns if c != "_id"])
    rows = sorted(shortest.select("s.n", "s.h", *wanted.columns).collect(), key=lambda r: (r["_place"], r["_id"]))
    taken, total = [], 0
    for r in rows:
        if r["n"] * 8 > max_bytes:
            continue
        total += r["n"]
        if total > max_bytes:
            break
        taken.append((r["h"], *(r[c] for c in wanted.columns)))
    chosen = F.broadcast(spark.createDataFrame(taken, "_h long, " + columns))
    return of.withColumn("_h", F.xxhash64("_text")).join(chosen, ["_id", "_h"]).drop("_h").dropDuplicates(["_id"])


def fit_in_task(rows: DataFrame, fit):
    """The model that `fit` makes of a bounded frame (an Arrow table), made in one task.

    The driver gets the model alone, so neither texts nor the work of the fit take its memory.
    """

    def run(batches):
        held = list(batches)
        if held:
            yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(fit(pa.Table.from_batches(held)), 5)], pa.binary())], names=["model"])
            held.clear()
            release()

    found = rows.repartition(1).mapInArrow(run, "model binary").collect()
    return pickle.loads(found[0]["model"]) if found else None


def connected(edges: DataFrame, name: str = "labels", steps: int | None = None) -> DataFrame:
    """node, label: the least node of its component, for every end of an edge (a, b).

    Labels go to the least label next to them, then to the label of their label, until none
    changes; every step is written to shared storage.  With `steps`, no more than so many are made:
    labels may then still be larger than the component's least node.
    """
    both = settle(edges.select(F.explode(F.array(F.struct(F.col("a").alias("u"), F.col("b").alias("v")), F.struct(F.col("b").alias("u"), F.col("a").alias("v")))).alias("e")).select("e.u", "e.v").distinct(), name)
    labels = settle(both.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("m")).select("node", F.least("node", "m").alias("label")), name)
    done = 0
    while steps is None or done < steps:
        near = both.join(labels, both["v"] == labels["node"]).groupBy("u").agg(F.min("label").alias("m"))
        step = labels.join(near, labels["node"] == near["u"]).select("node", F.col("label").alias("old"), F.least("label", "m").alias("label"))
        jump = step.select(F.col("node").alias("n2"), F.col("label").alias("l2"))
        step = settle(step.join(jump, step["label"] == jump["n2"], "left").select("node", "old", F.least("label", F.coalesce("l2", "label")).alias("label")), name)
        labels, done = step.select("node", "label"), done + 1
        if steps is None and step.where("label < old").isEmpty():
            break
    return labels

"""Relational operators around the graphs: joins, aggregation, windows, set operations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def join_eq(a: DataFrame, b: DataFrame, on: str | list[str], how: str = "inner", hint: str | None = None) -> DataFrame:
    """Equi-join; hint: merge, shuffle_hash or none."""
    return a.join(b.hint(hint) if hint else b, on, how)


def join_small(a: DataFrame, b: DataFrame, on, limit_rows: int = 1_000_000) -> DataFrame:
    """Broadcast b when it has at most `limit_rows` rows, else join as planned."""
    small = b.limit(limit_rows + 1).count() <= limit_rows
    return a.join(F.broadcast(b) if small else b, on)


def join_within(a: DataFrame, b: DataFrame, key_a: str, key_b: str, radius: int) -> DataFrame:
    """Rows with |key_a - key_b| <= radius: buckets of the radius' width, neighbours, residual."""
    x = a.withColumn("_bucket", F.explode(F.array(*[F.floor(F.col(key_a) / radius) + i for i in (-1, 0, 1)])))
    y = b.withColumn("_bucket", F.floor(F.col(key_b) / radius))
    return x.join(y, "_bucket").where(F.abs(F.col(key_a) - F.col(key_b)) <= radius).drop("_bucket")


def join_interval(events: DataFrame, spans: DataFrame, key: str, at: str, start: str, end: str) -> DataFrame:
    """Events inside [start, end] of spans with the same key."""
    return events.join(spans, key).where((F.col(at) >= F.col(start)) & (F.col(at) <= F.col(end)))


def join_as_of(left: DataFrame, right: DataFrame, key: str, at: str, value: str, tie: str) -> DataFrame:
    """Each left row with the latest strictly earlier right value of its key (null if none).

    One sort of the union by key and time; no row meets more than one other.
    """
    a = left.select(key, at, tie, F.lit(1).alias("_side"), F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(None).cast("timestamp").alias("_t"))
    b = right.select(key, at, tie, F.lit(2).alias("_side"), F.col(value).alias("_v"), F.col(at).cast("timestamp").alias("_t"))
    w = Window.partitionBy(key).orderBy(at, "_side", tie).rowsBetween(Window.unboundedPreceding, -1)
    return a.unionByName(b).withColumn("last", F.last("_v", ignorenulls=True).over(w)).where("_side = 1").select(key, at, tie, F.col("last").alias(value))


def top_k(df: DataFrame, key: str, order: list, k: int) -> DataFrame:
    """The first k rows of each key; the limit also runs before the shuffle."""
    return df.withColumn("_r", F.row_number().over(Window.partitionBy(key).orderBy(*order))).where(F.col("_r") <= k).drop("_r")


def salted_sum(df: DataFrame, key: str, value: str, salts: int = 16) -> DataFrame:
    """Sum by key in two steps, so that one hot key is added up by many tasks."""
    first = df.groupBy(key, F.pmod(F.xxhash64(*df.columns), F.lit(salts)).alias("_s")).agg(F.sum(value).alias("p"))
    return first.groupBy(key).agg(F.sum("p").alias("total"))


def symmetric_difference(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.exceptAll(b).unionByName(b.exceptAll(a))

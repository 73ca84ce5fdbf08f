"""Streaming over the events table: windows, late rows, duplicates, joins, state, and incremental clusters.

Streams read Parquet files from a folder (a file each trigger) and run until all that is available
is done; results go to a Parquet sink with a checkpoint in shared storage.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.types import IntegerType, StructField, StructType

from ..sources.storage import materialise, scratch


def stream(spark: SparkSession, folder: str, table: str = "events") -> DataFrame:
    """The table as a stream; ts becomes a timestamp that watermarks accept."""
    path = f"{folder}/{table}.parquet"
    schema = spark.read.parquet(path).schema
    source = scratch(spark, "stream-source")
    spark.read.parquet(path).write.parquet(source)
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 8).parquet(source).withColumn("ts", F.col("ts").cast("timestamp"))


def finish(df: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run to the end of what is available and return the sink as a table."""
    spark = df.sparkSession
    out = scratch(spark, name)
    if mode == "append":
        q = df.writeStream.format("parquet").outputMode("append").option("checkpointLocation", out + "-state").trigger(availableNow=True).start(out)
    else:

        def save(batch: DataFrame, n: int) -> None:
            batch.write.mode("overwrite").parquet(f"{out}/batch={n}")

        q = df.writeStream.foreachBatch(save).outputMode(mode).option("checkpointLocation", out + "-state").trigger(availableNow=True).start()
    q.awaitTermination()
    rows = spark.read.schema(df.schema if mode == "append" else StructType([*df.schema.fields, StructField("batch", IntegerType())]))
    return rows.parquet(out)


def latest(df: DataFrame) -> DataFrame:
    """The last complete result of a `complete` sink."""
    last = df.agg(F.max("batch").alias("b")).first()["b"]
    return df.where(F.col("batch") == last).drop("batch")


def windowed_counts(spark: SparkSession, folder: str, size: str, slide: str | None = None) -> DataFrame:
    """start, event_type, n, total by tumbling (or sliding) window over the whole stream."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    agg = stream(spark, folder).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum(F.floor(F.col("value") * 100).cast("long")).alias("total"))
    return latest(finish(agg.select(F.col("w.start").alias("start"), "event_type", "n", "total"), "windows", "complete"))


def session_counts(spark: SparkSession, folder: str, gap: str) -> DataFrame:
    """user_id, start, n of sessions that end after a gap."""
    agg = stream(spark, folder).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return latest(finish(agg.select("user_id", F.col("w.start").alias("start"), "n"), "sessions", "complete"))


def closed_windows(spark: SparkSession, folder: str, size: str, delay: str) -> DataFrame:
    """start, n of windows that the watermark has closed: late rows beyond the delay are left out."""
    agg = stream(spark, folder).withWatermark("ts", delay).groupBy(F.window("ts", size).alias("w")).agg(F.count("*").alias("n"))
    return finish(agg.select(F.col("w.start").alias("start"), "n"), "closed")


def deduplicated(spark: SparkSession, folder: str, delay: str = "365 days") -> DataFrame:
    """Each event_id once, from a stream that holds every event twice."""
    twice = stream(spark, folder).select("event_id", "ts", F.explode(F.array(F.lit(0), F.lit(1))).alias("copy")).withWatermark("ts", delay)
    return finish(twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id"), "unique")


def click_to_purchase(spark: SparkSession, folder: str, minutes: int = 60) -> DataFrame:
    """click, purchase: events of one user, the purchase within the time after the click."""
    a = stream(spark, folder).where("event_type = 'click'").select(F.col("event_id").alias("click"), "user_id", F.col("ts").alias("t1")).withWatermark("t1", "1 hour")
    b = stream(spark, folder).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("u2"), F.col("ts").alias("t2")).withWatermark("t2", "1 hour")
    met = a.join(b, F.expr(f"user_id = u2 and t2 >= t1 and t2 <= t1 + interval {minutes} minutes"))
    return finish(met.select("click", "purchase"), "clicks")


def user_profiles(spark: SparkSession, folder: str) -> DataFrame:
    """user_id, n, total: a running profile kept as state, the last row of each user."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0)
        for pdf in batches:
            n += len(pdf)
            total += int(pdf["cents"].sum())
        state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total]})

    rows = stream(spark, folder).select(F.col("user_id").cast("long").alias("user_id"), F.floor(F.col("value") * 100).cast("long").alias("cents"))
    out = rows.groupBy("user_id").applyInPandasWithState(step, "user_id long, n long, total long", "n long, total long", "append", GroupStateTimeout.NoTimeout)
    return finish(out, "profiles").groupBy("user_id").agg(F.max("n").alias("n"), F.max_by("total", "n").alias("total"))


def incremental_clusters(edges: DataFrame, items: DataFrame, theta: int, linkage, batches: int = 3) -> DataFrame:
    """Clusters after items arrive in `batches`: each time only components with a new item are done anew.

    Exact, since clusters of different components of the edges up to theta never meet.
    """
    from ..operators.components import components
    from ..operators.sequential import dendrogram, membership_of

    have = None
    for i in range(batches):
        known = items.where(F.pmod("item", F.lit(batches)) <= i)
        fresh = items.where(F.pmod("item", F.lit(batches)) == i)
        seen = materialise(edges.join(known.withColumnRenamed("item", "lo"), "lo", "left_semi").join(known.withColumnRenamed("item", "hi"), "hi", "left_semi"), "seen")
        comp = materialise(components(seen, linkage, theta), "comp")
        touched = comp.join(fresh, "item", "left_semi").select("label").distinct()
        again = materialise(comp.join(touched, "label", "left_semi").select("item"), "again")
        part = seen.join(again.withColumnRenamed("item", "lo"), "lo", "left_semi").join(again.withColumnRenamed("item", "hi"), "hi", "left_semi")
        done = membership_of(materialise(dendrogram(part, theta, linkage, by_component=True), "dendrogram"), again)
        rest = known.join(again, "item", "left_anti")
        kept = rest.select("item", F.col("item").alias("label")) if have is None else rest.join(have, "item", "left").select("item", F.coalesce("label", "item").alias("label"))
        have = materialise(done.unionByName(kept), "clusters")
    return have

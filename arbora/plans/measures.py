"""Measures of a clustering and of its rounds."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def rounds(trace: DataFrame) -> DataFrame:
    return trace.agg(F.coalesce(F.max("round"), F.lit(0)).alias("rounds"))


def ratio(a: DataFrame, b: DataFrame, column: str) -> DataFrame:
    """Sum of a column of trace a over that of trace b."""
    return a.agg(F.sum(column).alias("x")).crossJoin(b.agg(F.sum(column).alias("y"))).select((F.col("x") / F.col("y")).alias("ratio"))


def round_ratio(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.agg(F.max("round").alias("x")).crossJoin(b.agg(F.max("round").alias("y"))).select((F.col("x") / F.col("y")).alias("ratio"))


def speedup(a: DataFrame, b: DataFrame) -> DataFrame:
    """Time of trace a over that of trace b."""
    return ratio(a, b, "secs")


def shuffle_ratio(a: DataFrame, b: DataFrame) -> DataFrame:
    return ratio(a, b, "shuffle_bytes")


def median_speedup(speedups: DataFrame) -> DataFrame:
    return speedups.agg(F.min("speedup").alias("least"), F.expr("percentile(speedup, 0.5)").alias("median"), F.max("speedup").alias("largest"))


def merge_progress(trace: DataFrame) -> DataFrame:
    """round, merges, share of all merges, share of those that were left."""
    every, before = Window.partitionBy(), Window.orderBy("round").rowsBetween(Window.unboundedPreceding, -1)
    total = F.sum("merges").over(every)
    left = total - F.coalesce(F.sum("merges").over(before), F.lit(0))
    return trace.select("round", "merges", (F.col("merges") / total).alias("of_all"), (F.col("merges") / left).alias("of_left"))


def cost_model(trace: DataFrame, network: float, executors: int, per_operation: float, edge_bytes: int = 40) -> DataFrame:
    """Sum over the rounds of shuffle time and compute time on evenly dealt data."""
    size = F.col("edges_in") * edge_bytes
    return trace.agg(F.sum(size / (network * executors) + F.col("edges_in") * per_operation / executors).alias("cost"))


def partition_stats(parts: DataFrame, entry_bytes: int = 40) -> DataFrame:
    per = parts.groupBy("hub").agg(F.count("*").alias("members"), F.sum(F.size("nbrs")).alias("entries"))
    return per.agg(F.count("*").alias("hubs"), F.max("members").alias("most_members"), F.sum("entries").alias("entries"), (F.max("entries") * entry_bytes).alias("largest_bytes"))


def overlap(parts: DataFrame) -> DataFrame:
    return parts.agg(F.count("*").alias("copies"), F.countDistinct("member").alias("clusters"))


def same_clustering(a: DataFrame, b: DataFrame) -> DataFrame:
    """Items whose labels differ or that one side lacks."""
    x, y = a.withColumnRenamed("label", "la"), b.withColumnRenamed("label", "lb")
    return x.join(y, "item", "full").agg(F.count_if(~F.col("la").eqNullSafe(F.col("lb"))).alias("mismatches"))


def _pairs(column: str):
    return F.col(column) * (F.col(column) - 1) / 2


def pair_quality(membership: DataFrame, truth: DataFrame) -> DataFrame:
    """Pairs found, true and both, with precision, recall and F1, from the contingency table."""
    both = membership.join(truth.select("item", F.col("label").alias("t")), "item")
    cells = both.groupBy("label", "t").agg(F.count("*").alias("n"))
    tp = cells.agg(F.sum(_pairs("n")).alias("tp"))
    found = cells.groupBy("label").agg(F.sum("n").alias("n")).agg(F.sum(_pairs("n")).alias("found"))
    true = cells.groupBy("t").agg(F.sum("n").alias("n")).agg(F.sum(_pairs("n")).alias("true_pairs"))
    one = tp.crossJoin(found).crossJoin(true)
    p, r = F.try_divide(F.col("tp"), F.col("found")), F.try_divide(F.col("tp"), F.col("true_pairs"))
    return one.select(F.col("tp").cast("long").alias("tp"), F.col("found").cast("long").alias("found"), F.col("true_pairs").cast("long").alias("true_pairs"), p.alias("precision"), r.alias("recall"), F.try_divide(2 * F.col("tp"), F.col("found") + F.col("true_pairs")).alias("f1"))


def rand_index(membership: DataFrame, truth: DataFrame) -> DataFrame:
    """Adjusted for chance."""
    q = pair_quality(membership, truth).crossJoin(membership.agg(F.count("*").alias("n")))
    expected = F.col("found") * F.col("true_pairs") / _pairs("n")
    return q.select(F.try_divide(F.col("tp") - expected, (F.col("found") + F.col("true_pairs")) / 2 - expected).alias("ari"))


def cluster_sizes(membership: DataFrame) -> DataFrame:
    return membership.groupBy("label").agg(F.count("*").alias("size"))


def size_histogram(membership: DataFrame) -> DataFrame:
    return cluster_sizes(membership).groupBy("size").agg(F.count("*").alias("clusters"))


def cluster_pairs(membership: DataFrame) -> DataFrame:
    a = membership.select("label", F.col("item").alias("a"))
    return a.join(membership.select("label", F.col("item").alias("b")), "label").where("a < b").select("a", "b")


def canonical_record(membership: DataFrame, records: DataFrame, order) -> DataFrame:
    """The first record of each cluster by `order`."""
    w = Window.partitionBy("label").orderBy(*order)
    return membership.join(records, "item").withColumn("r", F.row_number().over(w)).where("r = 1").drop("r")


def assign_new(pairs: DataFrame, membership: DataFrame, theta: int) -> DataFrame:
    """item, label for new items (lo side of pairs new-known): the nearest known item's cluster within theta."""
    near = pairs.where(F.col("d") <= theta).join(membership.withColumnRenamed("item", "known"), "known")
    return near.groupBy("item").agg(F.min(F.struct("d", "known", "label")).alias("b")).select("item", "b.label")


def hub_spoke_expected(hubs: DataFrame, hub: str, du: int) -> DataFrame:
    """Closed forms by round of mutual rounds over groups around the hubs: clusters and edges at its start, and merges."""
    i = hubs.agg(F.countDistinct(hub).alias("groups")).select("groups", F.explode(F.sequence(F.lit(1), F.lit(du))).alias("i"))
    groups, left = F.col("groups"), F.lit(du) + 2 - F.col("i")
    return i.select(F.col("i").cast("int").alias("round"), (groups * left).cast("long").alias("clusters_in"), (groups * left * (left - 1) / 2).cast("long").alias("edges_in"), groups.alias("merges"))

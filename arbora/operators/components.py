"""Connected components: the whole of minimum linkage, and an exact split of the others."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.storage import materialise
from .graph import Linkage


def connected(links: DataFrame, largest: bool = True) -> DataFrame:
    """node, label for every end of a link (a, b); labels jump along labels, so paths halve."""
    best, pick = (F.max, F.greatest) if largest else (F.min, F.least)
    both = materialise(links.select(F.explode(F.array(F.struct(F.col("a").alias("u"), F.col("b").alias("v")), F.struct(F.col("b").alias("u"), F.col("a").alias("v")))).alias("e")).select("e.u", "e.v").distinct(), "links")
    labels = materialise(both.groupBy(F.col("u").alias("node")).agg(best("v").alias("m")).select("node", pick("node", "m").alias("label")), "labels")
    while True:
        near = both.join(labels, both["v"] == labels["node"]).groupBy("u").agg(best("label").alias("m"))
        step = labels.join(near, labels["node"] == near["u"]).select("node", F.col("label").alias("old"), pick("label", "m").alias("label"))
        jump = step.select(F.col("node").alias("n2"), F.col("label").alias("l2"))
        step = materialise(step.join(jump, step["label"] == jump["n2"], "left").select("node", "old", pick("label", F.coalesce("l2", "label")).alias("label")), "labels")
        if step.where("label <> old").isEmpty():
            return step.select("node", "label")
        labels = step.select("node", "label")


def components(edges: DataFrame, linkage: Linkage, theta: int) -> DataFrame:
    """item, label of the graph of edges up to theta; clusters of other components never meet."""
    near = edges.where(linkage.distance() <= theta).select(F.col("lo").alias("a"), F.col("hi").alias("b"))
    return connected(near).select(F.col("node").alias("item"), "label")


def cluster_components(edges: DataFrame, items: DataFrame, theta: int) -> DataFrame:
    """Minimum linkage in one go: item, label."""
    near = edges.where(F.col("dmin") <= theta).select(F.col("lo").alias("a"), F.col("hi").alias("b"))
    found = connected(near).withColumnRenamed("node", "item")
    return items.join(found, "item", "left").select("item", F.coalesce("label", "item").alias("label"))

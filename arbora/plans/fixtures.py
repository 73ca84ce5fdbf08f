"""Small graphs with known answers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..operators.graph import Linkage, item_edges

#: Distances in thousandths (fixed values): six items, threshold 80, absent pairs 100.
SIX_ITEMS = {(1, 3): 30, (1, 2): 50, (2, 3): 50, (1, 6): 50, (3, 6): 80, (4, 5): 57, (4, 6): 60, (5, 6): 65, (3, 4): 90, (1, 4): 100, (1, 5): 100, (2, 4): 100, (2, 5): 100, (2, 6): 100, (3, 5): 100}
#: A partition must look beyond its lists: threshold 600, absent 1000, two neighbours, one edge.
FAR_NEEDED = {(0, 1): 10, (0, 2): 100, (1, 2): 900, (0, 3): 110, (1, 3): 50}
#: An absent pair counts: threshold 400, absent 1000.
ABSENT_PAIR = {(0, 1): 10, (0, 2): 100, (0, 3): 300, (1, 3): 300, (2, 3): 950}


def graph(spark: SparkSession, pairs: dict[tuple[int, int], int], theta: int, delta: int, kind: str = "average") -> tuple[DataFrame, DataFrame, int, Linkage]:
    """items, edges, theta, linkage in micro-units."""
    rows = spark.createDataFrame([(a, b, d * 1000) for (a, b), d in pairs.items()], "lo long, hi long, d long")
    items = spark.createDataFrame([(i,) for i in sorted({i for p in pairs for i in p})], "item long")
    return items, item_edges(rows), theta * 1000, Linkage(kind, delta * 1000)


def six_items(spark: SparkSession) -> tuple[DataFrame, DataFrame, int, Linkage]:
    return graph(spark, SIX_ITEMS, 80, 100)

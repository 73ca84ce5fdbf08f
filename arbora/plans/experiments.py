"""The parameter sweeps: caps of neighbours and lists, copies of each record, share of the groups.

Each query runs hub rounds once for each setting, over whole records, and returns one row a setting.
Seconds include the writes of the rounds, not the building of the graph.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.graph import item_edges
from ..sources import similarity as sim
from ..sources.storage import materialise
from . import rounds as R
from .workloads import WORKLOADS, copied

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
#: Settings of the sweeps (fixed values).
CAPS = (5, 10, 50, 100, 500, 1000)
COPIES = (1, 3, 5, 7, 9)
PERCENTS = (20, 40, 60, 80, 100)
ROW = "setting int, items long, edges long, rounds int, merges long, secs double"


def _run(setting: int, items: DataFrame, edges: DataFrame, w, k_n: int = 500, k_l: int = 500) -> tuple:
    items, edges = materialise(items, "items"), materialise(edges, "edges")
    began = time.perf_counter()
    out = R.cluster_hub_rounds(edges, items, w.theta, w.linkage(), k_n=k_n, k_l=k_l)
    return setting, items.count(), edges.count(), len(out.rounds), sum(r["merges"] for r in out.rounds), time.perf_counter() - began


def caps(spark, folder, workload: str, neighbours: bool, settings: tuple[int, ...] = CAPS) -> DataFrame:
    """One cap runs through the settings, the other stays at 500."""
    w = WORKLOADS[workload]
    items, edges = (materialise(t, "sweep") for t in w.load(spark, folder))
    return spark.createDataFrame([_run(k, items, edges, w, *((k, 500) if neighbours else (500, k))) for k in settings], ROW)


def sizes(spark, folder, source: str, copies: tuple[int, ...] = (9,), percents: tuple[int, ...] = (100,)) -> DataFrame:
    """Hub rounds over records with more and more copies, or over more and more groups of them."""
    w = WORKLOADS[f"uniform_{source}"]
    rows = []
    for n in copies:
        for percent in percents:
            c = materialise(copied(spark, folder, source, copies=n, percent=percent), "copies")
            edges = item_edges(sim.jaccard_edges(c.select("item", F.col("words").alias("tokens")), w.theta))
            rows.append(_run(n if len(copies) > 1 else percent, c.select("item"), edges, w))
    return spark.createDataFrame(rows, ROW)


QUERIES["x_neighbour_caps"] = lambda s, d: caps(s, d, "copurchase", True)
QUERIES["x_list_caps"] = lambda s, d: caps(s, d, "copurchase", False)
QUERIES["x_copies"] = lambda s, d: sizes(s, d, "benchmark", copies=COPIES)
QUERIES["x_groups"] = lambda s, d: sizes(s, d, "people", percents=PERCENTS)

"""User functions: vectorised scalar and aggregate functions, and a table function."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType, Row


@F.pandas_udf(LongType())
def jaccard_pandas(a: pd.Series, b: pd.Series) -> pd.Series:
    """The same as functions.columns.jaccard, batch by batch."""

    def one(x, y):
        x, y = set(x), set(y)
        union = len(x | y)
        return 1_000_000 * (union - len(x & y)) // union if union else 0

    return pd.Series([one(x, y) for x, y in zip(a, b, strict=True)], dtype="int64")


@F.pandas_udf(DoubleType())
def spread(x: pd.Series) -> float:
    """Largest minus smallest of a group."""
    return float(x.max() - x.min()) if len(x) else 0.0


def register_cluster_table(spark: SparkSession, delta: int, name: str = "cluster_table") -> None:
    """SQL access to the sequential method: a table function over TABLE(edges) PARTITION BY a component."""
    from pyspark.sql.functions import udtf

    from ..operators.sequential import cluster_rows

    @udtf(returnType="left: long, right: long, dist: double, label: long, size: long")
    class ClusterTable:
        def __init__(self):
            self.rows, self.theta = [], 0

        def eval(self, row: Row, theta: int):
            self.rows.append((row["lo"], row["hi"], 1, 1, row["d"], 1, row["d"], row["d"]))
            self.theta = theta

        def terminate(self):
            yield from cluster_rows(self.rows, self.theta, "average", delta)

    spark.udtf.register(name, ClusterTable)

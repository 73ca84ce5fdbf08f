"""Where intermediate and final tables are kept."""

from __future__ import annotations

import gc
import uuid

from pyspark.sql import DataFrame, SparkSession


def read_table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path below spark.checkpoint.dir, which the driver and all executors share."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        base = found.get() if found.isDefined() else spark.conf.get("spark.sql.warehouse.dir") + "/_scratch"
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def kept(df: DataFrame, name: str) -> tuple[DataFrame, str]:
    """materialise, and the path for `forget`; packed tighter, as such tables are the largest."""
    path = scratch(df.sparkSession, name)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), path


def forget(spark: SparkSession, path: str) -> None:
    """Delete a table of `kept` that nothing reads any more."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
    sweep(spark)


def sweep(spark: SparkSession) -> None:
    """Spark drops shuffle files once the driver has collected the plans that wrote them."""
    gc.collect()
    spark._jvm.System.gc()


def materialise(df: DataFrame, name: str = "round") -> DataFrame:
    """A Parquet round trip: the plan starts anew from files that survive lost executors."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_membership(membership: DataFrame, path: str, workload: str) -> None:
    """Clusters of one workload as a partition of a table by workload."""
    from pyspark.sql import functions as F

    membership.withColumn("workload", F.lit(workload)).write.mode("append").partitionBy("workload").parquet(path)


def write_trace(trace: DataFrame, path: str, workload: str, method: str) -> None:
    from pyspark.sql import functions as F

    trace.withColumn("workload", F.lit(workload)).withColumn("method", F.lit(method)).write.mode("append").partitionBy("workload", "method").parquet(path)


EDGE_INPUT = "lo long, hi long, d long"


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """lo, hi, d (micro-units) from parquet, csv, json or orc, with the schema given, never guessed."""
    if fmt not in ("parquet", "csv", "json", "orc"):
        raise ValueError(f"unknown format {fmt}")
    reader = spark.read.schema(EDGE_INPUT)
    if fmt == "csv":
        reader = reader.option("header", True).option("mode", "FAILFAST")
    return reader.format(fmt).load(path)

"""Sinks: an append-only answer log, state snapshots and cluster exports."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def append_log(log: DataFrame, path: str) -> None:
    """Answers, partitioned by run and round; replaying the log restores the state."""
    log.write.mode("append").partitionBy("run", "round").parquet(path)


def read_log(spark: SparkSession, path: str, run: int | None = None) -> DataFrame:
    rows = spark.read.parquet(path)
    return rows if run is None else rows.filter(F.col("run") == run)


def snapshot(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A state table bucketed by its join key, so later rounds join without a shuffle of it."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def export_clusters(state: DataFrame, path: str, fmt: str = "json") -> None:
    """(cluster, size, members); members of one cluster fit one row by the component limit."""
    rows = state.groupBy("cluster").agg(F.count("*").alias("size"), F.sort_array(F.collect_list("rec")).alias("members"))
    rows.write.mode("overwrite").format(fmt).save(path)


def cluster_edges(pairs: DataFrame, state: DataFrame) -> DataFrame:
    """Edge list for drawing: (u, v, cluster, band) of pairs inside clusters, band the probability's tenth."""
    a, b = state.select(F.col("rec").alias("u"), "cluster"), state.select(F.col("rec").alias("v"), F.col("cluster").alias("c2"))
    rows = pairs.join(a, "u").join(b, "v").filter("cluster = c2")
    return rows.select("u", "v", "cluster", F.least(F.floor(F.col("ppm") / 100_000), F.lit(9)).cast("int").alias("band"))

"""Global ranks and running sums without a window over one partition."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .scratch import keep_table, shuffle_partitions

ROW_BITS = 33


def global_rank(df: DataFrame, order: list[Column], name: str = "rank") -> DataFrame:
    """``df`` with its rank from 1 by ``order``: a range partitioning, sorted partitions, and offsets per partition (one row a partition
    is broadcast)."""
    spark = df.sparkSession
    rows = df.repartitionByRange(shuffle_partitions(spark), *order).sortWithinPartitions(*order)
    rows = keep_table(rows.withColumn("_at", F.monotonically_increasing_id()), "rank")
    part = F.shiftright("_at", ROW_BITS)
    counts = rows.groupBy(part.alias("_p")).agg(F.count("*").alias("n"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = counts.select("_p", before.alias("_o"))
    rows = rows.withColumn("_p", part).join(F.broadcast(offsets), "_p")
    return rows.withColumn(name, F.col("_o") + F.col("_at").bitwiseAND((1 << ROW_BITS) - 1) + 1).drop("_p", "_o", "_at")


def running_sum(df: DataFrame, keys: list[str], position: str, value: str, name: str, block: int = 65_536) -> DataFrame:
    """Running sum of ``value`` by ``position`` (whole numbers) per ``keys``: sums within blocks plus the blocks before."""
    rows = df.withColumn("_b", F.floor(F.col(position) / block))
    sums = rows.groupBy(*keys, "_b").agg(F.sum(value).alias("_s"))
    order = Window.partitionBy(*keys).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    before = sums.select(*keys, "_b", F.coalesce(F.sum("_s").over(order), F.lit(0)).alias("_o"))
    inner = Window.partitionBy(*keys, "_b").orderBy(position).rowsBetween(Window.unboundedPreceding, 0)
    rows = rows.withColumn("_r", F.sum(value).over(inner)).join(before, [*keys, "_b"])
    return rows.withColumn(name, F.col("_r") + F.col("_o")).drop("_b", "_r", "_o")

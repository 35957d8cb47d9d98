"""Connected components of an edge table by alternating star contractions.

Each round re-hangs every node's larger neighbours on the smallest node of its neighbourhood, then every node's smaller
neighbours likewise; both are one aggregation (combined before the shuffle, so hubs arrive as one row a map task) and one
equi-join. The number of rounds grows with the square of the logarithm of the nodes, whatever the diameter. The driver sees one count and
one checksum a round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recallfirst.plans.scratch import keep_table


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("k"), F.least("u", "m").alias("m"))
    return both.filter("v > u").join(least, F.col("u") == F.col("k")).select(F.col("v").alias("u"), F.col("m").alias("v"))


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m")).withColumnRenamed("u", "k")
    hung = down.join(least, F.col("u") == F.col("k")).filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return hung.unionByName(least.select(F.col("k").alias("u"), F.col("m").alias("v")))


def connected(edges: DataFrame, max_rounds: int = 100) -> DataFrame:
    """(node, component): component is the least node id reachable. ``edges`` has LONG columns u and v; loops and nulls are ignored,
    nodes without an edge do not appear."""
    now = keep_table(edges.select("u", "v").filter("u <> v").distinct(), "components")
    mark = None
    for _ in range(max_rounds):
        now = keep_table(_small_star(_large_star(now)).distinct(), "components")
        new = tuple(now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if new == mark:
            break
        mark = new
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())

"""Similarity to probability: equal-count buckets, exhaustive, sampled, equal-width and identity maps.

pairs: (u, v, sim_ppm, label). Ties of similarity stay in one bucket, so buckets are found over the distinct similarities (a
small table), never by ranking pairs.
"""

from __future__ import annotations

from math import isqrt, log2

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from recallfirst.functions.columns import pair_hash


def virtual_size(n_pairs: int) -> int:
    """n' with C(n', 2) the nearest to the number of pairs."""
    return (1 + isqrt(1 + 8 * n_pairs)) // 2


def buckets(pairs: DataFrame, width: int) -> DataFrame:
    """(sim_ppm, bucket): distinct similarities from high to low cut after every ``width`` pairs; a row with a column ``n`` is so many pairs."""
    counts = pairs.groupBy("sim_ppm").agg((F.sum("n") if "n" in pairs.columns else F.count("*")).alias("c"))
    upto = F.sum("c").over(Window.orderBy(F.desc("sim_ppm")))
    return counts.withColumn("bucket", F.floor((upto - 1) / width).cast("int")).select("sim_ppm", "bucket")


def width_buckets(pairs: DataFrame, n: int) -> DataFrame:
    return pairs.select("sim_ppm").distinct().withColumn("bucket", F.least(F.floor(F.col("sim_ppm") * n / 1_000_000), F.lit(n - 1)).cast("int"))


def calibrate(pairs: DataFrame, cuts: DataFrame, share_ppm: int = 1_000_000, top: int | None = None, seed: int = 0) -> DataFrame:
    """(bucket, n_pairs, n_asked, n_yes, ppm): the share of yes among the asked pairs of each bucket.

    ``share_ppm`` of the pairs are asked, picked by a portable hash, in the ``top`` first buckets alone; others get 0."""
    picked = pair_hash("u", "v", seed) * 1_000_000 < F.lit(share_ppm * 2_147_483_647)
    rows = pairs.join(cuts, "sim_ppm").withColumn("asked", picked & (F.col("bucket") < (top if top is not None else 1 << 30)))
    out = rows.groupBy("bucket").agg(F.count("*").alias("n_pairs"), F.count_if("asked").alias("n_asked"), F.count_if(F.col("asked") & F.col("label")).alias("n_yes"))
    return out.withColumn("ppm", F.when(F.col("n_asked") > 0, F.floor(F.col("n_yes") * 1_000_000 / F.col("n_asked"))).otherwise(F.lit(0)).cast("long"))


def exhaustive(counted: DataFrame, cuts: DataFrame) -> DataFrame:
    """``calibrate`` with every pair asked, over (sim_ppm, label, n): n pairs of one similarity and label."""
    out = counted.join(cuts, "sim_ppm").groupBy("bucket").agg(F.sum("n").alias("n_pairs"), F.sum("n").alias("n_asked"), F.sum(F.when(F.col("label"), F.col("n")).otherwise(F.lit(0))).alias("n_yes"))
    return out.withColumn("ppm", F.floor(F.col("n_yes") * 1_000_000 / F.col("n_asked")).cast("long"))


def sampled(pairs: DataFrame, cuts: DataFrame, n_prime: int, seed: int = 0) -> DataFrame:
    """The cheap map: a fraction 2 log n' / n' of each of the first n' / log n' buckets, about n' questions."""
    share = min(1.0, 2 * log2(max(2, n_prime)) / n_prime)
    return calibrate(pairs, cuts, int(share * 1_000_000), max(1, int(n_prime / log2(max(2, n_prime)))), seed)


def apply_map(pairs: DataFrame, cuts: DataFrame, mapping: DataFrame) -> DataFrame:
    return pairs.join(cuts, "sim_ppm").join(mapping.select("bucket", "ppm"), "bucket")


def identity(pairs: DataFrame) -> DataFrame:
    return pairs.withColumn("ppm", F.col("sim_ppm"))


def calibration_error(sampled_maps: DataFrame, exhaustive: DataFrame) -> DataFrame:
    """Per bucket over seeds: trimmed mean, least and greatest sampled probability beside the exhaustive one."""
    order = Window.partitionBy("bucket").orderBy("ppm", "seed")
    rows = sampled_maps.withColumn("r", F.row_number().over(order)).withColumn("k", F.count("*").over(Window.partitionBy("bucket")))
    inner = F.when((F.col("k") <= 2) | ((F.col("r") > 1) & (F.col("r") < F.col("k"))), F.col("ppm"))
    out = rows.groupBy("bucket").agg(F.floor(F.avg(inner)).cast("long").alias("trimmed_ppm"), F.min("ppm").alias("least_ppm"), F.max("ppm").alias("most_ppm"))
    return out.join(exhaustive.select("bucket", F.col("ppm").alias("exact_ppm")), "bucket")

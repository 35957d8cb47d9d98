"""Candidate pairs: token blocks, a budget of pairs by block size, and pairs taken once over overlapping blocks."""

from __future__ import annotations

from math import ceil, log2

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from recallfirst.kernels.overlaps import Lists, overlaps
from recallfirst.plans.ranking import global_rank
from recallfirst.plans.scratch import keep_table

from .components import connected


def token_blocks(records: DataFrame, feats: str = "feats") -> DataFrame:
    """(key, rec) for every token of every record."""
    return records.select(F.explode(F.array_distinct(feats)).alias("key"), "rec")


def block_sizes(blocks: DataFrame) -> DataFrame:
    return blocks.groupBy("key").agg(F.count("*").alias("size"))


def budget_of(n: int, exponent: float = 2) -> int:
    """n log^c n, base 2."""
    return int(n * log2(max(2, n)) ** exponent)


def within_budget(blocks: DataFrame, budget: int | None, fill: bool = True) -> DataFrame:
    """Blocks by non-decreasing size while their pairs, duplicates included, stay within ``budget``, all of them if it is None; (key, rec, size).

    Only a histogram over block sizes is cumulated, and its cutoff is one row; blocks of the boundary size are taken by key
    until the budget is used up, or left out together without ``fill``."""
    sizes = block_sizes(blocks).filter("size > 1")
    if budget is None:
        return blocks.join(sizes, "key")
    each = (F.col("size") * (F.col("size") - 1) / 2).cast("long")
    by_size = sizes.groupBy("size").agg((F.count("*") * F.first(each)).alias("pairs"))
    run = by_size.withColumn("upto", F.sum("pairs").over(Window.orderBy("size")))
    fits = F.col("upto") <= budget
    cut = run.agg(F.max(F.when(fits, F.col("size"))).alias("size"), F.max(F.when(fits, F.col("upto"))).alias("used"), F.min(F.when(~fits, F.col("size"))).alias("next")).first()
    kept = sizes.filter(F.col("size") <= (cut["size"] or 0))
    room = (budget - (cut["used"] or 0)) // (cut["next"] * (cut["next"] - 1) // 2) if cut["next"] else 0
    if fill and room:
        kept = kept.unionByName(global_rank(sizes.filter(F.col("size") == cut["next"]), [F.col("key")]).filter(F.col("rank") <= room).select("key", "size"))
    return blocks.join(kept, "key")


def block_pairs(blocks: DataFrame) -> DataFrame:
    """Distinct pairs u < v of (key, rec, size) blocks: a pair is kept only in its least common block, so no shuffle is spent on
    duplicates."""
    keys = blocks.groupBy("rec").agg(F.sort_array(F.collect_list(F.struct("size", "key"))).alias("keys"))
    rows = blocks.join(keys, "rec")
    a, b = rows.select("key", "size", F.col("rec").alias("u"), F.col("keys").alias("ku")), rows.select("key", F.col("rec").alias("v"), F.col("keys").alias("kv"))
    least = F.array_min(F.array_intersect("ku", "kv"))
    return a.join(b, "key").filter("u < v").filter((least["key"] == F.col("key")) & (least["size"] == F.col("size"))).select("u", "v", F.col("key").alias("block"))


def met_pairs(blocks: DataFrame) -> DataFrame:
    """Distinct pairs u < v of (key, rec) blocks by one aggregation: for records in so many blocks, such as whole documents, that looking
    for the least common one costs more than shuffling the pairs, whose number the budget bounds."""
    a, b = blocks.select("key", F.col("rec").alias("u")), blocks.select("key", F.col("rec").alias("v"))
    return a.join(b, "key").filter("u < v").select("u", "v").distinct()


def block_similarities(blocks: DataFrame, sets: DataFrame, chunk: int = 3_000_000) -> DataFrame:
    """(u, v, sim_ppm) of the distinct pairs u < v of (key, rec) blocks: Jaccard similarity, in millionths, of (rec, feats) sets of LONGs.

    Sets are too long to travel with each of their pairs: records are dealt into chunks of some ``chunk`` members, every two chunks meet in one task,
    and the pairs are made there from the keys that each set brings along. So a set is shuffled once per chunk and a pair never. Callers hand in distinct sets."""
    keys = blocks.groupBy("rec").agg(F.collect_set(F.xxhash64("key")).alias("keys"))
    rows = keep_table(sets.join(keys, "rec"), "block-sets")
    n = max(4, ceil((rows.agg(F.sum(F.size("feats") + F.size("keys"))).first()[0] or 0) / chunk))
    own, other = F.pmod(F.xxhash64("rec"), F.lit(n)), F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    rows = rows.withColumn("own", own.cast("int")).withColumn("other", other)
    rows = rows.select(F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), (F.col("own") <= F.col("other")).alias("first"), "rec", "keys", "feats")

    def meet(pdf: pd.DataFrame) -> pd.DataFrame:
        same = bool(pdf["i"].iloc[0] == pdf["j"].iloc[0])
        parts = list(overlaps(pdf["rec"].to_numpy(), pdf["first"].to_numpy(), Lists(pdf["keys"]), Lists(pdf["feats"]), same))
        return pd.DataFrame(dict(zip(("u", "v", "sim_ppm"), (np.concatenate(x) for x in zip(*parts, strict=True)), strict=True)) if parts else {"u": [], "v": [], "sim_ppm": []}, dtype="int64")

    # few rows of much work: a fixed number of partitions, which adaptive execution leaves apart
    return rows.repartition(n * (n + 1) // 2, "i", "j").groupBy("i", "j").applyInPandas(meet, "u long, v long, sim_ppm long")


def all_pairs(records: DataFrame, max_pairs: int = 5_000_000) -> DataFrame:
    """Single block, guarded: every pair u < v."""
    n = records.count()
    if n * (n - 1) // 2 > max_pairs:
        raise ValueError(f"{n} records make more than {max_pairs} pairs; use blocks")
    a, b = records.select(F.col("rec").alias("u")), records.select(F.col("rec").alias("v"))
    return a.join(F.broadcast(b), F.col("u") < F.col("v"))


def sides_differ(pairs: DataFrame, records: DataFrame) -> DataFrame:
    """Clean-clean: pairs across the two sides alone."""
    a, b = records.select(F.col("rec").alias("u"), F.col("side").alias("su")), records.select(F.col("rec").alias("v"), F.col("side").alias("sv"))
    return pairs.join(a, "u").join(b, "v").filter("su <> sv").drop("su", "sv")


def budget_exponent(blocks: DataFrame, matches: DataFrame, n: int, most: int = 4) -> int:
    """Least whole c for which n log^c n keeps every match that shares a block; ``matches`` is (u, v)."""
    sizes = block_sizes(blocks)
    keyed = blocks.join(sizes, "key")
    a, b = keyed.select("key", "size", F.col("rec").alias("u")), keyed.select("key", F.col("rec").alias("v"))
    need = a.join(matches, "u").join(b, ["key", "v"]).groupBy("u", "v").agg(F.min("size").alias("size")).agg(F.max("size")).first()[0] or 0
    each = (F.col("size") * (F.col("size") - 1) / 2).cast("long")
    pairs = sizes.filter((F.col("size") > 1) & (F.col("size") <= need)).agg(F.sum(each)).first()[0] or 0
    return next((c for c in range(most) if budget_of(n, c) >= pairs), most)


def similar_pairs(sets: DataFrame, num: int, den: int) -> DataFrame:
    """Pairs u < v of (rec, feats) whose sets have a Jaccard similarity of num / den at least.

    Sets are ordered by how rare their members are; two similar sets share a member among the first few of each, so only these
    prefixes meet, and sets that could not reach the share by size alone do not. Callers hand in distinct sets."""
    members = sets.filter(F.size("feats") > 0).select("rec", F.size("feats").alias("n"), F.explode("feats").alias("x"))
    seen = members.groupBy("x").agg(F.count("*").alias("freq"))
    ordered = members.join(seen, "x").groupBy("rec", "n").agg(F.sort_array(F.collect_list(F.struct("freq", "x"))).alias("o"))
    keep = F.col("n") - F.ceil(F.col("n") * num / den).cast("int") + 1
    prefix = ordered.select("rec", "n", F.explode(F.slice("o", F.lit(1), keep)).alias("m")).filter("m.freq > 1").select("rec", "n", F.col("m.x").alias("x"))
    a, b = prefix.select(F.col("rec").alias("u"), F.col("n").alias("nu"), "x"), prefix.select(F.col("rec").alias("v"), F.col("n").alias("nv"), "x")
    size = (F.least("nu", "nv") * den >= F.greatest("nu", "nv") * num) & (F.col("u") < F.col("v"))
    met = a.join(b, "x").filter(size).select("u", "v").distinct()
    fu, fv = sets.select(F.col("rec").alias("u"), F.col("feats").alias("fu")), sets.select(F.col("rec").alias("v"), F.col("feats").alias("fv"))
    both = F.size(F.array_intersect("fu", "fv"))
    return met.join(fu, "u").join(fv, "v").filter(both * (den + num) >= (F.size("fu") + F.size("fv")) * num).select("u", "v")


def silver(sets: DataFrame, num: int = 1, den: int = 2) -> DataFrame:
    """(rec, entity): a silver standard, components of sets with a Jaccard similarity of num / den at least; entity is the least record.

    Equal sets are one node, so a group of copies never makes pairs; records with an empty set stand alone."""
    named = sets.select("rec", F.when(F.size("feats") > 0, F.sha2(F.array_join(F.sort_array("feats"), "\x01"), 256)).otherwise(F.concat(F.lit("r"), F.col("rec"))).alias("name"), "feats")
    nodes = keep_table(named.groupBy("name").agg(F.min("rec").alias("node")), "silver-nodes")
    distinct = keep_table(named.join(nodes, "name").filter("rec = node").select("rec", "feats"), "silver-sets")
    found = connected(similar_pairs(distinct, num, den)).select("node", "component")
    owner = nodes.join(found, "node", "left").select("name", F.coalesce("component", "node").alias("entity"))
    return named.join(owner, "name").select("rec", "entity")

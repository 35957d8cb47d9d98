"""Orders that ask without expecting gains: sorted neighbourhood, progressive blocks, plain likelihood, random."""

from __future__ import annotations

from heapq import heappop, heappush

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from recallfirst.functions.columns import pair_hash
from recallfirst.plans.ranking import global_rank
from recallfirst.plans.scratch import keep_table


def sorted_neighbourhood(records: DataFrame, key: str, max_dist: int) -> DataFrame:
    """(dist, u, v): pairs by distance of rank in key order, near ones first; one equi-join on rank + distance."""
    ranked = global_rank(records.select("rec", F.col(key).alias("_k")), [F.col("_k"), F.col("rec")]).select("rec", "rank")
    left = ranked.select(F.col("rec").alias("x"), "rank").withColumn("dist", F.explode(F.sequence(F.lit(1), F.lit(max_dist))))
    rows = left.join(ranked.select(F.col("rec").alias("y"), F.col("rank").alias("r2")), F.col("rank") + F.col("dist") == F.col("r2"))
    return rows.select(F.col("dist").cast("long").alias("dist"), F.col("rank").alias("at"), F.least("x", "y").alias("u"), F.greatest("x", "y").alias("v"))


def look_ahead(neighbours: DataFrame) -> DataFrame:
    """(round, dist, at, u, v, label): a sorted neighbourhood in which a yes at (i, j) has (i, j + 1) asked at once.

    ``neighbours`` is (dist, at, u, v, label), ``at`` the rank i. The partner (i + 1, j) of a yes is nearer and asked before. So the
    round of a pair follows from the last no of its left end: one window over at most as many rows as distances."""
    before = Window.partitionBy("at").orderBy("dist").rowsBetween(Window.unboundedPreceding, -1)
    last_no = F.max(F.when(~F.col("label"), F.col("dist"))).over(before)
    return neighbours.withColumn("round", F.coalesce(last_no, F.lit(0).cast("long")) + 1).select("round", "dist", "at", "u", "v", "label")


def in_given_order(pairs: DataFrame, *order) -> DataFrame:
    """``pairs`` with probabilities that fall along ``order``, so that the likelihood strategy asks them in that order and leaves out
    what can be inferred."""
    ranked = global_rank(pairs, list(order), "_place")
    return ranked.withColumn("ppm", F.lit(1 << 40) - F.col("_place")).drop("_place")


def progressive_blocks(records: DataFrame, gold: DataFrame, key: str, block_size: int, rounds: int | None, per_round: int) -> DataFrame:
    """(round, bu, bv, u, v, label): equal blocks of the key order are compared inside, then block pairs next to the densest in
    yes-answers among all compared so far, ``per_round`` of them a round; without ``rounds``, until every block pair is compared.

    Yes-answers of a block pair follow from entity counts per block, so rounds are laid out on the driver, which holds one
    number per block pair, and all pairs are made by one join."""
    spark = records.sparkSession
    ranked = global_rank(records.select("rec", F.col(key).alias("_k")), [F.col("_k"), F.col("rec")])
    placed = ranked.select("rec", F.floor((F.col("rank") - 1) / block_size).cast("long").alias("b"))
    placed = keep_table(placed.join(gold.select("rec", "entity"), "rec"), "placed")
    size = {r["b"]: r["count"] for r in placed.groupBy("b").count().collect()}
    held = placed.groupBy("b", "entity").count()
    a, b = held.select("entity", F.col("b").alias("bu"), F.col("count").alias("x")), held.select("entity", F.col("b").alias("bv"), F.col("count").alias("y"))
    both = F.when(F.col("bu") == F.col("bv"), F.col("x") * (F.col("x") - 1) / 2).otherwise(F.col("x") * F.col("y"))
    yes = {(r["bu"], r["bv"]): r["yes"] for r in a.join(b, "entity").filter("bu <= bv").groupBy("bu", "bv").agg(F.sum(both).alias("yes")).collect()}

    def density(u: int, v: int) -> float:
        x, y = size.get(u, 0), size.get(v, 0)
        return yes.get((u, v), 0) / max(1, x * (x - 1) // 2 if u == v else x * y)

    last = max(size, default=-1)
    todo, cells, seen, queue = [(x, x) for x in range(last + 1)], [], {(x, x) for x in range(last + 1)}, []
    r = 0
    while todo and (rounds is None or r < rounds):
        cells += [(r, *c) for c in todo]
        for c in todo:
            heappush(queue, (-density(*c), c))
        r, todo = r + 1, []
        while queue and not todo:
            best = [heappop(queue)[1] for _ in range(min(per_round, len(queue)))]
            todo = sorted({p for x, y in best for p in ((x, y + 1), (x - 1, y)) if 0 <= p[0] <= p[1] <= last} - seen)
            seen.update(todo)
    grid = spark.createDataFrame(cells, "round int, bu long, bv long")
    a = placed.select(F.col("rec").alias("x"), F.col("b").alias("bu"), F.col("entity").alias("ex"))
    b = placed.select(F.col("rec").alias("y"), F.col("b").alias("bv"), F.col("entity").alias("ey"))
    pairs = a.join(F.broadcast(grid), "bu").join(b, "bv").filter((F.col("bu") != F.col("bv")) | (F.col("x") < F.col("y")))
    return pairs.select("round", "bu", "bv", F.least("x", "y").alias("u"), F.greatest("x", "y").alias("v"), (F.col("ex") == F.col("ey")).alias("label"))


def likelihood_order(pairs: DataFrame) -> DataFrame:
    return global_rank(pairs, [F.desc("ppm"), F.col("u"), F.col("v")], "step")


def random_order(pairs: DataFrame, seed: int) -> DataFrame:
    return global_rank(pairs.withColumn("_h", pair_hash("u", "v", seed)), [F.col("_h"), F.col("u"), F.col("v")], "step").drop("_h")


def best_of(scores: DataFrame) -> DataFrame:
    """The setting with the best score per data set: (dataset, setting, score)."""
    return scores.groupBy("dataset").agg(F.max_by("setting", F.struct("score", "setting")).alias("setting"), F.max("score").alias("score"))

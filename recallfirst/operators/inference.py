"""Transitivity on DataFrames: closures, inferability, contraction and deletion.

answers: (u, v, label[, step]); state: (rec, cluster, size), cluster = least member; frontier: one row per open pair of clusters
(cu, cv, ppm_max, ppm_sum, n_pairs, size_u, size_v, best_u, best_v) with cu < cv.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recallfirst.plans.ranking import global_rank

from .components import connected


def clusters_at(answers: DataFrame, records: DataFrame, step: int | None = None) -> DataFrame:
    """T-clusters after ``step`` answers: (rec, cluster, size) for every record."""
    yes = answers.filter("label") if step is None else answers.filter(F.col("label") & (F.col("step") <= step))
    found = connected(yes.select("u", "v"))
    rows = records.select("rec").join(found, F.col("rec") == F.col("node"), "left").select("rec", F.coalesce("component", "rec").alias("cluster"))
    sizes = rows.groupBy("cluster").agg(F.count("*").alias("size"))
    return rows.join(sizes, "cluster").select("rec", "cluster", "size")


def positive_closure(state: DataFrame) -> DataFrame:
    """All pairs u < v known to match."""
    a, b = state.select(F.col("rec").alias("u"), "cluster"), state.select(F.col("rec").alias("v"), "cluster")
    return a.join(b, "cluster").filter("u < v").select("u", "v")


def barriers(answers: DataFrame, state: DataFrame) -> DataFrame:
    """(cu, cv), cu < cv: cluster pairs known to differ."""
    no = answers.filter("not label").select("u", "v")
    rows = _owned(no, state)
    return rows.select(F.least("cu", "cv").alias("cu"), F.greatest("cu", "cv").alias("cv")).distinct()


negative_closure = barriers


def _owned(pairs: DataFrame, state: DataFrame) -> DataFrame:
    a = state.select(F.col("rec").alias("u"), F.col("cluster").alias("cu"), F.col("size").alias("size_u"))
    b = state.select(F.col("rec").alias("v"), F.col("cluster").alias("cv"), F.col("size").alias("size_v"))
    return pairs.join(a, "u").join(b, "v")


def infer(pairs: DataFrame, answers: DataFrame, state: DataFrame) -> DataFrame:
    """Each pair's status: YES and NO can be inferred, OPEN cannot."""
    walls = barriers(answers, state).select(F.col("cu").alias("lo"), F.col("cv").alias("hi"), F.lit(True).alias("wall"))
    rows = _owned(pairs.select("u", "v"), state).withColumns({"lo": F.least("cu", "cv"), "hi": F.greatest("cu", "cv")}).join(walls, ["lo", "hi"], "left")
    status = F.when(F.col("cu") == F.col("cv"), "YES").when(F.col("wall"), "NO").otherwise("OPEN")
    return rows.select("u", "v", status.alias("status"))


def contract(pairs: DataFrame, state: DataFrame) -> DataFrame:
    """Candidate pairs (u, v, ppm) to the frontier: the most probable pair between two clusters survives, sums ride along."""
    rows = _owned(pairs.select("u", "v", "ppm"), state).filter("cu <> cv")
    swap = F.col("cu") > F.col("cv")
    rows = rows.select(F.least("cu", "cv").alias("cu"), F.greatest("cu", "cv").alias("cv"), F.when(swap, F.col("size_v")).otherwise(F.col("size_u")).alias("size_u"), F.when(swap, F.col("size_u")).otherwise(F.col("size_v")).alias("size_v"), "u", "v", "ppm")
    best = F.max_by(F.struct("u", "v"), F.struct("ppm", -F.col("u"), -F.col("v"))).alias("best")
    out = rows.groupBy("cu", "cv", "size_u", "size_v").agg(F.max("ppm").alias("ppm_max"), F.sum("ppm").alias("ppm_sum"), F.count("*").alias("n_pairs"), best)
    return out.select("cu", "cv", "ppm_max", "ppm_sum", "n_pairs", "size_u", "size_v", F.col("best.u").alias("best_u"), F.col("best.v").alias("best_v"))


def recontract(frontier: DataFrame, relabel: DataFrame) -> DataFrame:
    """Frontier after merges given as (old, new, size): parallel edges combine, inner edges go."""
    a = relabel.select(F.col("old").alias("cu"), F.col("new").alias("nu"), F.col("size").alias("su"))
    b = relabel.select(F.col("old").alias("cv"), F.col("new").alias("nv"), F.col("size").alias("sv"))
    rows = frontier.join(a, "cu", "left").join(b, "cv", "left")
    rows = rows.withColumns({"cu": F.coalesce("nu", "cu"), "cv": F.coalesce("nv", "cv"), "size_u": F.coalesce("su", "size_u"), "size_v": F.coalesce("sv", "size_v")}).filter("cu <> cv")
    swap = F.col("cu") > F.col("cv")
    rows = rows.select(F.least("cu", "cv").alias("cu"), F.greatest("cu", "cv").alias("cv"), F.when(swap, F.col("size_v")).otherwise(F.col("size_u")).alias("size_u"), F.when(swap, F.col("size_u")).otherwise(F.col("size_v")).alias("size_v"), "ppm_max", "ppm_sum", "n_pairs", "best_u", "best_v")
    best = F.max_by(F.struct("best_u", "best_v"), F.struct("ppm_max", -F.col("best_u"), -F.col("best_v"))).alias("best")
    out = rows.groupBy("cu", "cv", "size_u", "size_v").agg(F.max("ppm_max").alias("ppm_max"), F.sum("ppm_sum").alias("ppm_sum"), F.sum("n_pairs").alias("n_pairs"), best)
    return out.select("cu", "cv", "ppm_max", "ppm_sum", "n_pairs", "size_u", "size_v", F.col("best.best_u").alias("best_u"), F.col("best.best_v").alias("best_v"))


def delete(frontier: DataFrame, walls: DataFrame) -> DataFrame:
    """Frontier without the cluster pairs known to differ."""
    return frontier.join(walls.select("cu", "cv"), ["cu", "cv"], "left_anti")


def top_pairs(frontier: DataFrame, w: int) -> DataFrame:
    return frontier.orderBy(F.desc("ppm_max"), "best_u", "best_v").limit(w)


def top_nodes(expected: DataFrame, processed: DataFrame, w: int) -> DataFrame:
    return expected.join(processed.select("rec"), "rec", "left_anti").orderBy(F.desc("ps_ppm"), "rec").limit(w)


def node_questions(pairs: DataFrame, state: DataFrame, processed: DataFrame, by: str = "p") -> DataFrame:
    """For each unprocessed record its questions to processed clusters, ranked by probability or by expected gain."""
    from pyspark.sql.window import Window

    both = pairs.select(F.col("u").alias("rec"), F.col("v").alias("other"), "ppm").unionByName(pairs.select(F.col("v").alias("rec"), F.col("u").alias("other"), "ppm"))
    rows = both.join(processed.select("rec"), "rec", "left_anti").join(processed.select(F.col("rec").alias("other")), "other", "left_semi")
    rows = rows.join(state.select(F.col("rec").alias("other"), "cluster", "size"), "other").groupBy("rec", "cluster", "size").agg(F.max("ppm").alias("ppm_max"), F.sum("ppm").alias("gain"))
    order = Window.partitionBy("rec").orderBy(F.desc("ppm_max" if by == "p" else "gain"), "cluster")
    return rows.withColumn("rank", F.row_number().over(order))


def expected_sizes(pairs: DataFrame) -> DataFrame:
    """(rec, ps_ppm): sum of a record's match probabilities, in millionths."""
    ends = pairs.select(F.col("u").alias("rec"), "ppm").unionByName(pairs.select(F.col("v").alias("rec"), "ppm"))
    return ends.groupBy("rec").agg(F.sum("ppm").alias("ps_ppm"))


def membership(pairs: DataFrame, state: DataFrame) -> DataFrame:
    """Mean probability of a record to each other cluster (missing pairs count 0), and the gain (their sum)."""
    both = pairs.select(F.col("u").alias("rec"), F.col("v").alias("other"), "ppm").unionByName(pairs.select(F.col("v").alias("rec"), F.col("u").alias("other"), "ppm"))
    own = state.select("rec", F.col("cluster").alias("own"))
    rows = both.join(own, "rec").join(state.select(F.col("rec").alias("other"), "cluster", "size"), "other").filter("own <> cluster")
    return rows.groupBy("rec", "cluster", "size").agg(F.sum("ppm").alias("gain_ppm")).withColumn("mean_ppm", F.floor(F.col("gain_ppm") / F.col("size")).cast("long"))


def node_benefit(pairs: DataFrame, state: DataFrame, processed: DataFrame) -> DataFrame:
    """Best gain of each unprocessed record against clusters that hold a processed record."""
    inside = state.join(processed.select("rec"), "rec", "left_semi").select("cluster").distinct()
    return membership(pairs, state).join(inside, "cluster", "left_semi").join(processed.select("rec"), "rec", "left_anti").groupBy("rec").agg(F.max("gain_ppm").alias("benefit_ppm"))


def counted(log: DataFrame) -> DataFrame:
    """(question, u, v, label): distinct questions in the order first asked, whichever way round; a repeated one costs nothing."""
    rows = log.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), "step", "label")
    rows = rows.groupBy("u", "v").agg(F.min("step").alias("step"), F.min_by("label", "step").alias("label"))
    return global_rank(rows, [F.col("step"), F.col("u"), F.col("v")], "question").select("question", "u", "v", "label")


def is_resolved(pairs: DataFrame, answers: DataFrame, state: DataFrame) -> DataFrame:
    """One row: pairs whose status still cannot be inferred, and whether none is left."""
    return infer(pairs, answers, state).agg(F.count_if(F.col("status") == "OPEN").alias("n_open")).withColumn("resolved", F.col("n_open") == 0)


def finalise(pairs: DataFrame, answers: DataFrame, state: DataFrame) -> DataFrame:
    """(u, v, label, asked_or_inferred): what is neither asked nor inferred at the end counts as non-matching."""
    known = infer(pairs, answers, state)
    return known.select("u", "v", (F.col("status") == "YES").alias("label"), (F.col("status") != "OPEN").alias("inferred"))


def records_subset(pairs: DataFrame, records: DataFrame) -> DataFrame:
    """Pairs with both ends among ``records``: the subset on which probabilities are defined."""
    return pairs.join(records.select(F.col("rec").alias("u")), "u", "left_semi").join(records.select(F.col("rec").alias("v")), "v", "left_semi")


def from_gold(pairs: DataFrame, gold: DataFrame) -> DataFrame:
    """Pairs with the right answer."""
    a, b = gold.select(F.col("rec").alias("u"), F.col("entity").alias("entity_u")), gold.select(F.col("rec").alias("v"), F.col("entity").alias("entity_v"))
    return pairs.join(a, "u").join(b, "v").withColumn("label", F.col("entity_u") == F.col("entity_v"))


def from_log(pairs: DataFrame, log: DataFrame) -> DataFrame:
    """Pairs with the answer a stored log has, null where none; a pair asked twice counts once."""
    return pairs.join(log.select("u", "v", "label").dropDuplicates(["u", "v"]), ["u", "v"], "left")

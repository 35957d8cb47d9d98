"""Measures: recall over questions, its sums and normal forms, question counts, profiles and reports.

Curves are (run, t, positives, found, ...) with whole numbers; ratios are taken last. ``gold_sizes`` is (entity, size).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from recallfirst.plans.ranking import running_sum


def gold_sizes(gold: DataFrame) -> DataFrame:
    return gold.groupBy("entity").agg(F.count("*").alias("size"))


def profile(gold: DataFrame, *by: str) -> DataFrame:
    """One row (a row per group of ``by``): n, k, non-singletons, largest entity, matching pairs, least questions to full recall and to full
    resolution."""
    k, n = F.count("*"), F.sum("size")
    s = F.col("size").cast("decimal(38,0)")
    return gold.groupBy(*by, "entity").agg(F.count("*").alias("size")).groupBy(*by).agg(
        n.cast("long").alias("n"), k.alias("k"), F.count_if(F.col("size") > 1).alias("k_non_single"), F.max("size").alias("largest"),
        (F.sum(s * (s - 1)) / 2).cast("long").alias("matches"), (n - k).cast("long").alias("t_recall"), (n - k + k * (k - 1) / 2).cast("long").alias("t_resolve"),
    )


def ideal_curve(gold: DataFrame, *by: str) -> DataFrame:
    """(t, found), per group of ``by``: matching pairs known after t questions that grow the largest entities first; up to full recall."""
    sizes = gold.groupBy(*by, "entity").agg(F.count("*").alias("size")).filter("size > 1")
    # one row per entity size, so the window stays small: entities of one size are laid out by arithmetic
    by_size = sizes.groupBy(*by, "size").agg(F.count("*").alias("k"))
    order = (Window.partitionBy(*by) if by else Window).orderBy(F.desc("size")).rowsBetween(Window.unboundedPreceding, -1)
    t0 = F.coalesce(F.sum(F.col("k") * (F.col("size") - 1)).over(order), F.lit(0))
    f0 = F.coalesce(F.sum(F.col("k") * (F.col("size") * (F.col("size") - 1) / 2).cast("long")).over(order), F.lit(0))
    rows = by_size.withColumns({"t0": t0, "f0": f0}).withColumn("i", F.explode(F.sequence(F.lit(0).cast("long"), F.col("k") - 1)))
    rows = rows.withColumn("l", F.explode(F.sequence(F.lit(1).cast("long"), F.col("size") - 1)))
    full = (F.col("size") * (F.col("size") - 1) / 2).cast("long")
    return rows.select(*by, (F.col("t0") + F.col("i") * (F.col("size") - 1) + F.col("l")).alias("t"), (F.col("f0") + F.col("i") * full + (F.col("l") * (F.col("l") + 1) / 2).cast("long")).alias("found"))


envelope = ideal_curve


def recall_curve(log: DataFrame, step: str = "step") -> DataFrame:
    """(run, t, positives, found) from an ordered answer log; ``found`` counts matching pairs known after t answers."""
    rows = log.select("run", F.col(step).cast("long").alias("t"), F.col("gain").cast("long").alias("gain"), F.col("label").cast("long").alias("yes"))
    rows = running_sum(rows, ["run"], "t", "gain", "found")
    return running_sum(rows, ["run"], "t", "yes", "positives").select("run", "t", "positives", "found")


def positive_curve(curve: DataFrame) -> DataFrame:
    """The same against the number of yes-answers."""
    return curve.groupBy("run", F.col("positives").alias("t")).agg(F.max("found").alias("found")).filter("t > 0")


def score(curve: DataFrame, gold: DataFrame) -> DataFrame:
    """(run, benefit_ppm): sum of recall over the first questions, as many as the ideal order needs, over the ideal's sum; short curves
    keep their last value. ``gold`` is (run, rec, entity)."""
    need = F.broadcast(profile(gold, "run").select("run", "t_recall"))  # one row a run
    last = curve.groupBy("run").agg(F.max("t").alias("last"), F.max("found").alias("end"))
    got = curve.join(need, "run").filter(F.col("t") <= F.col("t_recall")).groupBy("run").agg(F.sum("found").alias("area"))
    best = ideal_curve(gold, "run").groupBy("run").agg(F.sum("found").alias("best"))
    rows = got.join(last, "run").join(best, "run").join(need, "run")
    area = F.col("area") + F.greatest(F.lit(0), F.col("t_recall") - F.col("last")) * F.col("end")
    return rows.select("run", F.floor(area * 1_000_000 / F.col("best")).cast("long").alias("benefit_ppm"))


def question_counts(curve: DataFrame, matches: DataFrame) -> DataFrame:
    """(run, t_recall, t_resolve, positives): questions to full recall, and in all. ``matches`` may differ by run: (run, matches)."""
    rows = curve.join(F.broadcast(matches.select("run", "matches")), "run")  # one row a run
    return rows.groupBy("run").agg(F.min(F.when(F.col("found") >= F.col("matches"), F.col("t"))).alias("t_recall"), F.max("t").alias("t_resolve"), F.max("positives").alias("positives"))


def progressive(curve: DataFrame) -> DataFrame:
    """The running sum of recall."""
    return running_sum(curve, ["run"], "t", "found", "area")


def normalised(curve: DataFrame, ideal: DataFrame) -> DataFrame:
    """Progressive recall over that of the ideal order, at each t both have."""
    best = progressive(ideal.select(F.lit(0).alias("run"), "t", "found")).select("t", F.col("area").alias("best"))
    return progressive(curve).join(best, "t").select("run", "t", "area", "best", F.floor(F.col("area") * 1_000_000 / F.col("best")).cast("long").alias("nprecall_ppm"))


def approx_factor(positive: DataFrame, ideal: DataFrame) -> DataFrame:
    """Largest ratio of the ideal's progressive recall to the strategy's, on yes-answers."""
    return normalised(positive, ideal).groupBy("run").agg((1_000_000 / F.min("nprecall_ppm")).alias("factor"))


def average_runs(curve: DataFrame) -> DataFrame:
    return curve.groupBy("t").agg(F.avg("found").alias("found"))


def average_loss(batched: DataFrame, sequential: DataFrame, matches: DataFrame) -> DataFrame:
    """Mean over rounds of the sequential recall minus the batched recall after as many questions; ``matches`` is (run, matches)."""
    ends = batched.groupBy("run", "round").agg(F.max("step").alias("t"))
    curve = recall_curve(batched).join(ends.select("run", "t"), ["run", "t"])
    seq = recall_curve(sequential).select("run", "t", F.col("found").alias("seq"))
    whole = seq.groupBy("run").agg(F.max("seq").alias("end"))
    rows = curve.join(seq, ["run", "t"], "left").join(whole, "run").join(F.broadcast(matches.select("run", "matches")), "run")
    return rows.groupBy("run").agg(F.avg((F.coalesce("seq", "end") - F.col("found")) / F.col("matches")).alias("alr"), F.count("*").alias("rounds"))


def phase_switch(log: DataFrame) -> DataFrame:
    return log.groupBy("run").agg(F.min(F.when(F.col("phase") == "edge", F.col("step"))).alias("switch"), F.count_if(F.col("phase") == "node").alias("node_questions"))


def growth_at(state: DataFrame, gold: DataFrame) -> DataFrame:
    """(entity, size, grown): records of each entity in its largest T-cluster."""
    parts = state.join(gold, "rec").groupBy("entity", "cluster").agg(F.count("*").alias("part"))
    return parts.groupBy("entity").agg(F.sum("part").alias("size"), F.max("part").alias("grown"))


def quality_at(state: DataFrame, gold: DataFrame) -> DataFrame:
    """Pairwise precision, recall and F1 of clusters, in millionths, with cluster counts."""
    half = lambda c: F.sum(F.col(c) * (F.col(c) - 1) / 2).cast("long")
    rows = state.select("rec", "cluster").join(gold, "rec")
    both = rows.groupBy("entity", "cluster").agg(F.count("*").alias("c")).agg(half("c").alias("both"))
    made = rows.groupBy("cluster").agg(F.count("*").alias("c")).agg(half("c").alias("made"), F.count("*").alias("clusters"))
    true = rows.groupBy("entity").agg(F.count("*").alias("c")).agg(half("c").alias("true"))
    rows = both.crossJoin(made).crossJoin(true)  # one row each
    ratio = lambda a, b: F.floor(F.coalesce(F.try_divide(F.col(a) * 1_000_000, F.col(b)), F.lit(1_000_000))).cast("long")
    return rows.select("clusters", "both", "made", "true", ratio("both", "made").alias("precision_ppm"), ratio("both", "true").alias("recall_ppm"), F.floor(2_000_000 * F.col("both") / F.greatest(F.lit(1), F.col("made") + F.col("true"))).cast("long").alias("f1_ppm"))


def bcubed_at(state: DataFrame, gold: DataFrame) -> DataFrame:
    """B-cubed precision and recall of clusters: means over records of the shares that are in whole millionths, rounded down."""
    cells = state.select("rec", "cluster").join(gold, "rec").groupBy("entity", "cluster").agg(F.count("*").alias("c"))
    made, true = cells.groupBy("cluster").agg(F.sum("c").alias("made")), cells.groupBy("entity").agg(F.sum("c").alias("true"))
    share = lambda of: F.col("c") * F.floor(F.col("c") * 1_000_000 / F.col(of))
    rows = cells.join(made, "cluster").join(true, "entity").agg(F.sum("c").alias("n"), F.sum(share("made")).alias("p"), F.sum(share("true")).alias("r"))
    mean = lambda c: F.floor(F.col(c) / F.col("n")).cast("long")
    return rows.select(F.col("n").cast("long").alias("n"), mean("p").alias("precision_ppm"), mean("r").alias("recall_ppm"))


def probability_histogram(pairs: DataFrame, bins: int = 10) -> DataFrame:
    """(bin, yes, no): pairs by probability and label."""
    b = F.least(F.floor(F.col("ppm") * bins / 1_000_000), F.lit(bins - 1)).cast("int")
    return pairs.groupBy(b.alias("bin")).agg(F.count_if("label").alias("yes"), F.count_if(~F.col("label")).alias("no"))


def size_report(expected: DataFrame, gold: DataFrame) -> DataFrame:
    """Expected against actual entity size per record."""
    return gold.join(gold_sizes(gold), "entity").join(expected, "rec", "left").select("rec", "size", F.coalesce("ps_ppm", F.lit(0)).alias("ps_ppm"))


def excess_negatives(log: DataFrame, gold: DataFrame) -> DataFrame:
    """(run, entity_u, entity_v, excess): no-answers between two entities beyond the one that is needed."""
    a, b = gold.select(F.col("rec").alias("u"), F.col("entity").alias("x")), gold.select(F.col("rec").alias("v"), F.col("entity").alias("y"))
    rows = log.filter("not label").join(a, "u").join(b, "v")
    return rows.groupBy("run", F.least("x", "y").alias("entity_u"), F.greatest("x", "y").alias("entity_v")).agg((F.count("*") - 1).alias("excess"))


def blocking_loss(block_pairs: DataFrame, gold: DataFrame) -> DataFrame:
    """Matching pairs inside blocks against all of them."""
    from .inference import from_gold

    inside = from_gold(block_pairs.select("u", "v"), gold).agg(F.count_if("label").alias("inside"))
    return inside.crossJoin(profile(gold).select("matches"))  # one row each


def comparison(curves: DataFrame, column: str = "found") -> DataFrame:
    """One row per t, one column per strategy."""
    return curves.groupBy("t").pivot("strategy").agg(F.max(column))


def naive_ratios(curve: DataFrame, ideal: DataFrame) -> DataFrame:
    """Found by the ideal over found by the strategy at each t; null where the strategy has found nothing."""
    return curve.join(ideal.select("t", F.col("found").alias("best")), "t").select("run", "t", F.try_divide(F.col("best"), F.col("found")).alias("ratio"))


def ratio_at_recall(curve: DataFrame, ideal: DataFrame) -> DataFrame:
    """(run, ratio_ppm): found by the ideal over found by the strategy when the ideal reaches full recall; the other rejected ratio.
    Both are by run."""
    end = ideal.groupBy("run").agg(F.max("t").alias("t"), F.max("found").alias("best"))
    return end.join(curve, ["run", "t"]).select("run", F.floor(F.try_divide(F.col("best") * 1_000_000, F.col("found"))).cast("long").alias("ratio_ppm"))


def work_counters(log: DataFrame) -> DataFrame:
    return log.groupBy("run").agg(F.count_if("label").alias("contracted"), F.count_if(~F.col("label")).alias("deleted"), F.count("*").alias("questions"))

"""Strategies as plans: candidate pairs to an ordered answer log.

Pairs of different components never influence each other, so each component runs its own kernel, all runs and components in
one shuffle. The global order is the merge that always takes the component whose next question has the best key: questions
sorted by the running minimum of the key within their component. That is exact for window 1 and for unlimited windows;
a finite window spans components, so such strategies run as one group, guarded by ``max_pairs``, or in rounds.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from recallfirst.kernels.ordering import Run, Stop, play
from recallfirst.kernels.replays import alike
from recallfirst.operators.components import connected

from .ranking import global_rank
from .scratch import shuffle_partitions

LOG = "run int, component long, local_step long, round int, phase string, u long, v long, label boolean, benefit long, gain long, key_hi long, key_lo long"

#: Components that a group holds whose pairs come with their components: these are small ones.
LOT = 64


def _kernel(strategy: str, params: dict, ask: str, stop: Stop, flags: dict):
    names = ["local_step", "round", "phase", "u", "v", "label", "benefit", "gain", "key_hi", "key_lo"]

    def of(pdf: pd.DataFrame) -> pd.DataFrame:
        run, component = int(pdf["run"].iloc[0]), pdf["component"].to_numpy()
        arrays = [pdf[c].to_numpy() for c in ("u", "v", "ppm", "entity_u", "entity_v")]
        order, rows = np.argsort(component, kind="stable"), []
        for part in np.split(order, np.flatnonzero(np.diff(component[order])) + 1):  # one component, or a lot of small ones
            r = play(Run(*[a[part] for a in arrays], seed=run or None, ask=ask, stop=stop, **flags), strategy, **params)
            rows += [(run, int(component[part[0]]), *x) for x in r.rows]
        return pd.DataFrame(rows, columns=["run", "component", *names])

    return of


def components_of(pairs: DataFrame) -> DataFrame:
    """``pairs`` with the component of the candidate graph of pairs with p > 0; other pairs inside a component stay with it."""
    found = connected(pairs.filter("ppm > 0").select("u", "v"))
    return pairs.join(found.select(F.col("node").alias("u"), "component"), "u").join(found.select(F.col("node").alias("v"), F.col("component").alias("_c")), "v").filter("component = _c").drop("_c")


def run_log(pairs: DataFrame, strategy: str, runs: int = 1, first_run: int = 0, single: bool = False, ask: str = "lowest_id", stop: Stop | None = None, max_pairs: int = 5_000_000, infer_negative: bool = True, **params) -> DataFrame:
    """Answer log of ``strategy`` over pairs (u, v, ppm, entity_u, entity_v), one set of rows per tie-break run.

    Run 0 breaks ties by ids, run r by hash seed r; pairs with a ``run`` of their own belong to that run alone. ``single`` says that the
    pairs of a run are one component already, or of each ``component`` they name; neighbouring small ones share a group. A finite window spans components, so a run is one group then, of ``max_pairs`` at most."""
    stop = stop or Stop()
    scale = None if single else pairs.select(F.explode(F.array("u", "v")).alias("x")).distinct().count()
    own = "run" in pairs.columns
    named = single and "component" in pairs.columns
    rows = pairs.select("u", "v", "ppm", "entity_u", "entity_v", *(["run"] if own else []), *(["component"] if named else []))
    if not single and own:
        raise ValueError("pairs with runs of their own must be single components")
    if not named:
        rows = rows.withColumn("component", F.lit(0).cast("long")) if single else components_of(rows)
    if not own:
        rows = rows.withColumn("run", F.explode(F.array(*[F.lit(r) for r in range(first_run, first_run + runs)])))
    if params.get("window", 1) not in (1, None) and single is False:
        rows = rows.withColumn("component", F.lit(0).cast("long"))
        most = rows.groupBy("run").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
        if most > max_pairs:
            raise ValueError(f"{most} pairs share a finite window, more than max_pairs = {max_pairs}: use batched_rounds")
    by = F.expr(f"component div {LOT}").alias("lot") if named else F.col("component")
    return rows.groupBy("run", by).applyInPandas(_kernel(strategy, params, ask, stop, {"infer_negative": infer_negative, "scale": scale}), LOG)


def block_log(records: DataFrame, p: int) -> DataFrame:
    """Answer log of the likelihood order over all pairs inside the blocks of (rec, entity, block), each of probability ``p``: the rows of
    ``run_log`` over these pairs, whose number grows with the square of a block. They are made where they are played and not beyond the last open one."""

    def kernel(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.drop_duplicates("rec").sort_values("rec")
        run = alike(pdf["rec"].to_numpy(), pdf["entity"].to_numpy(), p)
        return pd.DataFrame([(0, int(run.ids[0]), *x) for x in run.rows], columns=[x.split()[0] for x in LOG.split(", ")])

    return records.filter("block is not null").select("rec", "entity", "block").groupBy("block").applyInPandas(kernel, LOG)


def measure_runs(records: DataFrame, of, schema: str) -> DataFrame:
    """One row per run of (run, rec, entity): ``of(ids, entity, run)`` plays the run over all pairs of its records and measures it where it
    is played, so that neither pairs nor questions are shuffled or written; runs that it returns None for have no row."""
    names = [x.split()[0] for x in schema.split(", ")]

    def kernel(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("rec")
        run = int(pdf["run"].iloc[0])
        row = of(pdf["rec"].to_numpy(), pdf["entity"].to_numpy(), run)
        out = pd.DataFrame([] if row is None else [(run, *row)], columns=names)
        return out.astype({c: "Int64" for c, k in (x.split() for x in schema.split(", ")) if k == "long"})

    return _by_run(records).applyInPandas(kernel, schema)


def _by_run(records: DataFrame):
    spark = records.sparkSession
    # few narrow rows, much work: a fixed number of partitions, which adaptive execution leaves apart
    parts = max(spark.sparkContext.defaultParallelism, shuffle_partitions(spark))
    return records.select("run", "rec", "entity").repartition(parts, "run").groupBy("run")


def rows_of_runs(records: DataFrame, of, schema: str) -> DataFrame:
    """As ``measure_runs``, with any number of rows per run: ``of(ids, entity, run)`` gives one array per column after ``run``."""
    names = [x.split()[0] for x in schema.split(", ")]

    def kernel(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("rec")
        run = int(pdf["run"].iloc[0])
        columns = of(pdf["rec"].to_numpy(), pdf["entity"].to_numpy(), run)
        return pd.DataFrame({names[0]: np.full(len(columns[0]), run)} | dict(zip(names[1:], columns, strict=True)))

    return _by_run(records).applyInPandas(kernel, schema)


def ordered_log(log: DataFrame) -> DataFrame:
    """The log with its global step: a merge of components by the running minimum of their keys, node phase first."""
    inside = Window.partitionBy("run", "component", "phase").orderBy("local_step").rowsBetween(Window.unboundedPreceding, 0)
    rows = log.withColumn("_late", (F.col("phase") == "edge").cast("int")).withColumn("_key", F.min(F.struct("key_hi", "key_lo")).over(inside))
    rows = global_rank(rows, [F.col("run"), F.col("_late"), F.desc("_key"), F.col("component"), F.col("local_step")], "_rank")
    first = rows.groupBy("run").agg(F.min("_rank").alias("_first"))
    return rows.join(F.broadcast(first), "run").withColumn("step", F.col("_rank") - F.col("_first") + 1).drop("_late", "_key", "_rank", "_first")

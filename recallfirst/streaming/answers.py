"""Answers as a stream: windows with late data, duplicates, per-entity state and recall, re-asked questions.

Events stand in for answers: an event is a record that turns out to belong to its user. Transitivity makes the final
clusters independent of arrival order, so late answers change the curve and never the result.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from recallfirst.plans.scratch import shared_dir
from recallfirst.sources.tables import load


def source(spark: SparkSession, sf_dir: str, name: str = "events") -> DataFrame:
    """A table as a file stream."""
    schema = load(spark, sf_dir, name).schema
    rows = spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in rows.columns else rows


def collect_stream(df: DataFrame, mode: str) -> DataFrame:
    """Run a stream over what is there and return its sink's table."""
    spark, name = df.sparkSession, f"sink_{uuid.uuid4().hex}"
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{shared_dir(spark)}/stream-{name}").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name)


def windows(events: DataFrame, kind: str, delay: str = "2 hours") -> DataFrame:
    """Answers per tumbling, sliding or session window."""
    rows = events.withWatermark("ts", delay)
    if kind == "session":
        return rows.groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("end"), "user_id", "n")
    w = F.window("ts", "1 day") if kind == "tumbling" else F.window("ts", "1 day", "12 hours")
    return rows.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("end"), "event_type", "n")


def without_duplicates(events: DataFrame, keys: list[str], delay: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys)


def _grow(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    n = state.get[0] if state.exists else 0
    for f in frames:
        n += len(f)
    state.update((n,))
    yield pd.DataFrame({"user_id": [key[0]], "size": [n], "found": [n * (n - 1) // 2]})


def growing_entities(events: DataFrame) -> DataFrame:
    """(user_id, size, found) after each micro-batch: the entity's cluster size and its known matching pairs, kept as state."""
    return events.groupBy("user_id").applyInPandasWithState(_grow, "user_id long, size long, found long", "n long", "update", GroupStateTimeout.NoTimeout)


def ask_loop(questions: DataFrame, path: str) -> None:
    """Publish questions (id, u, v); an external answerer reads them and writes answers by id, so a retried task never asks twice."""
    questions.select(F.xxhash64("u", "v").alias("question"), "u", "v").dropDuplicates(["question"]).write.mode("append").parquet(path)


def answers_from(spark: SparkSession, path: str) -> DataFrame:
    return spark.readStream.schema("question long, u long, v long, label boolean, ts timestamp").parquet(path).withWatermark("ts", "2 hours").dropDuplicatesWithinWatermark(["question"])

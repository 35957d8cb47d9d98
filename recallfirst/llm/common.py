"""What the corpus operators share: table access and byte-class text expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from recallfirst.plans.scratch import Scope, forget, keep_table, release  # noqa: F401
from recallfirst.plans.scratch import shuffle_partitions as partitions  # noqa: F401

#: The six white-space bytes of ``[\\x20\\x09-\\x0D]``.
WHITE = " \t\n\x0b\x0c\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z alone. Pure ASCII values take the fast built-in, others a character map."""
    return F.when(F.length(text) == F.octet_length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def without_white(text: Column) -> Column:
    """Delete every white-space byte; six literal replacements are far cheaper than a pattern."""
    for c in WHITE:
        text = F.replace(text, F.lit(c), F.lit(""))
    return text


def spaced(text: Column) -> Column:
    """Every white-space character as a blank."""
    for c in WHITE[1:]:
        text = F.replace(text, F.lit(c), F.lit(" "))
    return text


def words_of(text: Column) -> Column:
    """Array of the maximal runs outside white space, whole text, in order."""
    return F.array_remove(F.split(spaced(text), " ", -1), "")


def bound(value: Column, body) -> Column:
    """``body(value)`` with ``value`` computed once: inside a nested lambda the optimiser would otherwise inline and
    recompute the expression for every element."""
    return F.element_at(F.transform(F.array(value), body), 1)


def small(df: DataFrame, most: int = 500_000) -> DataFrame:
    """A narrow table marked for broadcast when it has at most ``most`` rows; a larger one is joined by shuffles, which adaptive
    execution may split."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def tidy(run):
    """A batch function that gives its worker's free memory back when a task ends: idle workers are kept for reuse."""

    def inner(batches):
        import ctypes
        import gc

        import pyarrow as pa

        try:
            yield from run(batches)
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            try:
                ctypes.CDLL("libc.so.6").malloc_trim(0)
            except (OSError, AttributeError):  # another C library
                pass

    return inner

"""Scratch tables in the folder all machines of the cluster share.

Iterative plans cut their lineage by writing a table to the folder named in ``spark.checkpoint.dir`` and reading it
back: a lost executor takes no intermediate result with it, the planner gets exact sizes, and later joins see plain exchanges
that adaptive execution may split when a key is hot. Only in local mode, as in tests, may the setting be absent; a folder of
this process is used then. ``forget`` deletes tables that nothing reads any more, ``Scope`` all that a step has made.
"""

from __future__ import annotations

import atexit
import gc
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own_dir: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all machines share")
    if not _own_dir:
        _own_dir.append(tempfile.mkdtemp(prefix="scratch-"))
        atexit.register(shutil.rmtree, _own_dir[0], True)
    return "file://" + _own_dir[0]


#: Runtime setting: drop an execution's shuffle files when it ends; nothing reads them once its table is written.
CLEAN_UP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def keep_table(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` once to the shared folder and return the table read back; the write's shuffle files go at once."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    known = spark.conf.isModifiable(CLEAN_UP)
    before = spark.conf.get(CLEAN_UP) if known else None
    if known:
        spark.conf.set(CLEAN_UP, "true")
    try:
        df.write.parquet(path)
    finally:
        if known:
            spark.conf.set(CLEAN_UP, before)
    for made in _scopes:
        made.append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


_scopes: list[list[str]] = []


def _delete(spark: SparkSession, path: str) -> None:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def forget(*tables: DataFrame) -> None:
    """Delete scratch tables whose results are all written."""
    for t in tables:
        _delete(t.sparkSession, t._scratch_path)


class Scope:
    """Notes the scratch tables made inside ``with``; ``clear`` deletes them once the step's own result is written."""

    def __init__(self):
        self.made: list[str] = []

    def __enter__(self) -> "Scope":
        _scopes.append(self.made)
        return self

    def __exit__(self, *_) -> None:
        _scopes[:] = [x for x in _scopes if x is not self.made]

    def clear(self, spark: SparkSession) -> None:
        while self.made:
            _delete(spark, self.made.pop())


def release(spark: SparkSession) -> None:
    """Let Spark's cleaner drop the shuffle files of finished jobs that nothing refers to any more."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))

"""SQL surface: views, scalar functions, a table function that resolves pairs, and an aggregate of cluster counts."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from recallfirst.functions import columns


class Resolve:
    """resolve(TABLE(pairs) [PARTITION BY ...], strategy): the answer log of one partition of pairs (u, v, ppm, entity_u, entity_v)."""

    def __init__(self):
        self.rows, self.strategy = [], "hybrid"

    def eval(self, row: Row, strategy: str):
        self.strategy = strategy
        self.rows.append((row["u"], row["v"], row["ppm"], row["entity_u"], row["entity_v"]))

    def terminate(self) -> Iterator[tuple]:
        import numpy as np

        from recallfirst.kernels.ordering import Run, play

        if self.rows:
            run = play(Run(*[np.array(c, np.int64) for c in zip(*self.rows, strict=True)]), self.strategy)
            for x in run.rows:
                yield x[0], x[3], x[4], x[5], x[7]


@F.pandas_udf(LongType())
def tcluster_count(u: pd.Series, v: pd.Series, label: pd.Series) -> int:
    """Clusters among the records of a small group of answers."""
    parent: dict[int, int] = {}

    def find(x):
        parent.setdefault(x, x)
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a, b, yes in zip(u, v, label, strict=True):
        a, b = find(a), find(b)
        if yes and a != b:
            parent[max(a, b)] = min(a, b)
    return sum(find(x) == x for x in list(parent))


def register(spark: SparkSession, views: dict[str, DataFrame] | None = None) -> None:
    """Install benefit_edge, recall_gain, jaro, tcluster_count and resolve, and views by name."""
    columns.register(spark)
    spark.udf.register("tcluster_count", tcluster_count)
    spark.udtf.register("resolve", F.udtf(Resolve, returnType="step long, u long, v long, label boolean, gain long"))
    for name, df in (views or {}).items():
        df.createOrReplaceTempView(name)

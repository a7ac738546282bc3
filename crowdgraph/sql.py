"""SQL surface: functions, table functions and views of a session."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType, StructField, StructType

from crowdgraph.functions import worlds
from crowdgraph.operators.cluster import greedy_merges


@F.pandas_udf(DoubleType())
def logistic(s: pd.Series) -> pd.Series:
    """Twin of the built-in expression, for tests and for SQL users."""
    import numpy as np

    return 1 / (1 + np.exp(-s))


@F.pandas_udf(DoubleType())
def cluster_connectivity(left_id: pd.Series, right_id: pd.Series, p: pd.Series) -> float:
    """Aggregate: probability that the records of the given edges all hang together."""
    import numpy as np

    names, ends = np.unique(np.concatenate([left_id, right_id]), return_inverse=True)
    value = worlds.connectivity(len(names), ends[: len(p)], ends[len(p) :], p.to_numpy())
    return float("nan") if value is None else value


@F.udtf(returnType=StructType([StructField("left_id", LongType()), StructField("right_id", LongType())]))
class DecodePair:
    """Pair number k -> its two places."""

    def eval(self, k: int) -> Iterator[tuple[int, int]]:
        hi = int(((8 * k + 1) ** 0.5 + 1) / 2)
        hi += (hi * (hi + 1) // 2 <= k) - (hi * (hi - 1) // 2 > k)
        yield k - hi * (hi - 1) // 2, hi


@F.udtf(returnType=StructType([StructField("record_id", LongType()), StructField("cluster_id", LongType())]))
class GreedyCluster:
    """TABLE(component, left_id, right_id, log_odds) PARTITION BY component -> assignment of the component."""

    def __init__(self) -> None:
        self.rows: list[tuple[int, int, float]] = []

    def eval(self, row: object) -> None:
        self.rows.append((row["left_id"], row["right_id"], row["log_odds"]))

    def terminate(self) -> Iterator[tuple[int, int]]:
        import numpy as np

        rows = sorted(self.rows)
        parent = {}
        for a, b, _ in greedy_merges(*(np.array(c) for c in zip(*rows, strict=True))):
            parent[b] = a
        for r in sorted({x for a, b, _ in rows for x in (a, b)}):
            x = r
            while x in parent:
                x = parent[x]
            yield r, x


def register(spark: SparkSession, **views: DataFrame) -> None:
    """Register functions under fixed names, and DataFrames (edges, assignment, queue, ...) as views."""
    spark.udf.register("logistic", logistic)
    spark.udf.register("cluster_connectivity", cluster_connectivity)
    spark.udtf.register("decode_pair", DecodePair)
    spark.udtf.register("greedy_cluster", GreedyCluster)
    for name, df in views.items():
        df.createOrReplaceTempView(name)

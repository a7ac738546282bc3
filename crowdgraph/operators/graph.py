"""The uncertain graph: tallies of votes as edges with probabilities."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def with_probability(counts: DataFrame, smoothing: str = "jeffreys", a: float = 0.5, eps: float = 1e-3) -> DataFrame:
    """``counts(left_id, right_id, yes, total)`` -> edges. The raw share stays in ``ratio``.

    jeffreys: (yes + a) / (total + 2a); laplace: the same with a = 1; clamp: the share within [eps, 1 - eps];
    raw: the share itself, whose log-odds are null at 0 and 1.
    """
    ratio = F.col("yes") / F.col("total")
    a = 1.0 if smoothing == "laplace" else a
    p: Column = {
        "jeffreys": (F.col("yes") + a) / (F.col("total") + 2 * a),
        "laplace": (F.col("yes") + a) / (F.col("total") + 2 * a),
        "clamp": F.greatest(F.lit(eps), F.least(F.lit(1 - eps), ratio)),
        "raw": ratio,
    }[smoothing]
    odds = F.when((F.col("p") > 0) & (F.col("p") < 1), F.ln(F.col("p") / (1 - F.col("p"))))
    return counts.select("left_id", "right_id", "yes", "total", ratio.alias("ratio"), p.alias("p")).withColumn("log_odds", odds)


def latest_votes(votes: DataFrame) -> DataFrame:
    """At most one vote of a worker on a pair: the latest, of equal times a yes."""
    w = Window.partitionBy("left_id", "right_id", "worker_id").orderBy(F.desc("answered_at"), F.desc("is_match"))
    return votes.withColumn("_k", F.row_number().over(w)).where("_k = 1").drop("_k")


def count_votes(votes: DataFrame) -> DataFrame:
    return votes.where("is_match is not null").groupBy("left_id", "right_id").agg(F.sum(F.col("is_match").cast("bigint")).alias("yes"), F.count(F.lit(1)).alias("total"))


def tally_votes(votes: DataFrame, smoothing: str = "jeffreys", a: float = 0.5, eps: float = 1e-3, dedupe: bool = False) -> DataFrame:
    """Votes -> ``edges(left_id, right_id, yes, total, ratio, p, log_odds)``; counts combine before the shuffle."""
    return with_probability(count_votes(latest_votes(votes) if dedupe else votes), smoothing, a, eps)


def update_graph(edges: DataFrame, new_votes: DataFrame, smoothing: str = "jeffreys", a: float = 0.5, eps: float = 1e-3) -> DataFrame:
    """Edges after a round: only counts are added, so old votes aren't read again."""
    both = edges.select("left_id", "right_id", "yes", "total").unionByName(count_votes(new_votes))
    return with_probability(both.groupBy("left_id", "right_id").agg(F.sum("yes").alias("yes"), F.sum("total").alias("total")), smoothing, a, eps)


def graph_stats(records: DataFrame, edges: DataFrame) -> DataFrame:
    """One row: records, answered pairs, coverage, likely pairs, ties, records without an answer."""
    n = records.agg(F.count(F.lit(1)).alias("n_records"))
    e = edges.agg(F.count(F.lit(1)).alias("n_edges"), F.count_if(F.col("p") > 0.5).alias("n_positive"), F.count_if(F.col("p") == 0.5).alias("n_ties"))
    ends = edges.select(F.explode(F.array("left_id", "right_id")).alias("record_id")).distinct()
    lone = records.join(ends, "record_id", "left_anti").agg(F.count(F.lit(1)).alias("n_isolated"))
    out = n.crossJoin(e).crossJoin(lone)
    pairs = F.col("n_records") * (F.col("n_records") - 1) / 2
    return out.withColumn("coverage", F.when(pairs > 0, F.col("n_edges") / pairs).otherwise(1.0))


def is_complete(n_records: int, n_edges: int) -> bool:
    return n_edges >= n_records * (n_records - 1) // 2


def display_edges(edges: DataFrame, min_p: float = 0.5, steps: int = 5) -> DataFrame:
    """Edges worth drawing, with a stroke width that grows with p."""
    return edges.where(F.col("p") > min_p).select("left_id", "right_id", "p", F.least(F.floor((F.col("p") - min_p) / (1 - min_p) * steps) + 1, F.lit(steps)).cast("int").alias("width"))

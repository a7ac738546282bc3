"""Reliability of a partition: how surely clusters hang together, and how surely they are kept apart."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowdgraph.functions import worlds
from crowdgraph.operators.cluster import sides

#: Log-probability terms of zero are counted, floored at this probability, or skipped.
FLOOR = 1e-6


def label_edges(edges: DataFrame, assignment: DataFrame) -> DataFrame:
    """``(left_id, right_id, p, kind, lo, hi, p_label)``: inside edges keep p, edges across take 1 - p."""
    e = sides(edges, assignment)
    inside = F.col("lc") == F.col("rc")
    return e.select("left_id", "right_id", "p", F.when(inside, "inside").otherwise("cross").alias("kind"), F.least("lc", "rc").alias("lo"), F.greatest("lc", "rc").alias("hi"), F.when(inside, F.col("p")).otherwise(1 - F.col("p")).alias("p_label"))


def cluster_sizes(assignment: DataFrame) -> DataFrame:
    return assignment.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("size"))


def separation(labelled: DataFrame, assignment: DataFrame) -> DataFrame:
    """``(lo, hi, n_edges, n_slots, separation)`` of compared clusters: one minus the product over their edges of the probability to match."""
    s = labelled.where("kind = 'cross'").groupBy("lo", "hi").agg(F.count(F.lit(1)).alias("n_edges"), (1 - F.exp(F.sum(F.ln(1 - F.col("p_label"))))).alias("separation"))
    size = cluster_sizes(assignment)
    s = s.join(size.select(F.col("cluster_id").alias("lo"), F.col("size").alias("ls")), "lo").join(size.select(F.col("cluster_id").alias("hi"), F.col("size").alias("hs")), "hi")
    return s.select("lo", "hi", "n_edges", (F.col("ls") * F.col("hs") - F.col("n_edges")).alias("n_slots"), "separation")


def _local(pdf: pd.DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    pdf = pdf.sort_values(["left_id", "right_id"])
    names, ends = np.unique(np.concatenate([pdf.left_id, pdf.right_id]), return_inverse=True)
    return names, ends[: len(pdf)], ends[len(pdf) :], pdf.p.to_numpy()


def _inside(labelled: DataFrame, assignment: DataFrame) -> DataFrame:
    return labelled.where("kind = 'inside'").select(F.col("lo").alias("cluster_id"), "left_id", "right_id", "p").join(cluster_sizes(assignment), "cluster_id")


def _simple(labelled: DataFrame, assignment: DataFrame) -> DataFrame:
    """Closed forms without Python: single records, pairs, clusters with too few edges to hang together."""
    e = labelled.where("kind = 'inside'").groupBy(F.col("lo").alias("cluster_id")).agg(F.count(F.lit(1)).alias("n_edges"), F.max("p").alias("p1"))
    c = cluster_sizes(assignment).join(e, "cluster_id", "left").withColumn("n_edges", F.coalesce("n_edges", F.lit(0)))
    value = F.when(F.col("size") == 1, 1.0).when(F.col("n_edges") < F.col("size") - 1, 0.0).when(F.col("size") == 2, F.col("p1"))
    return c.select("cluster_id", "size", "n_edges", value.alias("value"))


OUT = "cluster_id bigint, size bigint, n_edges bigint, value double, std_err double, method string"


def connectivity_exact(labelled: DataFrame, assignment: DataFrame, max_edges: int = 20) -> DataFrame:
    """``(cluster_id, size, n_edges, value, std_err, method)``; value is null where a block has over ``max_edges`` edges."""
    simple = _simple(labelled, assignment)
    done = simple.where("value is not null").select("cluster_id", "size", "n_edges", "value", F.lit(0.0).alias("std_err"), F.lit("closed").alias("method"))
    todo = _inside(labelled, assignment).join(simple.where("value is null").select("cluster_id"), "cluster_id", "left_semi")

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        names, a, b, p = _local(pdf)
        value = worlds.connectivity(len(names), a, b, p, max_edges) if len(names) == pdf["size"].iloc[0] else 0.0
        return pd.DataFrame([(key[0], int(pdf["size"].iloc[0]), len(p), value, None if value is None else 0.0, "exact")], columns=["cluster_id", "size", "n_edges", "value", "std_err", "method"])

    return done.unionByName(todo.groupBy("cluster_id").applyInPandas(run, OUT))


def connectivity_mc(labelled: DataFrame, assignment: DataFrame, samples: int = 2000, seed: int = 7, chunk: int = 1000) -> DataFrame:
    """The same by sampling worlds, with a standard error. Samples of a cluster are split into chunks, each a group of its own."""
    simple = _simple(labelled, assignment)
    done = simple.where("value is not null").select("cluster_id", "size", "n_edges", "value", F.lit(0.0).alias("std_err"), F.lit("closed").alias("method"))
    n = -(-samples // chunk)
    todo = _inside(labelled, assignment).join(simple.where("value is null").select("cluster_id"), "cluster_id", "left_semi").withColumn("chunk", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        names, a, b, p = _local(pdf)
        own = min(chunk, samples - key[1] * chunk)
        labels, _ = worlds.sampled_worlds(len(names), a, b, p, own, [seed, int(key[0]) & (2**63 - 1), int(key[1])])
        hits = int((labels == 0).all(1).sum()) if len(names) == pdf["size"].iloc[0] else 0
        return pd.DataFrame([(key[0], int(pdf["size"].iloc[0]), len(p), hits, own)], columns=["cluster_id", "size", "n_edges", "hits", "own"])

    drawn = todo.groupBy("cluster_id", "chunk").applyInPandas(run, "cluster_id bigint, size bigint, n_edges bigint, hits bigint, own bigint")
    total = drawn.groupBy("cluster_id", "size", "n_edges").agg(F.sum("hits").alias("hits"), F.sum("own").alias("own"))
    value = (F.col("hits") + 0.5) / (F.col("own") + 1)
    sampled = total.select("cluster_id", "size", "n_edges", value.alias("value"), F.sqrt(value * (1 - value) / F.col("own")).alias("std_err"), F.lit("sampled").alias("method"))
    return done.unionByName(sampled)


def connectivity(labelled: DataFrame, assignment: DataFrame, exact_limit: int = 16, samples: int = 2000, seed: int = 7) -> DataFrame:
    """Exact where every block has at most ``exact_limit`` edges, sampled elsewhere."""
    exact = connectivity_exact(labelled, assignment, exact_limit)
    hard = exact.where("value is null").select("cluster_id")
    part = assignment.join(hard, "cluster_id", "left_semi")
    sampled = connectivity_mc(labelled.join(hard.withColumnRenamed("cluster_id", "lo"), "lo", "left_semi"), part, samples, seed)
    return exact.where("value is not null").unionByName(sampled.where("method = 'sampled'"))


def zero_terms(n_clusters: int, n_compared: int) -> int:
    """Pairs of clusters that no answered edge compares."""
    return n_clusters * (n_clusters - 1) // 2 - n_compared


def reliability(edges: DataFrame, assignment: DataFrame, zero_policy: str = "lexicographic", exact_limit: int = 16, samples: int = 2000, eps: float = FLOOR) -> DataFrame:
    """One row ``(n_clusters, n_zero, finite_part)``: base-10 logarithms of connectivity and separation, summed.

    lexicographic: terms of zero are only counted, so partitions compare by fewer zeros, then by the sum;
    floor: each zero adds log10(eps); skip: zeros are left out and not counted.
    """
    labelled = label_edges(edges, assignment)
    sep = separation(labelled, assignment)
    log = lambda c: F.sum(F.when(F.col(c) > 0, F.log10(c)))
    inside = connectivity(labelled, assignment, exact_limit, samples).agg(F.coalesce(log("value"), F.lit(0.0)).alias("a"), F.count_if(F.col("value") <= 0).alias("za"), F.count(F.lit(1)).alias("n_clusters"))
    across = sep.agg(F.coalesce(log("separation"), F.lit(0.0)).alias("b"), F.count_if(F.col("separation") <= 0).alias("zb"), F.count(F.lit(1)).alias("compared"))
    m = F.col("n_clusters")
    zero = (F.col("za") + F.col("zb") + (m * (m - 1) / 2).cast("bigint") - F.col("compared")).cast("bigint")
    total = F.col("a") + F.col("b")
    both = inside.crossJoin(across)
    if zero_policy == "floor":
        return both.select("n_clusters", zero.alias("n_zero"), (total + zero * np.log10(eps)).alias("finite_part"))
    if zero_policy == "skip":
        return both.select("n_clusters", F.lit(0).cast("bigint").alias("n_zero"), total.alias("finite_part"))
    return both.select("n_clusters", zero.alias("n_zero"), total.alias("finite_part"))

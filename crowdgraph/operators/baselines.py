"""What the main method is compared with. Selectors take ``(edges, assignment, k)`` and return ``(rank, left_id, right_id, score)``.

The path, density, node and edge-set selectors are reconstructed from one-line descriptions of local-evidence
methods; figures for them are labelled so.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from crowdgraph.functions import paths
from crowdgraph.operators import reliability as R
from crowdgraph.operators.cluster import merge_table, sides
from crowdgraph.operators.components import connected_components
from crowdgraph.operators.graph import count_votes, with_probability
from crowdgraph.operators.questions import first_unasked, pick_key, ranked
from crowdgraph.operators.selection import representatives, unseen_pairs
from crowdgraph.plans.materialize import row_count_within


def _top(pairs: DataFrame, k: int, *order: F.Column) -> DataFrame:
    best = pairs.orderBy(*order, "left_id", "right_id").limit(k)
    return best.withColumn("rank", F.row_number().over(Window.orderBy(*order, "left_id", "right_id"))).select("rank", "left_id", "right_id", "score")


def select_random(edges: DataFrame, records: DataFrame, k: int, seed: str = "pick") -> DataFrame:
    """Unasked pairs in hash order."""
    return _top(first_unasked(records, edges, k, seed).withColumn("score", F.lit(0.0)), k, pick_key(seed))


def _with_unseen(scored: DataFrame, edges: DataFrame, assignment: DataFrame, sep: DataFrame, k: int, score: float) -> DataFrame:
    own = representatives(scored, assignment, edges)
    new = representatives(unseen_pairs(assignment, sep, k, "hash").select("lo", "hi"), assignment, edges).select("lo", "hi", "left_id", "right_id", F.lit(score).alias("score"), F.lit(0.0).alias("cover"))
    return own.select("lo", "hi", "left_id", "right_id", "score", "cover").unionByName(new)


def _open_pairs(edges: DataFrame, assignment: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Merge table of pairs of clusters that still have an unasked pair, with coverage; and the separation table."""
    sep = R.separation(R.label_edges(edges, assignment), assignment)
    t = merge_table(edges, assignment).join(sep.select("lo", "hi", "n_slots"), ["lo", "hi"]).where("n_slots > 0")
    return t.withColumn("cover", F.col("n_edges") / (F.col("n_edges") + F.col("n_slots"))), sep


def select_density(edges: DataFrame, assignment: DataFrame, k: int) -> DataFrame:
    """Pairs of clusters whose merge is most in doubt, thinly compared ones first."""
    t, sep = _open_pairs(edges, assignment)
    t = t.select("lo", "hi", F.round(F.abs(F.col("prob") - 0.5), 9).alias("score"), "cover")
    return _top(_with_unseen(t, edges, assignment, sep, k, 0.0), k, F.asc("score"), F.asc("cover"))


def select_uncertain(edges: DataFrame, assignment: DataFrame, k: int) -> DataFrame:
    """As density without regard to coverage, among compared clusters only."""
    t, _ = _open_pairs(edges, assignment)
    t = t.select("lo", "hi", F.round(F.abs(F.col("prob") - 0.5), 9).alias("score"))
    return _top(representatives(t, assignment, edges), k, F.asc("score"))


def select_edge_set(edges: DataFrame, assignment: DataFrame, k: int) -> DataFrame:
    """Pairs of clusters with the least difference of likely and unlikely edges."""
    e = sides(edges, assignment).where("lc <> rc").groupBy(F.least("lc", "rc").alias("lo"), F.greatest("lc", "rc").alias("hi"))
    t = e.agg(F.abs(F.count_if(F.col("p") > 0.5) - F.count_if(F.col("p") < 0.5)).cast("double").alias("score"))
    _, sep = _open_pairs(edges, assignment)
    t = t.join(sep.where("n_slots > 0").select("lo", "hi"), ["lo", "hi"], "left_semi").withColumn("cover", F.lit(0.0))
    return _top(_with_unseen(t, edges, assignment, sep, k, 0.0), k, F.asc("score"))


def node_uncertainty(edges: DataFrame) -> DataFrame:
    """Sum of the binary entropies of a record's edges."""
    p = F.col("p")
    h = F.when((p > 0) & (p < 1), -(p * F.log2(p) + (1 - p) * F.log2(1 - p))).otherwise(0.0)
    ends = edges.select(F.explode(F.array("left_id", "right_id")).alias("record_id"), h.alias("h"))
    return ends.groupBy("record_id").agg(F.sum("h").alias("score"))


def select_node(edges: DataFrame, records: DataFrame, k: int) -> DataFrame:
    """The least unasked partner of each of the most uncertain records."""
    top = node_uncertainty(edges).withColumn("score", F.round("score", 9)).orderBy(F.desc("score"), "record_id").limit(k)
    ends = edges.select(F.explode(F.array("left_id", "right_id")).alias("record_id")).groupBy("record_id").agg(F.count(F.lit(1)).alias("asked"))
    # the least free partner is among the first asked + 2 records by id
    tries = top.join(ends, "record_id").select("record_id", "score", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("asked") + 1)).alias("at"))
    ids = ranked(records.select(F.col("record_id").alias("other")), ["other"], "at")
    pairs = tries.join(ids, "at").where("record_id <> other").select("record_id", "score", F.least("record_id", "other").alias("left_id"), F.greatest("record_id", "other").alias("right_id"))
    free = pairs.join(edges.select("left_id", "right_id"), ["left_id", "right_id"], "left_anti")
    one = free.groupBy("record_id", "score").agg(F.min(F.struct("left_id", "right_id")).alias("r")).select("score", "r.left_id", "r.right_id").groupBy("left_id", "right_id").agg(F.max("score").alias("score"))
    return _top(one, k, F.desc("score"))


def select_path(edges: DataFrame, records: DataFrame, k: int, most: int = 3000) -> DataFrame:
    """Unasked pairs whose best agreeing path is nearest in strength to their best path with one disagreement.

    The strength of a path is its weakest link. Paths are compared in one task, which holds a matrix of the records that have
    an answer, at most ``most``; a pair with another record has no path, and only the first ``k`` of these are listed.
    """
    ids = records.select("record_id").distinct().withColumn("g", F.lit(0))
    rows = edges.select("left_id", "right_id", "p").withColumn("g", F.lit(0))
    if not row_count_within(rows.select(F.explode(F.array("left_id", "right_id"))).distinct(), most):
        raise ValueError(f"over {most} records have an answer: block them first, paths are compared inside one group")

    def run(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        names = np.sort(a.record_id.to_numpy())
        left, right = b.left_id.to_numpy(), b.right_id.to_numpy()
        ends = np.unique(np.concatenate([left, right])).astype(names.dtype)
        met = np.isin(names, ends)
        if met.sum() < len(ends):
            raise ValueError("an edge has an end that is no record")
        p = np.full((len(ends), len(ends)), np.nan)
        u, v = np.searchsorted(ends, left), np.searchsorted(ends, right)
        p[u, v] = p[v, u] = b.p
        support, against = paths.strengths(p)
        x, y = np.nonzero(np.triu(np.isnan(p), 1))
        score = np.round(np.abs(support[x, y] - against[x, y]), 9)
        best = np.lexsort((y, x, score))[:k]
        out, free = [(ends[x[best]], ends[y[best]], score[best])], k
        for i in range(len(names)):
            if free <= 0:
                break
            others = names[i + 1 :][~met[i + 1 :] if met[i] else slice(None)][:free]
            out.append((np.full(len(others), names[i]), others, np.zeros(len(others))))
            free -= len(others)
        return pd.DataFrame(dict(zip(("left_id", "right_id", "score"), map(np.concatenate, zip(*out, strict=True)), strict=True)))

    found = ids.groupBy("g").cogroup(rows.groupBy("g")).applyInPandas(run, "left_id bigint, right_id bigint, score double")
    return _top(found, k, F.asc("score"))


def resolve_majority(votes: DataFrame, records: DataFrame) -> DataFrame:
    """More yes than no joins a pair; what is joined is closed."""
    return majority_of(count_votes(votes), records)


def majority_of(counts: DataFrame, records: DataFrame) -> DataFrame:
    """``resolve_majority`` of votes that are counted."""
    return connected_components(counts.where("2 * yes > total"), records.select("record_id").distinct())


def resolve_first_answer(votes: DataFrame, records: DataFrame) -> DataFrame:
    """The vote of the least worker of a pair is believed."""
    one = votes.groupBy("left_id", "right_id").agg(F.min_by("is_match", F.struct("answered_at", "worker_id")).alias("m"))
    return connected_components(one.where("m"), records.select("record_id").distinct())


def tally_uniform_error(votes: DataFrame, e: float) -> DataFrame:
    """Edges from a known error rate of all workers: each vote moves the log-odds by the same amount."""
    return uniform_error(count_votes(votes), e)


def uniform_error(counts: DataFrame, e: float) -> DataFrame:
    """``tally_uniform_error`` of votes that are counted."""
    odds = (2 * F.col("yes") - F.col("total")) * F.ln(F.lit((1 - e) / e))
    return counts.select("left_id", "right_id", "yes", "total", (F.col("yes") / F.col("total")).alias("ratio"), (1 / (1 + F.exp(-odds))).alias("p"), odds.alias("log_odds"))


def tally_weighted(votes: DataFrame, passes: int = 1, a: float = 0.5) -> DataFrame:
    """Edges with votes weighted by how often their worker agrees with the tally so far."""
    c = with_probability(count_votes(votes))
    v = votes.where("is_match is not null").withColumn("w", F.lit(1.0))
    for _ in range(passes):
        agree = votes.join(c.select("left_id", "right_id", "p"), ["left_id", "right_id"]).where("p <> 0.5")
        weight = agree.groupBy("worker_id").agg(F.avg((F.col("is_match") == (F.col("p") > 0.5)).cast("double")).alias("w"))
        v = votes.join(weight, "worker_id")
        s = v.groupBy("left_id", "right_id").agg(F.sum(F.when(F.col("is_match"), F.col("w")).otherwise(0.0)).alias("y"), F.sum("w").alias("t"), F.sum(F.col("is_match").cast("bigint")).alias("yes"), F.count(F.lit(1)).alias("total"))
        c = s.select("left_id", "right_id", "yes", "total", (F.col("yes") / F.col("total")).alias("ratio"), ((F.col("y") + a) / (F.col("t") + 2 * a)).alias("p"))
    return c.withColumn("log_odds", F.ln(F.col("p") / (1 - F.col("p"))))


def resolve_rules(records: DataFrame, candidates: DataFrame | None = None) -> DataFrame:
    """No crowd: records with one normalised key, and ``candidates`` that a machine accepts, closed."""
    from crowdgraph.operators.blocking import normal_key

    keyed = records.select("record_id", normal_key(F.col("payload").cast("string")).alias("k")).where("k <> ''")
    least = keyed.groupBy("k").agg(F.min("record_id").alias("left_id"))
    star = keyed.join(least, "k").where("record_id <> left_id").select("left_id", F.col("record_id").alias("right_id"))
    if candidates is not None:
        star = star.unionByName(candidates.select("left_id", "right_id"))
    return connected_components(star, records.select("record_id").distinct())



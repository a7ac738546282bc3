"""Which pairs to ask next: optimistic gains in reliability, as a priority queue."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from crowdgraph.functions import worlds
from crowdgraph.operators import reliability as R
from crowdgraph.operators.questions import decode, ranked
from crowdgraph.plans.materialize import Scratch

#: Edges of a cluster up to which its worlds are all counted, worlds sampled beyond, seed of the samples.
EXACT, SAMPLES, SEED = 12, 1000, 7


def inside_gain(labelled: DataFrame, assignment: DataFrame, exact_limit: int = EXACT, samples: int = SAMPLES, seed: int = SEED, k: int | None = None) -> DataFrame:
    """``(left_id, right_id, cluster_id, gain)`` of unasked pairs inside clusters: log10 of connectivity with the pair certain, over now.

    With ``k`` a cluster returns its best ones only: ``k`` of them and those that gain as much as the last.
    """
    rows = labelled.where("kind = 'inside'").select(F.col("lo").alias("cluster_id"), "left_id", "right_id", "p")

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        names, a, b, p = R._local(pdf)
        n = len(names)
        if n < 3 or len(p) >= n * (n - 1) // 2:
            return pd.DataFrame({"left_id": [], "right_id": [], "cluster_id": [], "gain": []})
        now, then = worlds.pair_gains(n, a, b, p, None if len(p) <= exact_limit else samples, [seed, int(key[0]) & (2**63 - 1)])
        asked = np.zeros((n, n), bool)
        asked[a, b] = asked[b, a] = True
        u, v = np.nonzero(np.triu(~asked, 1))
        gain = np.log10(then[u, v] / now) if now > 0 else np.full(len(u), np.inf)
        if k is not None and len(gain) > k:
            keep = np.nonzero(np.round(gain, 9) >= np.sort(np.round(gain, 9))[-k])[0]
            u, v, gain = u[keep], v[keep], gain[keep]
        return pd.DataFrame({"left_id": names[u], "right_id": names[v], "cluster_id": key[0], "gain": gain})

    return rows.groupBy("cluster_id").applyInPandas(run, "left_id bigint, right_id bigint, cluster_id bigint, gain double")


def cross_gain(sep: DataFrame) -> DataFrame:
    """``(lo, hi, n_slots, gain)``: one gain for all unasked pairs of two compared clusters; full pairs of clusters are left out."""
    return sep.where("n_slots > 0").select("lo", "hi", "n_slots", (-F.log10("separation")).alias("gain"))


def _by_size(size: DataFrame) -> DataFrame:
    """``(cluster_id, size, at)``: clusters numbered from 0 by size, then id, one range of them at a time."""
    return ranked(size, ["size", "cluster_id"], "at")


def _partners(order: DataFrame, classes: DataFrame, weight: int, most: int) -> DataFrame:
    """The first ``most`` pairs ``(lo, hi)``, in that order, of clusters whose sizes add up to ``weight``.

    A cluster's partners of a size are a stretch of the numbering, so only as many places are made as are wanted:
    clusters are taken by id until their partners with larger ids are enough.
    """
    ends = classes.select(F.col("size").alias("other"), "first", "n")
    own = order.select("cluster_id", "size", "at").withColumn("other", F.lit(weight) - F.col("size")).join(F.broadcast(ends), "other")
    # partners with a larger id: in the own size all that follow; in another size those after the place that the id would take there
    same = own.where("other = size").select(F.col("cluster_id").alias("lo"), (F.col("at") + 1).alias("from"), (F.col("first") + F.col("n")).alias("to"))
    across = own.where("other <> size")
    w = Window.partitionBy(F.least("size", F.lit(weight) - F.col("size"))).orderBy("cluster_id")
    # those without a partner come last by id, so the first ``most`` of either pair of sizes will do
    before = across.select("cluster_id", "size", F.row_number().over(w).alias("row")).where(F.col("row") <= 2 * most).withColumn("k", F.col("row") - 1)
    place = before.join(order.select("cluster_id", "at"), "cluster_id").join(F.broadcast(classes.select("size", F.col("first").alias("own_first"))), "size")
    # of the k clusters of both sizes before it, at - own_first are of its own size
    place = place.select("cluster_id", (F.lit(weight) - F.col("size")).alias("other"), (F.col("k") - (F.col("at") - F.col("own_first"))).alias("skip"))
    other = place.join(F.broadcast(ends), "other").select(F.col("cluster_id").alias("lo"), (F.col("first") + F.col("skip")).alias("from"), (F.col("first") + F.col("n")).alias("to"))
    some = same.unionByName(other).where("`from` < `to`").orderBy("lo", "from").limit(most)
    room = some.withColumn("before", F.coalesce(F.sum(F.col("to") - F.col("from")).over(Window.orderBy("lo").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).where(F.col("before") < most)
    places = room.select("lo", F.explode(F.sequence("from", F.least(F.col("to"), F.col("from") + most) - 1)).alias("at"))
    return places.join(order.select("at", F.col("cluster_id").alias("hi")), "at").select("lo", "hi")


def unseen_pairs(assignment: DataFrame, sep: DataFrame, k: int, tie: str = "size", seed: int = 7) -> DataFrame:
    """Up to ``k`` pairs of clusters without an answer, ``(lo, hi, weight)`` with the summed sizes as weight.

    size: largest sum first, then by ids. Pairs are counted by sum from the histogram of sizes, less those
    compared; the sums that fit into ``k`` whole are listed from pairs of sizes, the next one in id order until
    ``k`` is full. hash: pairs are numbered and drawn in the order of a fixed stride through all numbers. Neither
    lists more pairs than are returned or already compared, at any number of clusters.
    """
    size = R.cluster_sizes(assignment)
    seen = sep.select("lo", "hi")
    if tie == "hash":
        return _drawn(size, seen, k, seed)
    order = _by_size(size)
    classes = order.groupBy("size").agg(F.min("at").alias("first"), F.count(F.lit(1)).alias("n"))
    both = classes.select(F.col("size").alias("s"), F.col("n").alias("ns")).join(classes.select(F.col("size").alias("t"), F.col("n").alias("nt")), F.col("s") <= F.col("t"))
    every = both.groupBy((F.col("s") + F.col("t")).alias("weight")).agg(F.sum(F.when(F.col("s") == F.col("t"), (F.col("ns") * (F.col("ns") - 1) / 2).cast("bigint")).otherwise(F.col("ns") * F.col("nt"))).alias("n"))
    sized = seen.join(size.toDF("lo", "ls"), "lo").join(size.toDF("hi", "hs"), "hi")
    compared = sized.groupBy((F.col("ls") + F.col("hs")).alias("weight")).agg(F.count(F.lit(1)).alias("c"))
    open_ = every.join(compared, "weight", "left").select("weight", (F.col("n") - F.coalesce("c", F.lit(0))).alias("free"), F.coalesce("c", F.lit(0)).alias("c")).where("free > 0")
    top = open_.orderBy(F.desc("weight")).limit(k).collect()  # each sum holds a pair at least, so k of them do
    whole, left = [], k
    while top and top[0].free <= left:
        left -= top[0].free
        whole.append(int(top.pop(0).weight))
    a, b = order.select(F.col("cluster_id").alias("u"), F.col("size").alias("s")), order.select(F.col("cluster_id").alias("v"), F.col("size").alias("t"))
    sums = both.select("s", "t").where((F.col("s") + F.col("t")).isin(whole))
    listed = sums.join(a, "s").join(b, "t").where("s < t or u < v").select(F.least("u", "v").alias("lo"), F.greatest("u", "v").alias("hi"), (F.col("s") + F.col("t")).cast("bigint").alias("weight"))
    out = listed.join(seen, ["lo", "hi"], "left_anti")
    if not left or not top:
        return out
    row, most = top[0], left
    while True:
        found = _partners(order, classes, row.weight, most).join(seen, ["lo", "hi"], "left_anti")
        if most >= row.free + row.c or found.limit(left).count() >= left:
            break
        most = min(2 * most, row.free + row.c)
    return out.unionByName(found.orderBy("lo", "hi").limit(left).withColumn("weight", F.lit(row.weight).cast("bigint")))


def stride(total: int, seed: int) -> tuple[int, int]:
    """(step, start) of a walk that visits each of ``total`` numbers once and spreads any beginning of it evenly."""
    step = max(1, int(total * 0.6180339887498949)) | 1
    while math.gcd(step, total) > 1:
        step += 2
    return step % total or 1, (seed * 0x9E3779B97F4A7C15) % total


def _drawn(size: DataFrame, seen: DataFrame, k: int, seed: int) -> DataFrame:
    order = ranked(size, ["cluster_id"], "at")
    m, asked = order.count(), seen.count()
    total = m * (m - 1) // 2
    if not total:
        return seen.where("false").withColumn("weight", F.lit(0).cast("bigint"))
    step, start = stride(total, seed)
    draws = min(total, 2 * k)
    wide = "decimal(38,0)"
    while True:
        x = ((F.col("id").cast(wide) * F.lit(step).cast(wide) + F.lit(start).cast(wide)) % F.lit(total).cast(wide)).cast("bigint")
        d = decode(size.sparkSession.range(draws).withColumn("x", x))
        pairs = d.join(order.select(F.col("cluster_id").alias("a"), F.col("size").alias("ls"), F.col("at").alias("i")), "i").join(order.select(F.col("cluster_id").alias("b"), F.col("size").alias("hs"), F.col("at").alias("j")), "j")
        free = pairs.select("id", F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi"), (F.col("ls") + F.col("hs")).alias("weight")).join(seen, ["lo", "hi"], "left_anti")
        if draws >= min(total, k + asked) or free.limit(k).count() >= k:
            return free.orderBy("id").limit(k).select("lo", "hi", "weight")
        draws = min(total, 2 * draws)


def representatives(cluster_pairs: DataFrame, assignment: DataFrame, edges: DataFrame, each: int = 1) -> DataFrame:
    """The ``each`` least unasked pairs of records of each pair of clusters in ``cluster_pairs(lo, hi, ...)``.

    Only the first records of a side can hold them: with e answered edges between the clusters, so many of the first
    e + each by e + each places are free, so the rows made stay near the answers and not the product of sizes.
    """
    most = F.col("e") + each
    kin = assignment.withColumn("k", F.row_number().over(Window.partitionBy("cluster_id").orderBy("record_id")))
    e = R.label_edges(edges, assignment).where("kind = 'cross'").groupBy("lo", "hi").agg(F.count(F.lit(1)).alias("e"))
    c = cluster_pairs.join(e, ["lo", "hi"], "left").withColumn("e", F.coalesce("e", F.lit(0)))
    near = c.join(kin.select(F.col("cluster_id").alias("lo"), F.col("record_id").alias("a"), F.col("k").alias("ka")), "lo").where(F.col("ka") <= most)
    near = near.join(kin.select(F.col("cluster_id").alias("hi"), F.col("record_id").alias("b"), F.col("k").alias("kb")), "hi").where(F.col("kb") <= most)
    pairs = near.select("lo", "hi", F.least("a", "b").alias("left_id"), F.greatest("a", "b").alias("right_id"))
    free = pairs.join(edges.select("left_id", "right_id"), ["left_id", "right_id"], "left_anti")
    if each == 1:
        least = free.groupBy("lo", "hi").agg(F.min(F.struct("left_id", "right_id")).alias("r")).select("lo", "hi", "r.left_id", "r.right_id")
    else:
        w = Window.partitionBy("lo", "hi").orderBy("left_id", "right_id")
        least = free.withColumn("n", F.row_number().over(w)).where(F.col("n") <= each).drop("n")
    return cluster_pairs.join(least, ["lo", "hi"]).select(*cluster_pairs.columns, "left_id", "right_id")


def build_queue(edges: DataFrame, assignment: DataFrame, k: int = 100, zero_policy: str = "literal", tie: str = "size", exact_limit: int = EXACT, samples: int = SAMPLES, eps: float = R.FLOOR, spread: bool = True) -> DataFrame:
    """``(rank, left_id, right_id, kind, gain)``: the ``k`` best unasked pairs.

    Pairs of clusters never compared gain without bound (literal), as from ``eps`` (floor), or aren't asked
    (skip). A pair of clusters enters with its least unasked pair, or without ``spread`` with its unasked pairs
    one after the other; a cluster with its unasked pairs. Equal gains go by size or hash (``tie``), then by ids.
    """
    scratch = Scratch(edges.sparkSession, "queue")
    labelled = scratch.save(R.label_edges(edges, assignment))
    sep = scratch.save(R.separation(labelled, assignment))
    none = F.lit(0).cast("bigint").alias("weight")
    inside = inside_gain(labelled, assignment, exact_limit, samples, k=k).select(F.col("cluster_id").alias("lo"), F.col("cluster_id").alias("hi"), "left_id", "right_id", F.lit("inside").alias("kind"), "gain", none)
    listed = lambda pairs: representatives(pairs, assignment, edges, 1 if spread else k)
    names = ["lo", "hi", "left_id", "right_id", "kind", "gain", "weight"]
    best = cross_gain(sep).orderBy(F.desc(F.round("gain", 9)), "lo", "hi").limit(k) if tie == "size" else cross_gain(sep)
    both = inside.unionByName(listed(best).select("lo", "hi", "left_id", "right_id", F.lit("cross").alias("kind"), "gain", none))
    if zero_policy != "skip":
        gain = F.lit(float("inf") if zero_policy == "literal" else -math.log10(eps))
        both = both.unionByName(listed(unseen_pairs(assignment, sep, k, tie)).withColumn("kind", F.lit("unseen")).withColumn("gain", gain).select(names))
    second = F.desc("weight") if tie == "size" else F.md5(F.concat_ws("|", F.col("left_id").cast("string"), F.col("right_id").cast("string"))).asc()
    order = [F.desc("g"), second, F.asc("lo"), F.asc("hi"), F.asc("left_id"), F.asc("right_id")]
    top = both.withColumn("g", F.round("gain", 9)).orderBy(*order).limit(k)
    return top.withColumn("rank", F.row_number().over(Window.orderBy(*order))).select("rank", "left_id", "right_id", "kind", "gain")


def next_batch(queue: DataFrame, b: int) -> DataFrame:
    return queue.orderBy("rank").limit(b)


def advance_queue(queue: DataFrame, asked: DataFrame, rebuilt: DataFrame | None = None, touched: DataFrame | None = None, policy: str = "reuse") -> DataFrame:
    """The queue after a round that left the partition as it was.

    reuse: asked pairs go; refresh_touched: entries of the pairs in ``touched`` come from ``rebuilt`` (the only
    ones whose gain an answer can move); rebuild: ``rebuilt`` as it is. Ranks are counted anew.
    """
    if policy == "rebuild":
        return rebuilt
    left = queue.join(asked.select("left_id", "right_id"), ["left_id", "right_id"], "left_anti")
    if policy == "refresh_touched":
        key = touched.select("left_id", "right_id")
        left = left.join(key, ["left_id", "right_id"], "left_anti").unionByName(rebuilt.join(key, ["left_id", "right_id"], "left_semi"))
        return left.withColumn("rank", F.row_number().over(Window.orderBy(F.desc(F.round("gain", 9)), "left_id", "right_id")))
    return left.withColumn("rank", F.row_number().over(Window.orderBy("rank"))).select("rank", "left_id", "right_id", "kind", "gain")


def gain_given(edges: DataFrame, assignment: DataFrame, left_id: int, right_id: int, q: float, zero_policy: str = "lexicographic") -> tuple[int, float]:
    """(fewer zero terms, finite gain) if the pair were answered so that its label has probability ``q``."""
    spark = edges.sparkSession
    labels = {r.record_id: r.cluster_id for r in assignment.where(F.col("record_id").isin(left_id, right_id)).collect()}
    p = q if labels[left_id] == labels[right_id] else 1 - q
    new = spark.createDataFrame([(left_id, right_id, p)], "left_id bigint, right_id bigint, p double").withColumn("log_odds", F.lit(0.0))
    cols = ["left_id", "right_id", "p", "log_odds"]
    now = R.reliability(edges.select(cols), assignment, zero_policy).first()
    then = R.reliability(edges.select(cols).unionByName(new.select(cols)), assignment, zero_policy).first()
    return now.n_zero - then.n_zero, then.finite_part - now.finite_part

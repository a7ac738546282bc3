"""Greedy correlation clustering of the uncertain graph, and its likelihood."""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from crowdgraph.operators.components import connected_components
from crowdgraph.plans.materialize import Scratch, row_count_within

#: Digits after which sums of log-odds count as equal; edges and records of a component beyond both of which it is refused.
DIGITS, MOST_EDGES, MOST_RECORDS = 9, 10_000_000, 8_000
#: Possible pairs to an answered one up to which sums are held as a matrix.
DENSE = 20


def sides(edges: DataFrame, assignment: DataFrame) -> DataFrame:
    """Edges with the clusters of both ends."""
    a = assignment.select(F.col("record_id").alias("left_id"), F.col("cluster_id").alias("lc"))
    b = assignment.select(F.col("record_id").alias("right_id"), F.col("cluster_id").alias("rc"))
    return edges.join(a, "left_id").join(b, "right_id")


def log_likelihood(edges: DataFrame, assignment: DataFrame) -> DataFrame:
    """One row: natural log-likelihood of a partition, and how many edges are inside and across."""
    e = sides(edges, assignment)
    term = F.when(F.col("lc") == F.col("rc"), F.ln("p")).otherwise(F.ln(1 - F.col("p")))
    return e.agg(F.coalesce(F.sum(term), F.lit(0.0)).alias("log_likelihood"), F.count_if(F.col("lc") == F.col("rc")).alias("n_inside"), F.count_if(F.col("lc") != F.col("rc")).alias("n_across"))


def merge_table(edges: DataFrame, assignment: DataFrame) -> DataFrame:
    """``(lo, hi, n_edges, s, prob)`` of each answered pair of clusters; prob is the logistic of the summed log-odds."""
    e = sides(edges, assignment).where("lc <> rc")
    t = e.groupBy(F.least("lc", "rc").alias("lo"), F.greatest("lc", "rc").alias("hi")).agg(F.count(F.lit(1)).alias("n_edges"), F.sum("log_odds").alias("s"))
    return t.withColumn("prob", 1 / (1 + F.exp(-F.col("s"))))


def greedy_merges(left: np.ndarray, right: np.ndarray, odds: np.ndarray) -> Iterator[tuple[int, int, float]]:
    """Merges ``(lo, hi, s)`` of one component in order: the largest sum of log-odds first, equal sums by (lo, hi), until none is positive.

    Merging adds the sums of both clusters to every neighbour, so a heap of pairs and lazy deletion suffice; where most
    records meet, a matrix takes less room and gives the same merges.
    """
    ids = np.unique(np.concatenate([left, right]))
    if _is_dense(len(left), len(ids)):
        for a, b, s in dense_merges(sum_matrix(ids, [(left, right, odds)])):
            yield int(ids[a]), int(ids[b]), s
        return
    near: dict[int, dict[int, float]] = {}
    for a, b, s in zip(left.tolist(), right.tolist(), odds.tolist(), strict=True):
        if a != b:
            near.setdefault(a, {})[b] = near.get(a, {}).get(b, 0.0) + s
            near.setdefault(b, {})[a] = near[a][b]
    heap = [(-round(s, DIGITS), a, b) for a, row in near.items() for b, s in row.items() if a < b and s > 0]
    heapq.heapify(heap)
    while heap:
        key, a, b = heapq.heappop(heap)
        if a not in near or b not in near[a] or -round(near[a][b], DIGITS) != key:
            continue
        s = near[a].pop(b)
        if round(s, DIGITS) <= 0:
            return
        yield a, b, s
        for c, x in near.pop(b).items():
            if c == a:
                continue
            del near[c][b]
            near[a][c] = near[c][a] = near[a].get(c, 0.0) + x
            if near[a][c] > 0:
                heapq.heappush(heap, (-round(near[a][c], DIGITS), min(a, c), max(a, c)))


def _is_dense(edges: int, records: int) -> bool:
    return edges > 1000 and records * records <= DENSE * edges


def sum_matrix(ids: np.ndarray, parts: list) -> np.ndarray:
    """Symmetric matrix of the sums of log-odds of ``parts``, lists of (left, right, odds), between the sorted ``ids``; 0 where none. Parts are used up."""
    m = np.zeros((len(ids), len(ids)))
    while parts:
        left, right, odds = parts.pop(0)
        a, b = np.searchsorted(ids, left), np.searchsorted(ids, right)
        np.add.at(m, (a, b), odds)
        np.add.at(m, (b, a), odds)
    return m


def dense_merges(m: np.ndarray) -> Iterator[tuple[int, int, float]]:
    """``greedy_merges`` by places in a matrix of sums, which is used up. Each row knows its best later partner, so a merge looks at whole rows only where that partner went."""
    n = len(m)
    key, mate = np.full(n, -np.inf), np.full(n, n)
    np.fill_diagonal(m, -np.inf)

    def scan(i: int) -> None:
        row = np.round(m[i, i + 1 :], DIGITS)
        if len(row):
            j = int(row.argmax())
            key[i], mate[i] = row[j], i + 1 + j

    for i in range(n):
        scan(i)
    while n:
        a = int(key.argmax())
        if key[a] <= 0:
            return
        b = int(mate[a])
        yield a, b, float(m[a, b])
        m[a] += m[b]
        m[:, a] = m[a]
        m[b] = m[:, b] = key[b] = -np.inf
        scan(a)
        new, old, was = np.round(m[a, :a], DIGITS), key[:a], mate[:a]
        lost = (was == a) | (was == b)
        better = (new > old) | ((new == old) & (was >= a))
        again = np.nonzero(lost & ~better)[0].tolist() + (a + 1 + np.nonzero(mate[a + 1 : b] == b)[0]).tolist()
        old[better], was[better] = new[better], a
        for i in again:
            if key[i] > -np.inf:
                scan(i)


def route_edges(edges: DataFrame) -> DataFrame:
    """Edges inside one component of likely edges, with it: no merge ever crosses such a component, so components are independent."""
    likely = connected_components(edges.where("p > 0.5"))
    a = likely.select(F.col("record_id").alias("left_id"), F.col("cluster_id").alias("component"))
    b = likely.select(F.col("record_id").alias("right_id"), F.col("cluster_id").alias("other"))
    return edges.join(a, "left_id").join(b, "right_id").where("component = other").select("component", "left_id", "right_id", "log_odds")


def scc_trace(edges: DataFrame) -> DataFrame:
    """``(component, step, lo, hi, s, prob)``: the merges of each component in order, steps from 1."""

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["left_id", "right_id"])
        rows = [(key[0], k, a, b, s, 1 / (1 + np.exp(-s))) for k, (a, b, s) in enumerate(greedy_merges(pdf.left_id.to_numpy(), pdf.right_id.to_numpy(), pdf.log_odds.to_numpy()), 1)]
        return pd.DataFrame(rows, columns=["component", "step", "lo", "hi", "s", "prob"])

    return route_edges(edges).groupBy("component").applyInPandas(run, "component bigint, step int, lo bigint, hi bigint, s double, prob double")


def with_rest(found: DataFrame, records: DataFrame) -> DataFrame:
    """Every record has a cluster: those without one are their own."""
    return records.select("record_id").distinct().join(found, "record_id", "left").select("record_id", F.coalesce("cluster_id", "record_id").alias("cluster_id"))


def _merge_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows ``(component, left_id, right_id, log_odds)`` sorted so -> ``(record_id, cluster_id)``; whole components are merged as many at a time as a batch holds, since none touches another."""

    def done(parts: list[list[np.ndarray]]) -> pa.RecordBatch:
        ids = np.unique(np.concatenate([np.unique(c) for left, right, _ in parts for c in (left, right)]))
        if _is_dense(sum(len(x[0]) for x in parts), len(ids)):
            parent = {int(ids[b]): int(ids[a]) for a, b, _ in dense_merges(sum_matrix(ids, parts))}
        else:
            parent = {b: a for a, b, _ in greedy_merges(*(np.concatenate(x) for x in zip(*parts, strict=True)))}
        out = []
        for x in ids.tolist():
            while x in parent:
                x = parent[x]
            out.append(x)
        return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(out, pa.int64())], names=["record_id", "cluster_id"])

    held: list[list[np.ndarray]] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        component, *part = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
        ends = int(np.searchsorted(component, component[-1])) if component[0] != component[-1] else 0
        if ends or (held and component[0] != last):
            if ends:
                held.append([c[:ends] for c in part])
            yield done(held)
            held = []
        held.append([c[ends:] for c in part])
        last = component[-1]
    if held:
        yield done(held)


def _merged(routed: DataFrame) -> DataFrame:
    """``(record_id, cluster_id)`` by exact merging inside each component of ``routed``."""
    rows = routed.select("component", "left_id", "right_id", "log_odds").repartition("component").sortWithinPartitions("component", "left_id", "right_id")
    return rows.mapInArrow(_merge_batches, "record_id bigint, cluster_id bigint")


def _refuse_giants(routed: DataFrame, max_edges: int | None) -> None:
    """Raise for a component that one task cannot hold: over ``max_edges`` edges or, without that, over both ``MOST_EDGES`` and ``MOST_RECORDS``."""
    most = MOST_EDGES if max_edges is None else max_edges
    for big in routed.groupBy("component").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > most).orderBy(F.desc("n")).toLocalIterator():
        if max_edges is None:
            ends = routed.where(F.col("component") == big.component).select(F.explode(F.array("left_id", "right_id")).alias("record_id"))
            if row_count_within(ends.distinct(), MOST_RECORDS):
                continue
        raise ValueError(f"component {big.component} has {big.n} edges, over {most}: raise max_edges or ask for method 'scc_rounds'")


def cluster_scc(edges: DataFrame, records: DataFrame, max_edges: int | None = None) -> DataFrame:
    """Default clusterer: merge the most probable pair of clusters while its probability is over one half.

    Exact, one task for each component of likely edges. A component with more than ``max_edges`` edges inside (if none:
    more than ``MOST_EDGES`` among more than ``MOST_RECORDS`` records) is refused by name: ``cluster_scc_rounds`` (method "scc_rounds") is the approximation for such graphs, to be
    asked for by the caller, never taken in silence.
    """
    routed = Scratch(edges.sparkSession, "scc").save(route_edges(edges))
    _refuse_giants(routed, max_edges)
    return with_rest(_merged(routed), records)


def update_scc(edges: DataFrame, assignment: DataFrame, components: DataFrame, new_edges: DataFrame, max_edges: int | None = None) -> tuple[DataFrame, DataFrame]:
    """(assignment, components) after ``new_edges`` joined ``edges``: only the components they touch are merged again.

    ``components(record_id, component)`` are those of the likely edges before. Answered pairs are not asked
    again, so likely edges never go: old components grow together along the new ones, and what no new edge
    touches keeps its clusters. The same partition as ``cluster_scc`` over all edges.
    """
    scratch = Scratch(edges.sparkSession, "update")
    a = components.select(F.col("record_id").alias("left_id"), F.col("component").alias("lc"))
    b = components.select(F.col("record_id").alias("right_id"), F.col("component").alias("rc"))
    ends = new_edges.select("left_id", "right_id", "p").join(a, "left_id").join(b, "right_id").select("lc", "rc", "p")
    grown = connected_components(ends.where("p > 0.5").select(F.col("lc").alias("left_id"), F.col("rc").alias("right_id")))
    grown = grown.select(F.col("record_id").alias("component"), F.col("cluster_id").alias("into"))
    now = components.join(grown, "component", "left").select("record_id", F.coalesce("into", "component").alias("component"))
    hit = ends.select(F.explode(F.array("lc", "rc")).alias("component")).distinct().join(grown, "component", "left").select(F.coalesce("into", "component").alias("component")).distinct()
    touched = now.join(hit, "component", "left_semi")
    x = touched.select(F.col("record_id").alias("left_id"), "component")
    y = touched.select(F.col("record_id").alias("right_id"), F.col("component").alias("other"))
    routed = scratch.save(edges.join(x, "left_id").join(y, "right_id").where("component = other").select("component", "left_id", "right_id", "log_odds"))
    _refuse_giants(routed, max_edges)
    again = with_rest(_merged(routed), touched)
    return assignment.join(touched, "record_id", "left_anti").select("record_id", "cluster_id").unionByName(again), now


def cluster_scc_rounds(edges: DataFrame, records: DataFrame, max_rounds: int = 100) -> DataFrame:
    """Approximate merging for giant components: in each round all pairs that are each other's best merge at once."""
    scratch = Scratch(edges.sparkSession, "rounds")
    now = scratch.save(records.select("record_id", F.col("record_id").alias("cluster_id")))
    pairs = scratch.save(edges.select(F.col("left_id").alias("lo"), F.col("right_id").alias("hi"), F.col("log_odds").alias("s")))
    for _ in range(max_rounds):
        both = pairs.where("s > 0").select(F.col("lo").alias("a"), F.col("hi").alias("b"), "s").unionByName(pairs.where("s > 0").select(F.col("hi").alias("a"), F.col("lo").alias("b"), "s"))
        best = both.groupBy("a").agg(F.min_by("b", F.struct((-F.round("s", DIGITS)).alias("k"), F.least("a", "b").alias("x"), F.greatest("a", "b").alias("y"))).alias("b"))
        back = best.select(F.col("a").alias("b"), F.col("b").alias("a"))
        merged = scratch.save(best.join(back, ["a", "b"]).where("a < b").select(F.col("b").alias("gone"), F.col("a").alias("into")))
        if not merged.limit(1).count():
            return now
        move = lambda df, col: df.join(merged.withColumnRenamed("gone", col), col, "left").withColumn(col, F.coalesce("into", col)).drop("into")
        was, old = now, pairs
        now = scratch.save(move(now, "cluster_id").select("record_id", "cluster_id"))
        moved = move(move(pairs, "lo"), "hi").where("lo <> hi")
        pairs = scratch.save(moved.groupBy(F.least("lo", "hi").alias("lo"), F.greatest("lo", "hi").alias("hi")).agg(F.sum("s").alias("s")))
        scratch.drop(was)
        scratch.drop(old)
    raise RuntimeError(f"merging did not end in {max_rounds} rounds")


def _by_parent(edges: DataFrame, records: DataFrame, *order: F.Column) -> DataFrame:
    """Each record points at one earlier record; pointers make a forest whose trees are the clusters."""
    w = Window.partitionBy("right_id").orderBy(*order)
    parent = edges.where("p > 0.5").withColumn("_k", F.row_number().over(w)).where("_k = 1").select("left_id", "right_id")
    return connected_components(parent, records.select("record_id").distinct())


def cluster_first(edges: DataFrame, records: DataFrame) -> DataFrame:
    """In id order each record joins the nearest earlier record that it more likely matches than not."""
    return _by_parent(edges, records, F.desc("left_id"))


def cluster_best(edges: DataFrame, records: DataFrame) -> DataFrame:
    """As ``cluster_first``, with the earlier record of the highest probability."""
    return _by_parent(edges, records, F.desc("p"), F.desc("left_id"))


def cluster_pivot(edges: DataFrame, records: DataFrame, seed: str = "pivot", max_rounds: int = 200) -> DataFrame:
    """Random pivots: in hash order a record is a pivot unless an earlier likely neighbour is; others join their earliest pivot.

    Every round settles all records that no unsettled neighbour comes before, so rounds grow with the logarithm of the records.
    """
    scratch = Scratch(edges.sparkSession, "pivot")
    rank = lambda c: F.struct(F.md5(F.concat_ws("|", F.col(c).cast("string"), F.lit(seed))), F.col(c))
    e = edges.where("p > 0.5")
    both = scratch.save(e.select(F.col("left_id").alias("a"), F.col("right_id").alias("b")).unionByName(e.select(F.col("right_id").alias("a"), F.col("left_id").alias("b"))).where(rank("b") < rank("a")))
    open_ = scratch.save(records.select(F.col("record_id").alias("a")).distinct())
    done = open_.where("false").select("a", F.col("a").alias("pivot"))
    for _ in range(max_rounds):
        if not open_.limit(1).count():
            break
        waits = both.join(open_, "a", "left_semi").join(open_.select(F.col("a").alias("b")), "b", "left_semi").select("a").distinct()
        new = scratch.save(open_.join(waits, "a", "left_anti").select("a", F.col("a").alias("pivot")))
        hit = both.join(new.select(F.col("a").alias("b")), "b", "left_semi").join(open_, "a", "left_semi").select("a").distinct()
        open_ = scratch.save(open_.join(new, "a", "left_anti").join(hit, "a", "left_anti"))
        done = scratch.save(done.unionByName(new))
    near = both.join(done.select(F.col("a").alias("b")), "b", "left_semi").groupBy("a").agg(F.min_by("b", rank("b")).alias("pivot"))
    owner = done.unionByName(near.join(done, "a", "left_anti"))
    least = owner.groupBy("pivot").agg(F.least(F.min("a"), F.first("pivot")).alias("cluster_id"))
    return owner.join(least, "pivot").select(F.col("a").alias("record_id"), "cluster_id")


METHODS = {"scc": cluster_scc, "scc_rounds": cluster_scc_rounds, "first": cluster_first, "best": cluster_best, "pivot": cluster_pivot}


def cluster(edges: DataFrame, records: DataFrame, method: str = "scc") -> DataFrame:
    return METHODS[method](edges, records)


def partition_changed(old: DataFrame, new: DataFrame) -> bool:
    """Whether two assignments of the same records differ."""
    return bool(new.select("record_id", "cluster_id").exceptAll(old.select("record_id", "cluster_id")).limit(1).count())


def affected_components(edges: DataFrame, new_edges: DataFrame) -> DataFrame:
    """``(record_id, component)`` of the components of likely edges that new answers touch: all that has to be clustered again."""
    comp = connected_components(edges.where("p > 0.5")).withColumnRenamed("cluster_id", "component")
    ends = new_edges.select(F.explode(F.array("left_id", "right_id")).alias("record_id")).distinct()
    touched = comp.join(ends, "record_id", "left_semi").select("component").distinct()
    return comp.join(touched, "component", "left_semi").select("record_id", "component")

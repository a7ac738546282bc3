"""Connected components of an edge table by alternating star contractions (JVM-side; tables of many edges are thinned task by task first)."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowdgraph.plans.materialize import Scratch


#: Edges over which each task first thins its own to a forest; edges that it thins at a time.
MANY, HELD = 2_000_000, 1_000_000


def forest_of(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges -> (members, least member of the component of each), the least members themselves left out."""
    ids, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    root = np.arange(len(ids))
    while len(a):
        x, y = root[a], root[b]
        open_ = x != y
        a, b, x, y = a[open_], b[open_], x[open_], y[open_]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while not np.array_equal(root, up := root[root]):
            root = up
    low = root != np.arange(len(ids))
    return ids[low], ids[root[low]]


def _thinned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``(u, v)`` of a task as stars with the same components."""
    held, size = [], 0
    for b in batches:
        held.append([c.to_numpy() for c in b.columns])
        size += b.num_rows
        if size > HELD:
            held = [forest_of(*(np.concatenate(x) for x in zip(*held, strict=True)))]
            size = len(held[0][0]) if len(held[0][0]) <= HELD // 2 else HELD  # a forest as large as that goes on as it is
            if size == HELD:
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in held[0]], names=["u", "v"])
                held, size = [], 0
    if held:
        yield pa.RecordBatch.from_arrays([pa.array(x) for x in forest_of(*(np.concatenate(x) for x in zip(*held, strict=True)))], names=["u", "v"])


def _mark(edges: DataFrame) -> tuple:
    """Order-free fingerprint of an edge set, to see when it stops changing."""
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())


def star_forest(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """``edges(left_id, right_id)`` -> ``(u, v)``: every non-minimal member ``u`` of a component with its least member ``v``.

    Each round points larger neighbours at the least one (both directions of an edge, then downward only),
    which keeps connectivity and at least halves the depth; the table of a round is written to the shared
    folder, so the plan never grows. Self loops and edges with a null end are ignored.
    """
    scratch = Scratch(edges.sparkSession, "components")
    now = scratch.save(
        edges.select(F.greatest("left_id", "right_id").alias("u"), F.least("left_id", "right_id").alias("v"))
        .where("left_id is not null and right_id is not null and left_id <> right_id")
        .distinct()
    )
    mark = _mark(now)
    if mark[0] > MANY:
        was, now = now, scratch.save(now.mapInArrow(_thinned, "u bigint, v bigint").distinct())
        scratch.drop(was)
        mark = _mark(now)
    for _ in range(max_rounds):
        if not mark[0]:
            break
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        wide = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        down = wide.groupBy("u").agg(F.min("v").alias("m"))
        small = (
            wide.join(down, "u")
            .select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e"))
            .select("e.u", "e.v")
            .where("u <> v")
            .distinct()
        )
        was, now = now, scratch.save(small)
        scratch.drop(was)
        last, mark = mark, _mark(now)
        if mark == last:
            break
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return now


def connected_components(edges: DataFrame, nodes: DataFrame | None = None) -> DataFrame:
    """``(record_id, cluster_id)`` with the least member id as ``cluster_id``.

    ``nodes(record_id)`` adds records without an edge, each its own cluster; without it only the ends of
    edges are returned.
    """
    forest = star_forest(edges).select(F.col("u").alias("record_id"), F.col("v").alias("root"))
    if nodes is None:
        ends = edges.select(F.explode(F.array("left_id", "right_id")).alias("record_id"))
        nodes = ends.where("record_id is not null").distinct()
    joined = nodes.select("record_id").join(forest, "record_id", "left")
    return joined.select("record_id", F.coalesce("root", "record_id").alias("cluster_id"))

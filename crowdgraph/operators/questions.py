"""Which pairs may be asked: enumeration, seeds, tasks, pairs not asked yet."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from crowdgraph.functions import hashes
from crowdgraph.plans.materialize import Scratch

#: Pairs that may be listed one by one; larger sets go through blocking.
MOST_PAIRS = 50_000_000
#: Records on either side of one cell of a block whose pairs are hashed.
CELL = 6000


def all_pairs(records: DataFrame, limit: int = MOST_PAIRS) -> DataFrame:
    """All unordered pairs ``(left_id, right_id)``, left < right; refuses sets with more than ``limit`` of them."""
    n = records.count()
    if n * (n - 1) // 2 > limit:
        raise ValueError(f"{n} records have too many pairs to list: block them first")
    a, b = records.select(F.col("record_id").alias("left_id")), records.select(F.col("record_id").alias("right_id"))
    return a.join(b, F.col("left_id") < F.col("right_id"))


def pick_key(seed: str = "pick") -> F.Column:
    """Hash order of pairs that other engines can reproduce."""
    return F.md5(F.concat_ws("|", F.col("left_id").cast("string"), F.col("right_id").cast("string"), F.lit(seed)))


def first_by_hash(pairs: DataFrame, k: int, seed: str = "pick") -> DataFrame:
    """The first ``k`` pairs in hash order: a uniform draw without repeats."""
    return pairs.orderBy(pick_key(seed), "left_id", "right_id").limit(k)


def cells(own: DataFrame, most: int) -> DataFrame:
    """``own(record_id, block)`` -> ``(block, i, j, record_id, side)`` dealt and sorted by cell: cell (i, j) holds part i of its block as side 0 and part j > i as side 1.

    No cell holds more than about ``most`` records on a side; cell (i, i) has side 0 alone. Records without a block are in no pair.
    """
    own = own.select("record_id", "block").where("record_id is not null and block is not null").distinct()
    size = own.groupBy("block").agg(F.ceil(F.count(F.lit(1)) / most).cast("int").alias("n"))
    units = size.agg(F.coalesce(F.sum(F.expr("cast(n as bigint) * (n + 1) div 2")), F.lit(0))).first()[0]
    k = own.join(size, "block").withColumn("own", F.pmod(F.xxhash64("record_id"), "n").cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("n") - 1)))
    side = (F.col("own") > F.col("other")).cast("int")
    laid = k.select("block", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "record_id", side.alias("side"))
    tasks = max(8, min(4 * units, 1000))  # a count of its own, so that cells stay apart
    return laid.repartition(tasks, "block", "i", "j").sortWithinPartitions("block", "i", "j", "side", "record_id")


def each_cell(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(sorted ids of side 0, those of side 1 or, in a cell of one part, the same again) of each cell of ``cells``."""
    return map(_two_sides, cell_tables(batches))


def cell_tables(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """The rows of each cell."""
    names, rest = ("block", "i", "j"), None
    for batch in batches:
        t = pa.Table.from_batches([batch]) if rest is None else pa.concat_tables([rest, pa.Table.from_batches([batch])])
        keys = [t.column(c).combine_chunks() for c in names]
        edge = np.zeros(max(0, len(t) - 1), bool)
        for x in keys:
            edge |= pyarrow.compute.not_equal(x[1:], x[:-1]).to_numpy(zero_copy_only=False)
        bounds = [0, *(np.nonzero(edge)[0] + 1).tolist()]
        for a, b in zip(bounds, bounds[1:], strict=False):
            yield t.slice(a, b - a)
        rest = t.slice(bounds[-1])
    if rest is not None and len(rest):
        yield rest


def _two_sides(t: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    ids, side = t.column("record_id").to_numpy(), t.column("side").to_numpy()
    return (ids, ids) if t.column("i")[0] == t.column("j")[0] else (ids[side == 0], ids[side == 1])


def first_in_blocks(own: DataFrame, k: int, seed: str = "pick") -> DataFrame:
    """``first_by_hash`` over all pairs of records with one block of ``own(record_id, block)``, hashed where they are made: none is written but the first ``k`` of a task."""
    tail = seed.encode()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best = hashes.Least(k)
        for a, b in each_cell(batches):
            best.add(a, b, tail)
            if a is not b:
                best.add(b, a, tail)
        u, v = best.cut()
        yield pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64())], names=["left_id", "right_id"])

    few = cells(own, CELL).mapInArrow(run, "left_id bigint, right_id bigint").distinct()
    return first_by_hash(few, k, seed)


def first_of_all(records: DataFrame, k: int, seed: str = "pick") -> DataFrame:
    """``first_in_blocks`` with all records as one block."""
    return first_in_blocks(records.select("record_id", F.lit("all").alias("block")), k, seed)


def first_unasked(records: DataFrame, edges: DataFrame, k: int, seed: str = "pick") -> DataFrame:
    """The first ``k`` pairs in hash order without an answered edge: they are among the first k + edges of all."""
    asked = edges.select("left_id", "right_id").distinct()
    return first_by_hash(unasked_pairs(first_of_all(records, k + asked.count(), seed), asked), k, seed)


def seed_pairs(records: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """``k`` distinct pairs, uniform, without listing the pairs: pair numbers are drawn and decoded.

    Numbers come from a hash of a counter; one and a half times as many as asked are drawn so that repeats can
    go, and drawing goes on while they run short.
    """
    spark = records.sparkSession
    n = records.count()
    total = n * (n - 1) // 2
    k = min(k, total)
    if 2 * k >= total:
        return first_of_all(records, k, str(seed))
    order = ranked(records.select("record_id"), ["record_id"], "at")
    draws = int(1.5 * k) + 50
    while True:
        d = spark.range(draws).select("id", F.pmod(F.xxhash64(F.lit(seed), "id"), F.lit(total)).alias("x")).groupBy("x").agg(F.min("id").alias("id"))
        if d.count() >= k:
            break
        draws *= 2
    d = decode(d.orderBy("id").limit(k))
    a = order.select(F.col("record_id").alias("left_id"), F.col("at").alias("i"))
    b = order.select(F.col("record_id").alias("right_id"), F.col("at").alias("j"))
    return d.join(a, "i").join(b, "j").select("left_id", "right_id")


def decode(numbered: DataFrame) -> DataFrame:
    """Pair number ``x`` -> places ``i < j`` with x = j (j - 1) / 2 + i."""
    j = F.floor((1 + F.sqrt(1 + 8 * F.col("x").cast("double"))) / 2).cast("bigint")
    below = lambda c: F.expr(f"({c} * ({c} - 1)) div 2")
    d = numbered.withColumn("j", j)
    d = d.withColumn("j", F.when(below("j") > F.col("x"), F.col("j") - 1).when(F.expr("((j + 1) * j) div 2") <= F.col("x"), F.col("j") + 1).otherwise(F.col("j")))
    return d.withColumn("i", (F.col("x") - below("j")).cast("bigint"))


def ranked(rows: DataFrame, by: list[str], name: str) -> DataFrame:
    """``rows`` numbered from 0 in the order ``by``: ranges of them are counted first, then each is numbered on its own."""
    scratch = Scratch(rows.sparkSession, "ranked")
    parts = scratch.save(rows.repartitionByRange(*by).withColumn("_part", F.spark_partition_id()))
    counts = parts.groupBy("_part").agg(F.count(F.lit(1)).alias("_n"))  # one row a partition
    offset = counts.withColumn("_from", F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    own = parts.withColumn("_k", F.row_number().over(Window.partitionBy("_part").orderBy(*by)) - 1)
    return own.join(F.broadcast(offset), "_part").select(*rows.columns, (F.col("_from") + F.col("_k")).alias(name))


def publish(pairs: DataFrame, workers: int) -> DataFrame:
    """One row for each pair and worker slot, slots from 0."""
    return pairs.select("left_id", "right_id", F.explode(F.sequence(F.lit(0), F.lit(workers - 1))).alias("slot"))


def unasked_pairs(pairs: DataFrame, edges: DataFrame) -> DataFrame:
    """Pairs of the universe ``pairs`` without an answered edge."""
    return pairs.join(edges.select("left_id", "right_id"), ["left_id", "right_id"], "left_anti")


def canonical(df: DataFrame, a: str, b: str) -> DataFrame:
    """Two id columns as an unordered pair; rows that pair a record with itself, or with nothing, go."""
    return df.select(F.least(a, b).alias("left_id"), F.greatest(a, b).alias("right_id")).where(f"{a} is not null and {b} is not null and {a} <> {b}")

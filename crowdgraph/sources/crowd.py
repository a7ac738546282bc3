"""Answers of workers: a deterministic simulated crowd, colluding workers, and recorded votes."""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from crowdgraph.functions import hashes, packed
from crowdgraph.operators import questions

#: Records on either side of a cell of a block whose pairs a task answers.
CELL = 750


def chance(*parts: Column) -> Column:
    """A number in 0..9999 from the hash of its parts; the same in any engine with MD5."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *[p.cast("string") for p in parts])), 1, 8), 16, 10).cast("bigint") % 10000


def with_truth(tasks: DataFrame, records: DataFrame) -> DataFrame:
    """Whether both records of a pair are one entity; a record without truth matches nothing."""
    t = records.select("record_id", "truth")
    a = t.select(F.col("record_id").alias("left_id"), F.col("truth").alias("lt"))
    b = t.select(F.col("record_id").alias("right_id"), F.col("truth").alias("rt"))
    return tasks.join(a, "left_id").join(b, "right_id").withColumn("same", F.coalesce(F.col("lt") == F.col("rt"), F.lit(False))).drop("lt", "rt")


def simulate_votes(tasks: DataFrame, records: DataFrame, error: float | Column = 0.0567, seed: str = "s42", spam_share: float = 0.0) -> DataFrame:
    """``tasks(left_id, right_id, slot)`` -> votes. An honest worker is wrong by a hash of pair, worker and seed.

    ``error`` is a rate or a column (per worker or pair, 0..1). With ``spam_share`` that share of workers
    colludes: they all give the answer that the hash of the pair alone decides, wrong at a rate of one half.
    """
    t = with_truth(tasks, records).withColumn("worker_id", F.col("slot").cast("bigint"))
    rate = F.round((F.lit(error) if isinstance(error, (int, float)) else error) * 10000).cast("bigint")
    wrong = chance(F.col("left_id"), F.col("right_id"), F.col("worker_id"), F.lit(seed)) < rate
    if spam_share:
        spam = chance(F.col("worker_id"), F.lit("spam"), F.lit(seed)) < int(round(spam_share * 10000))
        wrong = F.when(spam, chance(F.col("left_id"), F.col("right_id"), F.lit("together"), F.lit(seed)) < 5000).otherwise(wrong)
    at = F.lit("2020-01-01 00:00:00").cast("timestamp_ntz")
    return t.select("left_id", "right_id", "worker_id", (F.col("same") != wrong).alias("is_match"), at.alias("answered_at"))


def _wrong(left: np.ndarray, right: np.ndarray, levels: list[tuple[int, float]], seed: str, spam_share: float = 0.0) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(left ids, right ids, wrong votes for each of ``levels(workers, error)``) of the pairs of two sorted lists, a rectangle at a time; each vote is hashed once. Only pairs left < right are all there and count."""
    share, most = int(round(spam_share * 10000)), max(w for w, _ in levels)
    spam = [int(hashlib.md5(f"{w}|spam|{seed}".encode()).hexdigest()[:8], 16) % 10000 < share for w in range(most)]
    honest = [w for w in range(most) if not spam[w]]
    tails = [f"{w}|{seed}".encode() for w in honest] + ([f"together|{seed}".encode()] if any(spam) else [])
    rates = [(w, math.floor(e * 10000 + 0.5)) for w, e in levels]
    for tile in zip(*[hashes.Blocks(left, right, t) for t in tails], strict=True):
        u, v = tile[0][:2]
        wrong = np.zeros((len(levels), len(u)), np.uint8 if most < 256 else np.int64)
        for k, (_, _, words) in enumerate(tile):
            x = hashes.md5_first(words, len(u)).byteswap() % np.uint32(10000)
            for at, (workers, rate) in enumerate(rates):
                if k == len(honest):
                    wrong[at] += sum(spam[:workers]) * (x < 5000).astype(wrong.dtype)
                elif honest[k] < workers:
                    wrong[at] += x < rate
        yield u, v, wrong


def answer_blocks(own: DataFrame, records: DataFrame, workers: int, errors: tuple[float, ...] = (0.0567,), seed: str = "s42", spam_share: float = 0.0) -> DataFrame:
    """All pairs of one block of ``own(record_id, block)`` -> ``(left_id, right_id, yes_0, yes_1, ..., total)``, one count for each error rate.

    What ``simulate_votes`` and ``count_votes`` give for these pairs, without a row for each vote: votes are hashed and
    counted where their pairs are made. ``records`` has an id once.
    """
    levels = [(workers, e) for e in errors]
    names = ["left_id", "right_id", *[f"wrong_{k}" for k in range(len(errors))]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for a, b in questions.each_cell(batches):
            for left, right in ((a, b),) if a is b else ((a, b), (b, a)):
                for u, v, wrong in _wrong(left, right, levels, seed, spam_share):
                    go = u < v
                    yield pa.RecordBatch.from_arrays([pa.array(c[go]) for c in (u, v, *wrong.astype(np.int64))], names=names)

    found = questions.cells(own, CELL).mapInArrow(run, ", ".join(f"{c} bigint" for c in names))
    yes = [F.when(F.col("same"), workers - F.col(f"wrong_{k}")).otherwise(F.col(f"wrong_{k}")).alias(f"yes_{k}") for k in range(len(errors))]
    return with_truth(found, records).select("left_id", "right_id", *yes, F.lit(workers).cast("bigint").alias("total"))


def answer_pairs(left: np.ndarray, right: np.ndarray, same: np.ndarray, workers: int, error: float = 0.0567, seed: str = "s42") -> np.ndarray:
    """Yes votes on listed pairs of ids, ``same`` where both are one entity: what ``simulate_votes`` and ``count_votes`` give for them."""
    rate = math.floor(error * 10000 + 0.5)
    wrong = np.zeros(len(left), np.int64)
    for w in range(workers):
        wrong += hashes.heads(left, right, f"{w}|{seed}".encode())[0] % np.uint32(10000) < rate
    return np.where(same, workers - wrong, wrong)


def answer_tile(left: np.ndarray, right: np.ndarray, same: np.ndarray, levels: list[tuple[int, float]], seed: str = "s42", spam_share: float = 0.0) -> list[np.ndarray]:
    """Yes votes on the pairs of two sorted lists of ids, one before the other or both the same, for each of ``levels(workers, error)``; ``same`` where both are one entity."""
    if max(w for w, _ in levels) > 255:
        raise ValueError("a pair has over 255 workers")
    out = [np.zeros(same.shape, np.uint8) for _ in levels]
    for u, v, wrong in _wrong(left, right, levels, seed, spam_share):
        cols = int(np.count_nonzero(u == u[0]))
        at = np.ix_(np.searchsorted(left, u[::cols]), np.searchsorted(right, v[:cols]))
        for m, w in zip(out, wrong, strict=True):
            m[at] = w.reshape(-1, cols)
    yes = [np.where(same, np.uint8(w) - m, m) for m, (w, _) in zip(out, levels, strict=True)]
    return [np.triu(m, 1) + np.triu(m, 1).T for m in yes] if left is right else yes


def answer_block(ids: np.ndarray, truth: np.ndarray, levels: list[tuple[int, float]], seed: str = "s42", spam_share: float = 0.0, part: int = packed.PART) -> list[packed.Packed]:
    """Yes votes on all pairs of the sorted ``ids`` for each of ``levels(workers, error)``. Equal ``truth`` is one entity."""
    out = [packed.Packed(len(ids), w, part) for w, _ in levels]
    cut = [slice(x, x + part) for x in range(0, len(ids), part)]
    for i, a in enumerate(cut):
        for j, b in enumerate(cut[i:], i):
            left = ids[a]
            for m, yes in zip(out, answer_tile(left, left if i == j else ids[b], truth[a][:, None] == truth[b], levels, seed, spam_share), strict=True):
                m.add(i, j, packed.pack(yes, m.most))
    return out


def numbered(truth: Sequence) -> np.ndarray:
    """Entities as numbers; a record without truth has its own."""
    out = pd.factorize(pd.Series(truth, dtype="object"))[0]
    return np.where(out < 0, len(out) + np.arange(len(out)), out)


def answer_cells(rows: DataFrame, n: int, levels: list[tuple[int, float]], seed: str = "s42", spam_share: float = 0.0, part: int = packed.PART) -> DataFrame:
    """``rows(record_id, truth)``, the ``n`` records of one block -> packed tiles ``(i, j, ids, m_0, m_1, ...)`` of ``answer_block``, made by many tasks; ``ids``, of the part, in diagonal tiles only."""
    parts = -(-n // part)
    place = F.row_number().over(Window.partitionBy("block").orderBy("record_id")) - 1
    k = rows.select("record_id", "truth", F.lit(0).alias("block")).withColumn("own", F.floor(place / part).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
    laid = k.select("block", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "record_id", "truth", (F.col("own") > F.col("other")).cast("int").alias("side"))
    tasks = max(8, min(2 * parts * (parts + 1), 1000))  # a count of its own, so that cells stay apart

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in questions.cell_tables(batches):
            ids, side, truth = t.column("record_id").to_numpy(), t.column("side").to_numpy(), numbered(t.column("truth").to_pylist())
            i, j = t.column("i")[0].as_py(), t.column("j")[0].as_py()
            left, lt = ids[side == 0], truth[side == 0]
            right, rt = (left, lt) if i == j else (ids[side == 1], truth[side == 1])
            yes = answer_tile(left, right, lt[:, None] == rt, levels, seed, spam_share)
            row = [pa.array([i], pa.int32()), pa.array([j], pa.int32()), *[pa.array([x], pa.binary()) for x in (left.astype(np.int64).tobytes() if i == j else None, *[packed.pack(m, w).tobytes() for m, (w, _) in zip(yes, levels, strict=True)])]]
            yield pa.RecordBatch.from_arrays(row, names=["i", "j", "ids", *[f"m_{k}" for k in range(len(levels))]])

    dealt = laid.repartition(tasks, "i", "j").sortWithinPartitions("block", "i", "j", "side", "record_id")
    return dealt.mapInArrow(run, ", ".join(["i int", "j int", "ids binary", *[f"m_{k} binary" for k in range(len(levels))]]))


def pair_of_events(events: DataFrame, n_records: int = 15) -> DataFrame:
    """Recorded answers: the k of an event names a pair of ``n_records`` records, the user is the worker.

    The answer is the truth (both ids in the same third), wrong by a hash of the event at the usual rate.
    """
    k = F.get_json_object("props", "$.k").cast("bigint")
    hi = F.floor((1 + F.sqrt(1 + 8 * k)) / 2).cast("bigint")
    e = events.select("event_id", "user_id", "ts", k.alias("k"), hi.alias("right_id")).withColumn("left_id", F.col("k") - (F.col("right_id") * (F.col("right_id") - 1) / 2).cast("bigint"))
    wrong = chance(F.col("event_id"), F.lit("s42")) < 567
    same = F.col("left_id") % 3 == F.col("right_id") % 3
    return e.where(F.col("right_id") < n_records).select("left_id", "right_id", F.col("user_id").alias("worker_id"), (same != wrong).alias("is_match"), F.col("ts").cast("timestamp_ntz").alias("answered_at"))


def read_votes(df: DataFrame, mapping: dict[str, str]) -> DataFrame:
    """Votes from a table or stream with columns named otherwise; ``mapping``: our name -> theirs."""
    names = ("left_id", "right_id", "worker_id", "is_match", "answered_at")
    a, b = mapping.get("left_id", "left_id"), mapping.get("right_id", "right_id")
    own = {"left_id": F.least(a, b), "right_id": F.greatest(a, b)}
    return df.select(*[own.get(n, F.col(mapping.get(n, n))).alias(n) for n in names])

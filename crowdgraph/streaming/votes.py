"""Votes as a stream: late and repeated votes, running tallies, questions that close, and the loop per micro-batch."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from crowdgraph.operators import graph
from crowdgraph.plans.materialize import shared_dir

VOTES = "left_id bigint, right_id bigint, worker_id bigint, is_match boolean, answered_at timestamp"


def read_votes(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    return spark.readStream.schema(VOTES).option("maxFilesPerTrigger", files).parquet(path)


def once_each(votes: DataFrame, delay: str = "1 hour") -> DataFrame:
    """One vote per worker and pair within the watermark; votes later than ``delay`` are left to the batch tally."""
    return votes.withWatermark("answered_at", delay).dropDuplicatesWithinWatermark(["left_id", "right_id", "worker_id"])


def running_edges(votes: DataFrame) -> DataFrame:
    """Edges after each micro-batch (update or complete mode)."""
    return graph.with_probability(graph.count_votes(votes))


def windowed_rate(votes: DataFrame, width: str = "1 hour", delay: str = "1 hour") -> DataFrame:
    w = votes.withWatermark("answered_at", delay).groupBy(F.window("answered_at", width).alias("w"))
    return w.agg(F.count(F.lit(1)).alias("votes"), F.avg(F.col("is_match").cast("int")).alias("yes_rate")).select(F.col("w.start").alias("start"), "votes", "yes_rate")


def with_tasks(votes: DataFrame, tasks: DataFrame) -> DataFrame:
    """Only answers to questions that were published (stream with a table)."""
    return votes.join(tasks.select("left_id", "right_id").distinct(), ["left_id", "right_id"])


def answered_in_time(published: DataFrame, votes: DataFrame, within: str = "1 hour", delay: str = "2 hours") -> DataFrame:
    """Published questions with the votes that came within an interval (stream with stream). ``published(left_id, right_id, published_at)``."""
    p = published.withWatermark("published_at", delay).select(F.col("left_id").alias("l"), F.col("right_id").alias("r"), "published_at")
    v = votes.withWatermark("answered_at", delay)
    near = F.expr(f"l = left_id AND r = right_id AND answered_at BETWEEN published_at AND published_at + INTERVAL {within}")
    return v.join(p, near).drop("l", "r")


class CloseQuestion(StatefulProcessor):
    """A pair closes with ``votes_needed`` votes or after ``timeout_ms`` of event time without; either way it gives one row."""

    votes_needed, timeout_ms = 5, 3_600_000

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.count = handle.getValueState("count", "yes bigint, total bigint")

    def handleInputRows(self, key: tuple, rows: Iterator[pd.DataFrame], timerValues: object) -> Iterator[pd.DataFrame]:
        yes, total = self.count.get() if self.count.exists() else (0, 0)
        fresh = total == 0
        for pdf in rows:
            yes, total = yes + int(pdf.is_match.sum()), total + len(pdf)
        if total >= self.votes_needed:
            self.count.clear()
            for t in list(self.handle.listTimers()):
                self.handle.deleteTimer(t)
            yield pd.DataFrame([(key[0], key[1], yes, total, "full")], columns=["left_id", "right_id", "yes", "total", "why"])
        else:
            self.count.update((yes, total))
            if fresh:
                self.handle.registerTimer(max(0, timerValues.getCurrentWatermarkInMs()) + self.timeout_ms)

    def handleExpiredTimer(self, key: tuple, timerValues: object, expiredTimerInfo: object) -> Iterator[pd.DataFrame]:
        if self.count.exists():
            yes, total = self.count.get()
            self.count.clear()
            yield pd.DataFrame([(key[0], key[1], yes, total, "timeout")], columns=["left_id", "right_id", "yes", "total", "why"])

    def close(self) -> None:
        return None


def closing(votes: DataFrame, needed: int = 5, timeout_ms: int = 3_600_000, delay: str = "1 hour") -> DataFrame:
    """Questions as they close. Needs the RocksDB state store."""
    processor = type("Close", (CloseQuestion,), {"votes_needed": needed, "timeout_ms": timeout_ms})()
    grouped = votes.withWatermark("answered_at", delay).groupBy("left_id", "right_id")
    return grouped.transformWithStateInPandas(processor, "left_id bigint, right_id bigint, yes bigint, total bigint, why string", "Append", "EventTime")


def rounds(votes: DataFrame, step: Callable[[DataFrame, int], None], checkpoint: str | None = None) -> StreamingQuery:
    """Call ``step(votes of the micro-batch, its id)`` for each batch until the source has no more; steps must be safe to repeat by id."""
    at = checkpoint or f"{shared_dir(votes.sparkSession)}/stream-{id(step)}"
    return votes.writeStream.foreachBatch(step).option("checkpointLocation", at).trigger(availableNow=True).start()


class IncrementalEdges:
    """Step for ``rounds``: adds each batch to the edges under ``root``, one folder per batch id, so a repeated batch replaces itself."""

    def __init__(self, spark: SparkSession, root: str) -> None:
        self.spark, self.root, self.last = spark, root, -1

    def __call__(self, batch: DataFrame, k: int) -> None:
        if self.last >= 0 and self.last < k:
            edges = graph.update_graph(self.spark.read.parquet(f"{self.root}/{self.last}"), batch)
        else:
            edges = graph.tally_votes(batch)
        edges.write.mode("overwrite").parquet(f"{self.root}/{k}")
        self.last = k

    def edges(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.root}/{self.last}")

"""A simulated marketplace as a Python data source: answers arrive in offsets of a fixed number of pairs."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

SCHEMA = "left_id bigint, right_id bigint, worker_id bigint, is_match boolean"


def answers(first: int, last: int, workers: int, error: float, seed: str) -> Iterator[tuple]:
    """Votes on pairs number ``first`` to ``last`` - 1 of records whose entity is their id divided by three."""
    for k in range(first, last):
        hi = int(((8 * k + 1) ** 0.5 + 1) / 2)
        hi += (hi * (hi + 1) // 2 <= k) - (hi * (hi - 1) // 2 > k)
        lo = k - hi * (hi - 1) // 2
        for w in range(workers):
            wrong = int(hashlib.md5(f"{lo}|{hi}|{w}|{seed}".encode()).hexdigest()[:8], 16) % 10000 < round(error * 10000)
            yield lo, hi, w, (lo // 3 == hi // 3) != wrong


class MarketSource(DataSource):
    """Options: pairs, workers, error, seed, step (pairs an offset), parts (of a batch read)."""

    @classmethod
    def name(cls) -> str:
        return "crowd_market"

    def schema(self) -> str:
        return SCHEMA

    def _of(self) -> tuple[int, int, float, str]:
        o = self.options
        return int(o.get("pairs", 100)), int(o.get("workers", 5)), float(o.get("error", 0.0567)), o.get("seed", "s42")

    def reader(self, schema: object) -> DataSourceReader:
        return _Batch(self._of(), int(self.options.get("parts", 4)))

    def simpleStreamReader(self, schema: object) -> SimpleDataSourceStreamReader:
        return _Stream(self._of(), int(self.options.get("step", 25)))


class _Batch(DataSourceReader):
    def __init__(self, of: tuple, parts: int) -> None:
        self.of, self.parts = of, parts

    def partitions(self) -> list[InputPartition]:
        return [InputPartition((self.of[0] * i // self.parts, self.of[0] * (i + 1) // self.parts)) for i in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        yield from answers(*partition.value, *self.of[1:])


class _Stream(SimpleDataSourceStreamReader):
    def __init__(self, of: tuple, step: int) -> None:
        self.of, self.step = of, step

    def initialOffset(self) -> dict:
        return {"pair": 0}

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        end = min(self.of[0], start["pair"] + self.step)
        return iter([*answers(start["pair"], end, *self.of[1:])]), {"pair": end}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return answers(start["pair"], end["pair"], *self.of[1:])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(MarketSource)

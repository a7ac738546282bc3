"""Cut lineage through tables in shared storage, so a lost executor costs one re-read, never a re-run."""

from __future__ import annotations

import gc
import tempfile
import threading
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors share: ``spark.checkpoint.dir`` of the session.

    Where it is unset a local session (tests) gets a temporary folder of its own, kept for the session;
    any other session must set it, because executors do not see each other's disks.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="crowdgraph-")
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


#: Whether Spark deletes the shuffle files of a statement when it ends.
TIDY = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


class Scratch:
    """Parquet tables in the shared folder under one random prefix; ``drop`` removes those no longer read. ``tidy``: the shuffle files of a write go with its end."""

    def __init__(self, spark: SparkSession, label: str, tidy: bool = False) -> None:
        self.tidy = tidy
        self.spark, self.root, self.n = spark, f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}", 0
        self.paths: dict[int, str] = {}

    def save(self, df: DataFrame) -> DataFrame:
        """Write ``df`` once and return the table as read back: a plan without the past of ``df``."""
        self.n += 1
        path = f"{self.root}/{self.n}"
        was = self.spark.conf.get(TIDY, "false")
        try:
            if self.tidy:
                self.spark.conf.set(TIDY, "true")
            df.write.option("compression", "zstd").parquet(path)
        finally:
            if self.tidy:
                self.spark.conf.set(TIDY, was)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.paths[id(out)] = path
        self._keep = [*getattr(self, "_keep", []), out]
        return out

    def drop(self, df: DataFrame) -> None:
        """Delete a table of ``save`` that nothing will read again."""
        path = self.paths.pop(id(df), None)
        if path:
            jvm = self.spark.sparkContext._jvm
            at = jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)

    def drop_all(self) -> None:
        """Delete all tables of ``save`` that are left."""
        for df in list(getattr(self, "_keep", [])):
            self.drop(df)

    def release(self) -> None:
        """Let the driver forget plans that are done, so that their shuffle files go from the executors' disks."""
        gc.collect()
        self.spark.sparkContext._jvm.System.gc()


#: Rows that go to a Python worker at once, and who may change them.
ROWS, _ROWS_LOCK = "spark.sql.execution.arrow.maxRecordsPerBatch", threading.Lock()


@contextmanager
def few_at_once(spark: SparkSession, rows: int = 8) -> Iterator[None]:
    """Statements run inside hand ``rows`` rows at a time to Python, for rows of a megabyte."""
    with _ROWS_LOCK:
        was = spark.conf.get(ROWS)
        spark.conf.set(ROWS, str(rows))
        try:
            yield
        finally:
            spark.conf.set(ROWS, was)


def row_count_within(df: DataFrame, limit: int) -> bool:
    """Whether ``df`` has at most ``limit`` rows, reading no more than it must."""
    return df.select(F.lit(1)).limit(limit + 1).count() <= limit

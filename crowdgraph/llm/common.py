"""What the corpus operators share."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes that separate words in the contracts on white space; bytes.split() splits at the same six.
WHITE = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def as_bytes(col: str = "text") -> Column:
    """UTF-8 bytes of a text column, null as empty: what Arrow hands to a kernel without decoding."""
    return F.coalesce(F.col(col).cast("binary"), F.lit(b""))


def map_rows(df: DataFrame, one: Callable[..., tuple], schema: str, start: Callable[[], object] | None = None, rows: int = 2000) -> DataFrame:
    """Arrow map that calls ``one(*row)`` for each row of ``df`` and yields a row of ``schema`` for each.

    ``start`` builds per-task state, handed to ``one`` as its first argument. Input is taken in slices of
    ``rows``, so a task holds one Arrow batch and one slice of results.
    """
    from pyspark.sql.types import StructType

    fields = StructType.fromDDL(schema)
    from pyspark.sql.pandas.types import to_arrow_schema

    arrow = to_arrow_schema(fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        head = (start(),) if start else ()
        for batch in batches:
            for at in range(0, batch.num_rows, rows):
                part = batch.slice(at, rows)
                out = [one(*head, *row) for row in zip(*(c.to_pylist() for c in part.columns), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], f.type) for i, f in enumerate(arrow)], schema=arrow)

    return df.mapInArrow(run, fields)

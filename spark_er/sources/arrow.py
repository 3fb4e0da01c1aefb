"""Arrow batches in bounded memory."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import SparkSession

BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


def values(column: pa.Array) -> Iterator:
    """Values one at a time: a batch of long texts is never held a second time as Python objects."""
    for v in column:
        yield v.as_py()


def slices(batches: Iterator[pa.RecordBatch], rows: int) -> Iterator[pa.RecordBatch]:
    """Batches cut to at most ``rows`` rows, so that what is made of one stays small."""
    for b in batches:
        for at in range(0, b.num_rows, rows):
            yield b.slice(at, rows)


def text_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Arrow batches for rows that hold whole texts.

    The usual 10,000 rows are tens of MB on the JVM's side too, outside its heap, for every running
    task and in both directions. A size that the user has chosen stays.
    """
    if spark.conf.get(BATCH) == "10000":
        spark.conf.set(BATCH, str(rows))

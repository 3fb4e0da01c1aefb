"""Tables in the folder that driver and executors share, and size-checked broadcasts."""

from __future__ import annotations

import atexit
import tempfile
import threading
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type
from pyspark.sql.types import StructType

_SCOPE = threading.local()


def shared_dir(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``.

    Only where that is unset in a local session (a test) a temporary folder is made and registered; a cluster must
    name a folder that all its machines share.
    """
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        held = spark.sparkContext.getCheckpointDir()
        if held is None:
            if not spark.sparkContext.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            spark.sparkContext.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="spark-shared-"))
            held = spark.sparkContext.getCheckpointDir()
        path = held
    return path.rstrip("/")


def shared_path(spark: SparkSession, tag: str) -> str:
    """A new path in the shared folder; what is written there goes when the driver's Python ends."""
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"

    atexit.register(_delete, spark, path)
    return path


def _delete(spark: SparkSession, path: str) -> None:
    try:
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    except Exception:  # the session may already be gone
        pass


@contextmanager
def temporary_tables(spark: SparkSession) -> Iterator[None]:
    """Tables that this thread stages inside are deleted at the end, but for those staged with ``keep``."""
    outer = getattr(_SCOPE, "paths", None)
    _SCOPE.paths = []
    try:
        yield
    finally:
        for path in _SCOPE.paths:
            _delete(spark, path)
        _SCOPE.paths = outer


def staged(df: DataFrame, tag: str, *, keep: bool = False) -> DataFrame:
    """Write ``df`` as Parquet to the shared folder and read it back.

    Cuts the lineage, so later passes see one fixed set of rows and a lost
    executor costs no more than a re-read.
    """
    spark = df.sparkSession
    path = shared_path(spark, tag)
    if not keep and getattr(_SCOPE, "paths", None) is not None:
        _SCOPE.paths.append(path)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.staged_path = path
    return out


def discard(df: DataFrame) -> None:
    """Delete the table behind a result of ``staged`` that no later plan reads."""
    _delete(df.sparkSession, df.staged_path)


def small(df: DataFrame, rows: int) -> DataFrame:
    """``df`` with a broadcast hint if a count proves it has at most ``rows`` rows.

    Beyond that Spark plans an ordinary shuffle join, with the same result.
    """
    held = df.limit(rows + 1).count()
    return F.broadcast(df) if held <= rows else df


def local_table(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A few rows made by the driver, as a local relation: scanning it starts no job and no Python worker."""
    kinds = StructType.fromDDL(schema)
    columns = list(zip(*rows)) if rows else [()] * len(kinds)
    return spark.createDataFrame(pa.table([pa.array(c, to_arrow_type(f.dataType)) for c, f in zip(columns, kinds)], names=kinds.names), kinds)


def hot_keys(counted: DataFrame, on: str, rows: int, *, share: int = 1000) -> list:
    """Keys that hold more than 1 / share of ``rows`` rows: fewer than ``share``. ``counted`` has each key's number in ``n``.

    With less than 1000 * share rows no task is large, whatever it holds, and there are none.
    """
    return [] if rows < 1000 * share else [r[0] for r in counted.where(F.col("n") > rows // share).select(on).collect()]


def skew_join(left: DataFrame, right: DataFrame, on: str, hot: list) -> DataFrame:
    """Inner join on one column, where the ``hot`` keys hold a large share of ``left``; ``right`` has one row for each key.

    Right rows of hot keys are broadcast, so the left rows stay where they are. Only the other keys are shuffled.
    """
    if not hot:
        return left.join(right, on)
    is_hot = F.col(on).isin(hot)
    return left.where(is_hot).join(F.broadcast(right.where(is_hot)), on).unionByName(left.where(~is_hot).join(right.where(~is_hot), on))

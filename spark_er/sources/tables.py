"""Entity sources: files to DataFrames with an id, and sinks for match results."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


class SourceError(ValueError):
    """A source does not have what a workflow asks of it."""


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in TABLES:
        raise SourceError(f"unknown table {name!r}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_csv(spark: SparkSession, path: str, schema: StructType | str | None = None, **options) -> DataFrame:
    """CSV, compressed or not; without a schema one is inferred."""
    reader = spark.read.options(header=True, **options)
    return (reader.schema(schema) if schema else reader.option("inferSchema", True)).csv(path)


def write_csv(df: DataFrame, path: str, compression: str = "gzip") -> None:
    df.write.option("header", True).option("compression", compression).mode("overwrite").csv(path)


def preview(spark: SparkSession, path: str, rows: int = 20) -> tuple[list[str], list[tuple]]:
    """Column names and the first rows of a CSV file, to find usable attributes."""
    df = spark.read.option("header", True).csv(path).limit(rows)
    return df.columns, [tuple(r) for r in df.collect()]


@dataclass(frozen=True)
class AttributeMapping:
    """Attributes of two sources that correspond: name in the workflow -> (left column, right column)."""

    pairs: tuple[tuple[str, str, str], ...]

    def left(self, df: DataFrame) -> DataFrame:
        return df.select("src", "eid", "part_no", *(F.col(a).alias(n) for n, a, _ in self.pairs))

    def right(self, df: DataFrame) -> DataFrame:
        return df.select("src", "eid", "part_no", *(F.col(b).alias(n) for n, _, b in self.pairs))


def logical_partition(eid: Column, m: int, hashed: bool = False) -> Column:
    """Input partition number as a pure function of the id, so it is the same on every run."""
    return F.pmod(F.xxhash64(eid) if hashed else eid, F.lit(m)).cast("int")


def canonicalise(df: DataFrame, id_col: str, attrs: Sequence[str], *, src: str = "R", partitions: int = 4, check_ids: bool = False) -> DataFrame:
    """``src, eid, part_no`` and the used attributes only, so that scans prune the others."""
    missing = [c for c in (id_col, *attrs) if c not in df.columns]
    if missing:
        raise SourceError(f"no columns {missing} in {df.columns}")
    out = df.select(F.lit(src).alias("src"), F.col(id_col).cast("long").alias("eid"), *(F.col(a) for a in attrs))
    if check_ids and not out.groupBy("eid").count().where("count > 1").isEmpty():
        raise SourceError(f"{id_col} repeats ids")
    return out.withColumn("part_no", logical_partition(F.col("eid"), partitions))


def write_matches(matches: DataFrame, path: str, partition_by: Sequence[str] = ()) -> None:
    writer = matches.write.mode("overwrite")
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)


def inspect_matches(matches: DataFrame, left: DataFrame, right: DataFrame, id_col: str = "eid") -> DataFrame:
    """Match pairs with the attributes of both sides next to each other."""
    a = left.select(F.col(id_col).alias("left_id"), *(F.col(c).alias(f"left_{c}") for c in left.columns if c != id_col))
    b = right.select(F.col(id_col).alias("right_id"), *(F.col(c).alias(f"right_{c}") for c in right.columns if c != id_col))
    return matches.join(a, "left_id").join(b, "right_id")

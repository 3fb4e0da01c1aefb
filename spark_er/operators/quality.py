"""Quality of a match result and of a blocking."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PAIR = ["left_id", "right_id"]


def measures(beta: float = 1.0) -> list[Column]:
    """Precision, recall and F-measure of columns tp, fp and fn."""
    tp, fp, fn, b2 = F.col("tp").cast("double"), F.col("fp"), F.col("fn"), beta * beta
    return [F.try_divide(tp, tp + fp).alias("precision"), F.try_divide(tp, tp + fn).alias("recall"), F.try_divide((1 + b2) * tp, (1 + b2) * tp + b2 * fn + fp).alias("f_measure")]


def match_quality(result: DataFrame, reference: DataFrame, *, beta: float = 1.0) -> DataFrame:
    """``tp, fp, fn, precision, recall, f_measure`` in one row; a measure without denominator is null."""
    a = result.select(*PAIR).distinct().withColumn("found", F.lit(1))
    b = reference.select(*PAIR).distinct().withColumn("true", F.lit(1))
    both = a.join(b, PAIR, "full")
    f, t = F.col("found").isNotNull(), F.col("true").isNotNull()
    counts = both.agg(F.count_if(f & t).alias("tp"), F.count_if(f & ~t).alias("fp"), F.count_if(~f & t).alias("fn"))
    return counts.select("tp", "fp", "fn", *measures(beta))


def compare_runs(results: Sequence[tuple[str, DataFrame]], reference: DataFrame) -> DataFrame:
    """``run`` and the quality of each result: one aggregation over all runs.

    ``reference`` is read once for each run, so give a written table.
    """
    ref = reference.select(*PAIR).distinct()
    every = None
    for name, result in results:
        found = result.select(*PAIR).distinct().select(F.lit(name).alias("run"), *PAIR, F.lit(1).alias("found"), F.lit(0).alias("true"))
        both = found.unionByName(ref.select(F.lit(name).alias("run"), *PAIR, F.lit(0).alias("found"), F.lit(1).alias("true")))
        every = both if every is None else every.unionByName(both)
    pairs = every.groupBy("run", *PAIR).agg(F.max("found").alias("found"), F.max("true").alias("true"))
    f, t = F.col("found") == 1, F.col("true") == 1
    counts = pairs.groupBy("run").agg(F.count_if(f & t).alias("tp"), F.count_if(f & ~t).alias("fp"), F.count_if(~f & t).alias("fn"))
    return counts.select("run", "tp", "fp", "fn", *measures(1.0))


def blocking_quality(candidates: DataFrame, reference: DataFrame, n_left: int, n_right: int | None = None) -> DataFrame:
    """``candidates, all_pairs, found, reduction, completeness, pair_quality``."""
    every = n_left * (n_left - 1) // 2 if n_right is None else n_left * n_right
    cand = candidates.select(*PAIR).distinct()
    ref = reference.select(*PAIR).distinct()
    counts = cand.agg(F.count("*").alias("candidates")).crossJoin(ref.join(cand, PAIR, "left_semi").agg(F.count("*").alias("found"))).crossJoin(ref.agg(F.count("*").alias("ref")))
    return blocking_measures(counts, every)


def blocking_measures(counts: DataFrame, every: int) -> DataFrame:
    """Measures of a blocking from ``candidates, found, ref`` and the number of all pairs."""
    c, d = F.col("candidates"), F.col("found")
    return counts.select(
        c, F.lit(every).cast("long").alias("all_pairs"), d, F.try_divide(F.lit(float(every)) - c, F.lit(float(every))).alias("reduction"),
        F.try_divide(d.cast("double"), F.col("ref")).alias("completeness"), F.try_divide(d.cast("double"), c).alias("pair_quality"),
    )


def counted_quality(counts: DataFrame) -> DataFrame:
    """``match_quality`` from ``candidates, found, ref``, where the candidates are the result."""
    whole = counts.select(F.col("found").alias("tp"), (F.col("candidates") - F.col("found")).alias("fp"), (F.col("ref") - F.col("found")).alias("fn"))
    return whole.select("tp", "fp", "fn", *measures())

"""Pairs of classes with weights stand for all pairs of entities."""

from collections import Counter

from pyspark.sql import functions as F

from spark_er.operators import decision
from spark_er.sources.shared import shared_path
from spark_er.workloads import methods


def counted(rows, weight):
    out = Counter()
    for r in rows.collect():
        out[tuple(round(r[f"sim_{x.name}"] or 0.0, 9) for x in methods.DIRTY_FEATURES) + (r["label"],)] += r["weight"] if weight else 1
    return out


def test_classes_stand_for_all_pairs(spark, sf):
    """Copies of parts with other keys made pairs of their own: sixteen times as many for four copies."""
    d = shared_path(spark, "copies")
    part = spark.read.parquet(f"{sf}/part.parquet").where("p_partkey < 60")
    part.withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(3)))).withColumn("p_partkey", F.col("p_partkey") + F.col("i") * 420).drop("i").write.parquet(f"{d}/part.parquet")
    pairs, classes = methods.dirty_pairs(spark, d).cache(), methods.dirty_classes(spark, d).cache()
    assert pairs.count() == 16 * classes.count() > 0
    for fold in (0, 2):
        for mine, plain in zip(decision.weighted_split(classes, fold), decision.split_by_entity(pairs, 4, fold)):
            assert counted(mine, True) == counted(plain, False)

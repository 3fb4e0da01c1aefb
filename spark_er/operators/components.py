"""Connected components of match pairs, on edges alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spark_er.sources.shared import discard, hot_keys, skew_join, staged


def connected_components(pairs: DataFrame, *, max_rounds: int = 64, share: int = 1000) -> DataFrame:
    """``eid, component``: the least id reachable, for each id of ``left_id, right_id``.

    Star contraction: ids above u are tied to u's least neighbour, then u and its lesser neighbours to their
    least. An id that is in more than 1 / ``share`` of many edges, such as the least one of a giant component, is
    joined without a shuffle. Each round is two partial aggregations; rounds grow with the logarithm of the longest path. Edges are
    written once a round and the driver reads one checksum.
    """
    e = staged(pairs.select(F.greatest("left_id", "right_id").alias("a"), F.least("left_id", "right_id").alias("b")).where("a <> b").distinct(), "edges")
    before = (e.count(), None)
    for _ in range(max_rounds):
        both = e.union(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        degree = both.groupBy("a").agg(F.min("b").alias("m"), F.count("*").alias("n"))
        hot = hot_keys(degree, "a", 2 * before[0], share=share)  # an id has no more rows in the second join than edges
        large = skew_join(both, degree.select("a", F.least("a", "m").alias("m")), "a", hot).where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        tied = skew_join(large, low, "a", hot).select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("x"))
        old, e = e, staged(tied.select("x.a", "x.b").where("a <> b").distinct(), "edges")
        discard(old)
        now = tuple(e.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b"))).first())
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"no fixed point in {max_rounds} rounds")
    up = e.groupBy("a").agg(F.min("b").alias("b"))
    return up.select(F.col("a").alias("eid"), F.col("b").alias("component")).unionByName(up.select(F.col("b").alias("eid"), F.col("b").alias("component")).distinct())

"""Term weights and TF/IDF cosine.

The weight job counts documents for each term; the vectors fold weights into a normalised map for each entity
*before* blocking, so that pairs need no weights.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spark_er.functions.similarity import Metric, ngram_set
from spark_er.plans.registry import component
from spark_er.sources.shared import small, staged


def tokens(c: Column, tokenizer: str = "word", n: int = 3) -> Column:
    if tokenizer == "word":
        return F.filter(F.split(F.lower(F.coalesce(c.cast("string"), F.lit(""))), r"\s+"), lambda t: t != "")
    if tokenizer == "ngram":
        return ngram_set(F.coalesce(c.cast("string"), F.lit("")), n)
    raise ValueError(f"tokenizer is {tokenizer!r}")


@component("job", "term_weights")
def term_weights(ents: DataFrame, attr: str, *, tokenizer: str = "word", idf: str = "plain", n: int = 3) -> DataFrame:
    """``term, df, idf``: ln(N / df), or smooth ln((N + 1) / (df + 1))."""
    terms = ents.select(F.explode(F.array_distinct(tokens(F.col(attr), tokenizer, n))).alias("term")).groupBy("term").agg(F.count("*").alias("df"))
    total = ents.agg(F.count("*").alias("total"))
    top, bottom = (F.col("total"), F.col("df")) if idf == "plain" else (F.col("total") + 1, F.col("df") + 1)
    if idf not in ("plain", "smooth"):
        raise ValueError(f"idf is {idf!r}")
    return terms.crossJoin(F.broadcast(total)).select("term", "df", F.ln(top / bottom).alias("idf"))


def term_vectors(ents: DataFrame, attr: str, weights: DataFrame, *, tokenizer: str = "word", n: int = 3, broadcast_rows: int = 1_000_000) -> DataFrame:
    """``eid, vector``: normalised map term -> tf * idf; an entity without weighted terms has an empty one.

    Weights are written, and broadcast if they are few; else terms are shuffled to them.
    """
    weights = staged(weights.select("term", "idf"), "weights")
    # texts are dealt by id, so terms are counted where they are and not shuffled for it
    each = ents.select("eid", attr).repartition("eid").select("eid", F.explode(tokens(F.col(attr), tokenizer, n)).alias("term")).groupBy("eid", "term").agg(F.count("*").alias("tf"))
    weighted = each.join(small(weights, broadcast_rows), "term").withColumn("w", F.col("tf") * F.col("idf")).where("w > 0")
    grouped = weighted.groupBy("eid").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("term", "w")))).alias("raw"), F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    vectors = grouped.select("eid", F.transform_values("raw", lambda k, v: v / F.col("norm")).alias("vector"))
    return ents.select("eid").join(vectors, "eid", "left").withColumn("vector", F.coalesce("vector", F.create_map().cast("map<string,double>")))


def map_cosine(a: Column, b: Column) -> Column:
    """Dot product of two normalised maps, over the keys of the first."""
    return F.aggregate(F.map_keys(a), F.lit(0.0), lambda s, k: s + a[k] * F.coalesce(F.try_element_at(b, k), F.lit(0.0)))


@component("matcher", "tfidf")
def tfidf() -> Metric:
    """TF/IDF cosine of an attribute that holds the vectors of ``term_vectors``."""
    return Metric(lambda c: c, map_cosine)


def tfidf_join(vectors: DataFrame, *, pairs: DataFrame | None = None) -> DataFrame:
    """``left_id, right_id, cosine`` of all pairs with a common term, by an inverted join; ``pairs`` restricts them."""
    flat = vectors.select("eid", F.explode("vector").alias("term", "w"))
    a = flat.select("term", F.col("eid").alias("left_id"), F.col("w").alias("wa"))
    b = flat.select("term", F.col("eid").alias("right_id"), F.col("w").alias("wb"))
    if pairs is None:
        both = a.join(b, "term").where("left_id < right_id")
    else:  # terms are joined inside the pairs: a common word makes no pairs of its own
        both = pairs.select("left_id", "right_id").join(a, "left_id").join(b, ["right_id", "term"])
    return both.groupBy("left_id", "right_id").agg(F.sum(F.col("wa") * F.col("wb")).alias("cosine"))

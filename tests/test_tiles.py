"""Tile scores against brute force, and plans of the queries that use them."""

import itertools

import pytest
from pyspark.sql import functions as F

from spark_er.functions.similarity import Matcher, score
from spark_er.operators import blocking
from spark_er.operators.tiles import Grams, Vectors, tile_nearest, tile_scores
from spark_er.workloads import matchers, methods, operators  # noqa: F401


def values(df, name="sim"):
    return sorted((r["left_id"], r["right_id"], None if r[name] is None else round(r[name], 9)) for r in df.collect())


TEXTS = ["", "a", "ab", "abc", "abcd", "abd", "\U0001f600bc\U0001f600", "\U0001f600bc", "xyz xyz xyz", "xyz xy", "straße", "strasse"]


@pytest.mark.parametrize("sim", ["jaccard", "dice", "overlap", "cosine"])
@pytest.mark.parametrize("tile_rows", [1, 3, 1000])
def test_grams_equal_brute_force(spark, sim, tile_rows):
    rows = spark.createDataFrame([(i, "even" if i % 2 else None if i == 6 else "odd", TEXTS[i % len(TEXTS)]) for i in range(40)], "eid long, bkey string, text string")
    metric = Matcher("s", "text", "ngram", params={"n": 3, "sim": sim})
    pairs = blocking.standard_pairs(rows.withColumn("f_s", metric.build().prepare(F.col("text"))), F.col("bkey"), keep=["f_s"])
    want = values(score(pairs, [metric]), "sim_s")
    assert values(tile_scores(rows, Grams(3, sim), tile_rows=tile_rows)) == want
    assert values(tile_scores(rows, Grams(3, sim, above=0.4), tile_rows=tile_rows)) == [x for x in want if x[2] is not None and x[2] > 0.4]


@pytest.mark.parametrize("tile_rows", [1, 4, 1000])
def test_vectors_equal_brute_force(spark, tile_rows):
    made = [(i, "k" if i else None, {(i * j) % 11: (j + 1) / 3 for j in range(i % 4)}) for i in range(20)]
    rows = spark.createDataFrame([(i, k, list(v), list(v.values())) for i, k, v in made], "eid long, bkey string, elements array<long>, weights array<double>")
    want = sorted((a[0], b[0], round(sum(w * b[2].get(t, 0) for t, w in a[2].items()), 9)) for a, b in itertools.combinations(made[1:], 2))
    assert values(tile_scores(rows, Vectors(), tile_rows=tile_rows)) == want
    assert values(tile_scores(rows, Vectors(above=0.0), tile_rows=tile_rows)) == [x for x in want if x[2] > 0]


@pytest.mark.parametrize("name", ["m_ngram_jaccard", "m_ngram_dice", "m_ngram_overlap", "m_ngram_cosine", "m_tfidf_cosine", "m_tfidf_cosine_smooth", "m_tfidf_cosine_ngram", "m_tfidf_join"])
def test_pairs_carry_no_features(spark, sf, name):
    """A pair's sets or vectors were joined to it, and compared one pair at a time."""
    plan = methods.QUERIES[name](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "left_f_" not in plan and "array_intersect" not in plan and "try_element_at" not in plan and "map_keys" not in plan and "wb" not in plan


@pytest.mark.parametrize("tile_rows", [1, 3, 1000])
def test_nearest_equals_brute_force(spark, tile_rows):
    """Ties, equal ids, no direction, other lengths, a block of one."""
    turn = [(1.0, 0.0), (0.0, 1.0), (0.6, 0.8), (0.60001, 0.79999), None, (-1.0, 0.0), (0.6, 0.8, 0.0)]
    made = [(i if i < 30 else 5, i % 3 if i else 9, turn[(i * 5) % 7]) for i in range(32)]
    rows = spark.createDataFrame([(i, k, v and list(v)) for i, k, v in made], "eid long, bkey long, vector array<double>")

    def rank(a, b):
        known = a[2] is not None and b[2] is not None and len(a[2]) == len(b[2])
        return (known, round(sum(p * q for p, q in zip(a[2], b[2])), 4) if known else 0, -b[0])

    want = {}
    for a in made:
        for b in made:
            if a[1] == b[1] and a[0] != b[0]:
                want[a[0]] = max(want.get(a[0], ((False,),)), (rank(a, b), b[0]))
    assert sorted(map(tuple, tile_nearest(rows, digits=4, tile_rows=tile_rows).collect())) == sorted((a, b) for a, (_, b) in want.items())


def test_nearest_vectors_make_no_pairs(spark, sf):
    """Pairs carried two vectors each, and were shuffled."""
    plan = methods.QUERIES["op_vector_cosine"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "zip_with" not in plan and "MapInArrow" in plan

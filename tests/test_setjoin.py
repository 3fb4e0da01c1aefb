"""The similarity self-join of texts against brute force, and plans of the queries that use it."""

import itertools
import random

import pytest

from spark_er.operators import decision
from spark_er.operators.setjoin import similar_counts, similar_texts
from spark_er.operators.tiles import gram_codes
from spark_er.workloads import methods
from tests.conftest import pairs_of


def texts():
    rnd = random.Random(7)
    base = ["".join(rnd.choice("abcdefgh ") for _ in range(rnd.randint(20, 300))) for _ in range(12)]
    out = ["", "a", "a", "ab", "abc", "\U0001f600bc", "straße"]
    for t in base:
        out += [t, t] + [t[:k] + rnd.choice("xyz中") + t[k + 1 :] for k in (3, 9, len(t) // 2, len(t) - 2)] + [t[: len(t) * 9 // 10], t + " more words"]
    return out


@pytest.mark.parametrize("tile_rows,columns", [(1, 64), (5, 8), (5, 32_768), (None, 100)])
def test_texts_equal_brute_force(spark, tile_rows, columns):
    made = texts()
    keys = [None if i % 7 == 0 else "k" if i % 2 else "l" for i in range(len(made))]
    rows = spark.createDataFrame(list(zip(range(len(made)), made, keys)), "eid long, text string, bkey string")
    sets = [set(gram_codes(t, 3).tolist()) for t in made]
    want = [(i, j) for i, j in itertools.combinations(range(len(made)), 2) if sets[i] and sets[j] and len(sets[i] & sets[j]) / len(sets[i] | sets[j]) > 0.8]
    assert len(want) > 50
    assert pairs_of(similar_texts(rows, 3, 0.8, tile_rows=tile_rows, columns=columns)) == want
    counts = similar_counts(rows, 3, 0.8, tile_rows=tile_rows, columns=columns).collect()
    assert [tuple(r) for r in counts] == [(len(want), sum(keys[i] == keys[j] and keys[i] is not None for i, j in want))]


def test_no_texts(spark):
    rows = spark.createDataFrame([(1, ""), (2, None)], "eid long, text string")
    assert similar_texts(rows, 3, 0.8).collect() == []


@pytest.mark.parametrize("name", ["m_reference_result", "m_quality", "m_blocking_quality", "m_tune_threshold"])
def test_reference_joins_no_grams(spark, sf, name):
    """Grams of all texts were joined with each other, and pairs of blocks with the pairs of the reference."""
    plan = methods.QUERIES[name](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "array_intersect" not in plan and "xxhash64(lambda" not in plan and "left_f_" not in plan


def test_thresholds_count_pairs_once(spark):
    scored = spark.createDataFrame([(0.2, 0.0), (0.5, 1.0), (0.5, 0.0), (0.9, 1.0), (None, 1.0)], "score double, label double")
    got = {r["threshold"]: (r["tp"], r["fp"], r["fn"]) for r in decision.tune_threshold(scored, [0.5, 0.1, 0.95]).collect()}
    assert got == {0.1: (2, 2, 0), 0.5: (1, 0, 1), 0.95: (0, 0, 2)}

"""Balanced match tasks on bitmaps of n-gram sets, against brute force."""

import itertools

import numpy as np
import pytest

from spark_er.functions.similarity import Matcher
from spark_er.operators import setjoin
from spark_er.operators.tiles import gram_codes
from spark_er.plans import planner
from spark_er.plans.workflow import Blocking, KeySpec, Matching, Source, StepConfig, Workflow
from tests.test_setjoin import texts


def workflow(balance, n=3, threshold=0.8, reducers=3, **params):
    key = KeySpec("attribute", {"cols": "k"})
    return Workflow("sets", (Source("", "id"),), Blocking("standard", (key,), balance=balance), Matching((Matcher("g", "text", "ngram", params={"n": n} | params),), threshold=threshold), StepConfig(reducers=reducers))


def blocks():
    made = texts() + ["only one", None, "A", "Ab"]
    return [(i, t, None if i % 11 == 0 else "one" if t == "only one" else "small" if i % 13 == 0 else "large") for i, t in enumerate(made)]


def brute(rows, n, threshold):
    sets = {i: set(gram_codes(t.lower() if t else t, n).tolist()) for i, t, _ in rows}
    out = []
    for (i, _, k), (j, _, l) in itertools.combinations(rows, 2):
        if k is not None and k == l and (sets[i] or sets[j]):
            sim = len(sets[i] & sets[j]) / len(sets[i] | sets[j])
            out += [(i, j, sim)] if sim > threshold else []
    return out


@pytest.mark.parametrize("balance,n,threshold", [("adaptive", 3, 0.8), ("split", 3, 0.8), ("adaptive", 2, 0.3), ("adaptive", 5, 0.6)])
def test_tasks_equal_brute_force(spark, monkeypatch, balance, n, threshold):
    """Pairs carried the sets of both sides, and each was an intersection of two arrays of its own."""

    def refused(*args):
        raise AssertionError("pairs carry features")

    monkeypatch.setattr(planner, "score", refused)
    rows = blocks()
    ctx = {"sources": {"R": spark.createDataFrame(rows, "id long, text string, k string")}}
    got = planner.execute(spark, workflow(balance, n, threshold), ctx)
    assert sorted(tuple(r) for r in got.matches.select("left_id", "right_id", "sim_g").collect()) == brute(rows, n, threshold)
    assert {"reducer", "score"} <= set(got.matches.columns) and got.context["planned_load"].count() <= 3


@pytest.mark.parametrize("i,j", [(0, 0), (0, 1)])
def test_a_task_is_compared_in_cuts(monkeypatch, i, j):
    """Grams beyond the bitmaps count too, whichever cuts two rows are in."""
    monkeypatch.setattr(setjoin, "CUT", 3)
    words = [t for t in texts() if t]
    sets = [gram_codes(t, 3) for t in words]
    columns = np.unique(np.concatenate(sets))[::5]
    rows = []
    for k, codes in enumerate(sets):
        held = np.isin(columns, codes)
        bits = np.zeros(-(-len(columns) // (64 * setjoin.FINE)) * setjoin.FINE * 64, np.uint8)
        bits[: len(columns)] = held
        rows.append((k, len(codes), setjoin.zlib.compress(np.packbits(bits).tobytes()), np.setdiff1d(codes, columns).tobytes(), 0, i if k % 2 else j))
    got = sorted((int(x), int(y), float(s)) for a, b, sims in setjoin._task(rows, i, j, 0.5) for x, y, s in zip(a, b, sims))
    want = [(x, y, s) for x, y, s in brute([(k, t, "k") for k, t in enumerate(words)], 3, 0.5) if i == j or x % 2 != y % 2]
    assert got == want and len(want) > 20


@pytest.mark.parametrize("texts_of", [[(1, "abc", "k")], [(1, None, "k"), (2, "", "k")], [(1, "abc", None)]])
def test_nothing_to_compare(spark, texts_of):
    ctx = {"sources": {"R": spark.createDataFrame(texts_of, "id long, text string, k string")}}
    assert planner.execute(spark, workflow("adaptive"), ctx).matches.collect() == []


def test_other_matchings_are_compared_as_before():
    assert planner._by_sets(workflow("adaptive")) and planner._by_sets(workflow("split", sim="jaccard"))
    assert not any(planner._by_sets(w) for w in (workflow("pair_range"), workflow(None), workflow("adaptive", sim="dice"), workflow("adaptive", pad=True), workflow("adaptive", threshold=1.0)))

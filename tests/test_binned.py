"""Pairs counted by the bins of their similarities stand for all pairs."""

from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from spark_er.operators import classes, decision
from spark_er.workloads import methods

NAMES = [f"sim_{x.name}" for x in methods.DIRTY_FEATURES]


@pytest.mark.parametrize(("bins", "dense"), [(32, classes.DENSE), (3, classes.DENSE), (32, 0)])
def test_bins_hold_all_pairs(spark, sf, monkeypatch, bins, dense):
    """Learners read a row for each pair of classes; now a cell of bins holds its pairs, in many tiles too."""
    monkeypatch.setattr(classes, "DENSE", dense)
    sides = methods.dirty_sides(spark, sf, 4)
    cells = classes.binned_pairs(*sides, methods.DIRTY_FEATURES, [0, 2], bins=bins, tile_rows=3).cache()
    pairs = methods.dirty_pairs(spark, sf).fillna(0.0, NAMES).cache()
    known = [sorted(r[0] for r in cells.select(n).distinct().collect()) for n in NAMES]
    assert all(len(k) <= bins for k in known)
    for fold in (0, 2):
        for mine, plain in zip(decision.weighted_split(cells, fold), decision.split_by_entity(pairs, 4, fold)):
            labels = Counter()
            for r in plain.collect():
                labels[r["label"]] += 1
            got = {r["label"]: r["n"] for r in mine.groupBy("label").agg(F.sum("weight").alias("n")).collect()}
            assert got == dict(labels)
            # bins keep the order of values: as many pairs at or below a bin's edge as cells of it and the bins before
            for k, n in enumerate(NAMES):
                values = np.sort([r[0] for r in plain.select(n).collect()])
                done = 0
                by_bin = {r[0]: r[1] for r in mine.groupBy(n).agg(F.sum("weight")).collect()}
                for x in known[k]:
                    here = values[int(done) : int(done + by_bin.get(x, 0))]
                    done += by_bin.get(x, 0)
                    assert not len(here) or int(done) == len(values) or here[-1] < values[int(done)]
                assert done == len(values)


def test_as_many_cells_as_bins_however_many_pairs(spark, sf):
    """The rows that a tree learns from were as many as pairs of classes."""
    cells = methods.dirty_bins(spark, sf, of=[0]).count()
    assert 0 < cells < methods.dirty_pairs(spark, sf).count()


def test_binning_equals_search():
    rng = np.random.default_rng(1)
    edges = np.sort(rng.choice(classes.STEPS, 31, replace=False) + 0.5) / classes.STEPS
    values = np.concatenate([rng.random(100_000), edges, np.nextafter(edges, 2), np.nextafter(edges, -1), [0.0, 1.0]])
    assert (classes._binning(edges)(values) == np.searchsorted(edges, values, side="left")).all()
    close = (np.arange(40) + 500.5) / classes.STEPS
    assert (classes._binning(close)(values) == np.searchsorted(close, values, side="left")).all()


def test_matrix_equals_compare(spark):
    """Metrics compare values in tiles as they compare columns."""
    from spark_er.functions.similarity import Matcher

    rows = spark.createDataFrame([("a blue ring", 2.0, 1), ("Blue ring x", 0.0, 2), ("", -3.5, 3), (None, None, 4), ("zz", 0.0, 5)], "t string, v double, k int")
    tries = [Matcher("m", "t", "ngram", params={"n": 2, "sim": s}) for s in ("jaccard", "dice", "overlap", "cosine")]
    tries += [Matcher("m", "t", "token_jaccard"), Matcher("m", "t", "exact"), Matcher("m", "t", "exact", params={"null_safe": True}), Matcher("m", "v", "numeric"), Matcher("m", "v", "numeric", params={"scale": 4.0})]
    for m in tries:
        made = m.build()
        f = rows.select("k", made.prepare(F.col(m.attr)).alias("f"))
        want = f.alias("a").crossJoin(f.alias("b")).select(F.col("a.k").alias("i"), F.col("b.k").alias("j"), made.compare(F.col("a.f"), F.col("b.f")).alias("s")).orderBy("i", "j").collect()
        column = f.orderBy("k").toArrow().column("f").combine_chunks()
        got = made.matrix(column, column)
        assert np.allclose(np.nan_to_num(got).ravel(), [r["s"] or 0.0 for r in want], atol=1e-12), m


def test_heavy_rows_are_dealt(spark):
    rows = spark.createDataFrame([(1, 0.5), (2, 3.0), (3, 1e6)], "k int, weight double")
    got = {r["k"]: (r["n"], r["w"]) for r in decision.dealt_weights(rows).groupBy("k").agg(F.count("*").alias("n"), F.sum("weight").alias("w")).collect()}
    assert got == {1: (1, 0.5), 2: (3, 3.0), 3: (16, 1e6)}

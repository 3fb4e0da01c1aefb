"""Worked examples, invariants and edge cases of the methods."""

import itertools

import pytest
from conftest import pairs_of
from pyspark.sql import functions as F

from spark_er.operators import balancing, blocking, components, decision, distribution, multipass, neighborhood, quality
from spark_er.sources.tables import SourceError, canonicalise
from spark_er.workloads import methods


def ents(spark, rows, m=3):
    """rows: (eid, key) or (eid, key, part_no)."""
    full = [(r[0], r[1], r[2] if len(r) > 2 else r[0] % m) for r in rows]
    return spark.createDataFrame(full, "eid long, k string, part_no int").withColumn("src", F.lit("R"))


def brute(rows):
    return sorted((a[0], b[0]) for a, b in itertools.combinations(sorted(rows), 2) if a[1] is not None and a[1] == b[1])


SPLIT = [(1, "a", 0), (2, "b", 0), (3, "b", 1)] + [(10 + i, "c", 0 if i < 4 else 1) for i in range(6)]


def test_splitting_example(spark):
    """Blocks of 1, 2 and 6 entities on three partitions, three reducers: loads 8, 6 and 2."""
    bdm = distribution.block_distribution(ents(spark, SPLIT), F.col("k"))
    tasks = balancing.plan_match_tasks(bdm, 3)
    got = [(r["block_key"], r["i"], r["j"], r["cmp"]) for r in tasks.collect()]
    assert set(got) == {("b", None, None, 1), ("c", 0, 0, 6), ("c", 0, 1, 8), ("c", 1, 1, 1)}
    plan = balancing.assign_greedy(tasks, 3)
    assert [r["pairs_planned"] for r in balancing.planned_load(*plan).orderBy("reducer").collect()] == [8, 6, 2]
    done = balancing.execute_match_tasks(ents(spark, SPLIT), F.col("k"), *plan, 3)
    assert pairs_of(done) == brute(SPLIT)
    assert {r["reducer"]: r["pairs_actual"] for r in balancing.actual_load(done).collect()} == {0: 8, 1: 6, 2: 2}


def test_window_example(spark):
    rows = [(i, f"k{i}") for i in range(7)]
    e = ents(spark, rows)
    assert neighborhood.expected_pairs(7, 3) == 11
    assert neighborhood.neighborhood_pairs(e, F.col("k"), 3, bucket_rows=3).count() == 11
    assert neighborhood.neighborhood_pairs(e, F.col("k"), 3, bucket_rows=3, strategy="isolated").count() == 6


@pytest.mark.parametrize("window", [1, 2, 3, 8])
@pytest.mark.parametrize("parts", [1, 7])
def test_window_equals_brute_force(spark, window, parts):
    rows = [(i, "xyzzy"[i % 3]) for i in range(7)]  # ties go by id
    order = sorted(rows, key=lambda r: (r[1], r[0]))
    want = sorted(tuple(sorted((order[i][0], order[j][0]))) for i in range(7) for j in range(i + 1, min(7, i + window)))
    for strategy in ("replicate", "second_pass"):
        got = neighborhood.neighborhood_pairs(ents(spark, rows), F.col("k"), window, bucket_rows=2, partitions=parts, strategy=strategy)
        assert pairs_of(got) == want
    assert len(want) == neighborhood.expected_pairs(7, window)


@pytest.mark.parametrize("rows", [[], [(1, "a")], [(i, "same") for i in range(9)], [(i, f"k{i}") for i in range(5)], [(1, None), (2, None), (3, "a"), (4, "a"), (5, " ")]])
def test_balanced_equals_plain(spark, rows):
    e, key = ents(spark, rows), F.col("k")
    want = brute(rows)
    assert pairs_of(blocking.standard_pairs(e, key)) == want
    for f in (balancing.split_pairs, balancing.adaptive_pairs, balancing.pair_range_pairs, balancing.unbalanced_pairs):
        for r in (1, 4):
            assert pairs_of(f(e, key, r)) == want, f.__name__


def test_pair_ranges_are_even(spark):
    rows = [(i, "ab"[i % 2]) for i in range(20)]
    load = sorted(r["pairs_actual"] for r in balancing.actual_load(balancing.pair_range_pairs(ents(spark, rows), F.col("k"), 7)).collect())
    assert load == sorted(balancing.pair_range_load(90, 7)) and load[-1] - load[0] <= 1


def test_pair_ranges_of_very_many_pairs_are_exact(spark):
    """The last pair of a range stays in it where the quotient is closer to the next whole number than six digits show."""
    total, reducers = 123_456_789_012, 8
    ends = [-(-r * total // reducers) for r in range(1, reducers)]
    numbers = [e + k for e in ends for k in (-1, 0)]
    rows = spark.createDataFrame([(n,) for n in numbers], "n long")
    got = rows.select("n", balancing._range_of(F.lit(0), F.col("n"), reducers, total).alias("r")).collect()
    assert {r["n"]: r["r"] for r in got} == {n: n * reducers // total for n in numbers}


def test_null_key_policies(spark):
    rows = [(1, None), (2, None), (3, "a"), (4, "a")]
    e, key = ents(spark, rows), F.col("k")
    assert pairs_of(blocking.standard_pairs(e, key)) == [(3, 4)]
    assert pairs_of(blocking.standard_pairs(e, key, null_keys="single_block")) == [(1, 2), (3, 4)]
    assert pairs_of(blocking.standard_pairs(e, key, null_keys="compare_all")) == [(1, 2), (1, 3), (1, 4), (2, 3), (2, 4), (3, 4)]


def test_each_pair_once_in_shared_namespace(spark):
    rows = spark.createDataFrame([(1, ["x", "y", "z"]), (2, ["w", "y", "z"]), (3, ["z", None, "w"])], "eid long, ks array<string>")
    keys = multipass.key_array([F.col("ks")], shared_namespace=True, sets=True)
    for how in ("smallest_key", "min_common", "distinct"):
        assert pairs_of(multipass.multipass_pairs(rows, keys, redundancy=how)) == [(1, 2), (1, 3), (2, 3)]
    assert len(pairs_of(multipass.multipass_pairs(rows, keys, redundancy="none"))) == 5


def test_sets_of_keys_do_not_depend_on_places(spark):
    rows = spark.createDataFrame([(1, ["b"]), (2, ["a", "b"]), (3, ["c", "a"])], "eid long, ks array<string>")
    for shared in (True, False):
        keys = multipass.key_array([F.col("ks")], shared_namespace=shared, sets=True)
        assert pairs_of(multipass.multipass_pairs(rows, keys)) == [(1, 2), (2, 3)]


@pytest.mark.parametrize("sizes,r", [([8, 7, 6, 5, 4], 2), ([3, 3, 2, 2, 2], 2), ([9, 1, 1, 1], 3), ([5], 4), ([], 2)])
def test_greedy_bound(sizes, r):
    placed = balancing.greedy(sizes, r)
    load = [sum(s for s, p in zip(sizes, placed) if p == k) for k in range(r)]
    best = min((max(sum(s for s, p in zip(sizes, c) if p == k) for k in range(r)) for c in itertools.product(range(r), repeat=len(sizes))), default=0)
    assert max(load) <= (4 / 3 - 1 / (3 * r)) * best + 1e-9


def test_threshold_policies(spark):
    pairs = spark.createDataFrame([(1, 2, 0.8, None), (1, 3, 0.9, 1.0), (2, 3, 0.5, 0.5)], "left_id long, right_id long, sim_a double, sim_b double")
    c = decision.ThresholdClassifier({"a": 1.0, "b": 1.0}, 0.5)
    assert pairs_of(c.apply(pairs)) == pairs_of(c.apply(pairs, bounded=True)) == [(1, 3)]
    assert pairs_of(decision.ThresholdClassifier({"a": 1.0, "b": 1.0}, 0.5, inclusive=True).apply(pairs)) == [(1, 3), (2, 3)]
    assert pairs_of(decision.ThresholdClassifier({"a": 1.0, "b": 1.0}, 0.5, missing="renormalise").apply(pairs)) == [(1, 2), (1, 3)]


def test_quality_measures(spark):
    p = lambda rows: spark.createDataFrame(rows, "left_id long, right_id long")
    row = quality.match_quality(p([(1, 2), (1, 3), (4, 5)]), p([(1, 2), (4, 5), (6, 7), (8, 9)])).first()
    assert (row["tp"], row["fp"], row["fn"]) == (2, 1, 2)
    assert row["precision"] == pytest.approx(2 / 3) and row["recall"] == 0.5 and row["f_measure"] == pytest.approx(4 / 7)
    empty = quality.match_quality(p([]), p([])).first()
    assert empty["precision"] is None and empty["recall"] is None and empty["f_measure"] is None


def test_components_of_a_long_path(spark):
    path = spark.createDataFrame([(i, i + 1) for i in range(60)] + [(100, 101), (7, 7)], "left_id long, right_id long")
    got = {r["eid"]: r["component"] for r in components.connected_components(path).collect()}
    assert got == {i: 0 for i in range(61)} | {100: 100, 101: 100}


def test_repeated_ids_are_refused(spark):
    df = spark.createDataFrame([(1, "a"), (1, "b")], "id long, t string")
    with pytest.raises(SourceError):
        canonicalise(df, "id", ["t"], check_ids=True)
    with pytest.raises(SourceError):
        canonicalise(df, "id", ["none"])


def test_plans(spark, sf):
    """No cartesian or nested-loop join in the blocking methods; one exchange for each side at most."""
    from spark_er.workloads import methods as m

    e = m.documents(spark, sf)
    for df in (blocking.standard_pairs(e, m.prefix3()), multipass.multipass_pairs(e, multipass.key_array(m.three()))):
        text = df._jdf.queryExecution().executedPlan().toString()
        assert "Cartesian" not in text and "NestedLoop" not in text
        assert text.count("Exchange hashpartitioning") <= 2
    plan = balancing.assign_greedy(balancing.plan_match_tasks(distribution.block_distribution(e, m.prefix3()), 8), 8)
    text = balancing.execute_match_tasks(e, m.prefix3(), *plan, 8)._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in text and "NestedLoop" not in text and "shufflepartitionidpassthrough" in text


def test_scan_is_pruned(spark, sf):
    from spark_er.workloads.operators import op_scan_parquet

    text = op_scan_parquet(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull" in text and "l_extendedprice" not in text


def test_components_of_a_giant_star(spark):
    """An id with most of the edges, the least or the greatest of its component."""
    for hub in (0, 50_000):
        star = spark.range(1, 12_001).selectExpr(f"least(id, {hub}) as left_id", f"greatest(id, {hub}) as right_id")
        got = components.connected_components(star, share=10)
        assert got.count() == 12_001 and [r["component"] for r in got.select("component").distinct().collect()] == [min(hub, 1)]


def test_skew_join_equals_join(spark):
    from spark_er.sources.shared import hot_keys, skew_join

    left = spark.range(20_000).selectExpr("id", "case when id % 3 = 0 then 7 else id % 4000 end as k")
    right = left.groupBy("k").agg(F.count("*").alias("n")).withColumn("v", F.col("k") * 2)
    found = [hot_keys(right, "k", 20_000, share=share) for share in (10, 1999, 100_000)]
    assert found[0] == [7] and found[2] == []
    for hot in found:
        got = skew_join(left, right.where("k % 5 <> 1"), "k", hot)
        assert got.count() == left.where("k % 5 <> 1").count() and got.where("v <> 2 * k").count() == 0


def test_a_cluster_must_name_its_shared_folder():
    from types import SimpleNamespace

    from spark_er.sources.shared import shared_dir

    bare = SimpleNamespace(conf=SimpleNamespace(get=lambda k, d: d), sparkContext=SimpleNamespace(getCheckpointDir=lambda: None, master="spark://host:7077"))
    with pytest.raises(RuntimeError):
        shared_dir(bare)


@pytest.mark.parametrize("blocks", [0, 20_000])
def test_small_blocks_in_buckets_or_one_by_one(spark, blocks):
    rows = SPLIT + [(100 + i, f"k{i % 7}", i % 3) for i in range(30)]
    e = ents(spark, rows)
    tasks = balancing.plan_match_tasks(distribution.block_distribution(e, F.col("k")), 3)
    by_task, by_bucket = balancing.assign_greedy(tasks, 3, blocks=blocks)
    assert by_bucket.isEmpty() == (blocks > 0)
    done = balancing.execute_match_tasks(e, F.col("k"), by_task, by_bucket, 3)
    assert pairs_of(done) == brute(rows)
    planned = {r["reducer"]: r["pairs_planned"] for r in balancing.planned_load(by_task, by_bucket).collect()}
    assert planned == {r["reducer"]: r["pairs_actual"] for r in balancing.actual_load(done).collect()}


def test_too_many_sub_blocks_are_refused(spark, monkeypatch):
    monkeypatch.setattr(balancing, "TASK_ROWS", 2)
    tasks = balancing.plan_match_tasks(distribution.block_distribution(ents(spark, SPLIT), F.col("k")), 3)
    with pytest.raises(ValueError, match="too many"):
        balancing.assign_greedy(tasks, 3)


def test_sketch_keys_meet_near_copies(spark):
    from spark_er.functions import keys

    base = " ".join(f"word{i}" for i in range(80))
    texts = [(1, base), (2, base.replace("word7 ", "")), (3, base.upper() + " end"), (4, " ".join(f"other{i}" for i in range(80))), (5, None), (6, "")]
    rows = spark.createDataFrame(texts, "eid long, text string")
    for key in (keys.minhash_bands("text"), keys.least_ngrams("text", n=8, k=4)):
        found = multipass.multipass_pairs(rows, multipass.key_array([key], shared_namespace=True, sets=True))
        assert set(pairs_of(found)) >= {(1, 2), (1, 3), (2, 3)} and not {i for p in pairs_of(found) for i in p} & {5, 6}
    same = spark.createDataFrame([(1, "Deep blue sea"), (2, "sea, deep BLUE")], "eid long, text string").select(keys.sorted_ngram_key("text", 1).alias("k")).distinct()
    assert same.count() == 1


def test_least_common_key(spark, sf):
    """Two entities with keys x, y, z and w, y, z: one comparison, in block y. The query reads a given table."""
    made = spark.createDataFrame([("A", ["x", "y", "z"]), ("B", ["w", "y", "z"])], "eid string, ks array<string>")
    assert [tuple(r) for r in methods.least_key_pairs(made, F.col("ks")).collect()] == [("A", "B", "y")]
    assert any("orders" in f for f in methods.QUERIES["m_example_two_entities"](spark, sf).inputFiles())

"""Definitions, planning, the learner, the queue, and the behaviour that the scenarios show."""

import pytest
from pyspark.sql import functions as F

from spark_er.functions.similarity import Matcher
from spark_er.plans.executor import WorkflowExecutor
from spark_er.plans.planner import execute, plan
from spark_er.plans.registry import component, describe_components
from spark_er.plans.workflow import Blocking, KeySpec, Matching, StepConfig, Workflow, WorkflowError
from spark_er.workloads import scenarios

BALANCED = Blocking("standard", (KeySpec("prefix", {"cols": "text", "k": 3}),), balance="split")


def test_json_round_trip(sf):
    w = scenarios.single_key(sf, blocking=BALANCED)
    assert Workflow.from_json(w.to_json()) == w


def test_up_to_three_jobs(sf):
    learned = Matching((scenarios.m.NGRAM,), learner="tree", training_path="x")
    assert plan(scenarios.single_key(sf)).names() == ["match"]
    assert plan(scenarios.single_key(sf, blocking=BALANCED)).names() == ["analyse", "match"]
    assert plan(scenarios.single_key(sf, blocking=BALANCED, matching=learned)).names() == ["train", "analyse", "match"]


@pytest.mark.parametrize("change", [
    {"sources": ()}, {"blocking": Blocking("standard")}, {"blocking": Blocking("odd", (KeySpec("prefix", {"cols": "text"}),))},
    {"matching": Matching(())}, {"matching": Matching((Matcher("a", "text", "ngram"),))}, {"matching": Matching((Matcher("a", "text", "ngram", params={"odd": 1}),), threshold=0.5)},
    {"matching": Matching((Matcher("a", "text", "ngram"),), learner="tree")},
])
def test_wrong_definitions(sf, change):
    with pytest.raises((WorkflowError, ValueError)):
        scenarios.single_key(sf, **change).validate()


def test_components_are_found_and_extended():
    @component("matcher", "always")
    def always(value: float = 1.0):
        """Test component."""

    found = {(c["kind"], c["name"]): c for c in describe_components()}
    assert found["matcher", "always"]["parameters"] == {"value": 1.0}
    assert {("blocking", "standard"), ("blocking", "neighborhood"), ("key", "prefix"), ("classifier", "threshold"), ("balance", "split")} <= set(found)


def test_balance_changes_no_match(spark, sf):
    rows = lambda b: sorted(tuple(r) for r in execute(spark, scenarios.single_key(sf, blocking=b)).matches.select("left_id", "right_id").collect())
    want = rows(Blocking("standard", (KeySpec("prefix", {"cols": "text", "k": 3}),)))
    assert want
    for balance in ("none", "split", "adaptive", "pair_range"):
        assert rows(Blocking("standard", (KeySpec("prefix", {"cols": "text", "k": 3}),), balance=balance)) == want
    want = rows(scenarios.TWO_KEYS)
    for balance in ("split", "adaptive"):
        assert rows(Blocking("multipass", scenarios.TWO_KEYS.keys, balance=balance)) == want


def test_balance_changes_no_match_of_two_sources(spark, sf):
    ctx = scenarios._dirty_sources(spark, sf)
    matching = Matching((Matcher("name", "p_name", "ngram"),), threshold=0.5)

    def rows(blocking):
        found = execute(spark, scenarios._dirty_workflow("two", matching, blocking=blocking), ctx).matches
        return sorted(tuple(r) for r in found.select("left_id", "right_id").collect())

    want = rows(scenarios.DIRTY_KEYS)
    assert want
    for balance in ("none", "split", "adaptive", "pair_range"):
        assert rows(Blocking("standard", scenarios.DIRTY_KEYS.keys, balance=balance)) == want
    two = (*scenarios.DIRTY_KEYS.keys, KeySpec("attribute", {"cols": ["p_type"]}))
    want = rows(Blocking("multipass", two))
    for balance in ("split", "adaptive"):
        assert rows(Blocking("multipass", two, balance=balance)) == want


@pytest.mark.parametrize("strategy,balance", [("neighborhood", "split"), ("cartesian", "none"), ("multipass", "pair_range"), ("multipass", "none"), ("standard", "odd")])
def test_balance_that_does_not_fit_is_refused(sf, strategy, balance):
    with pytest.raises(WorkflowError):
        scenarios.single_key(sf, blocking=Blocking(strategy, (KeySpec("prefix", {"cols": "text"}),), balance=balance)).validate()


def test_components_of_the_user_run(spark, sf):
    """A blocking and a balance of one's own are found by name and used."""
    from spark_er.operators import balancing, blocking

    calls = []

    @component("blocking", "every_other")
    def every_other(ents, columns, *, keep=(), right=None, step: int = 2):
        """Standard blocking of a share of the entities."""
        calls.append(("blocking", step, right))
        return blocking.standard_pairs(ents.where(F.col("eid") % step == 0), columns[0], keep=keep)

    @component("balance", "own")
    def own(ents, key, reducers, *, keep=()):
        calls.append(("balance", reducers))
        return balancing.unbalanced_pairs(ents, key, reducers, keep=keep)

    keys = (KeySpec("prefix", {"cols": "text", "k": 3}),)
    rows = lambda b: {tuple(r) for r in execute(spark, scenarios.single_key(sf, blocking=b)).matches.select("left_id", "right_id").collect()}
    want = rows(Blocking("standard", keys))
    assert rows(Blocking("every_other", keys, params={"step": 2})) == {p for p in want if p[0] % 2 == p[1] % 2 == 0}
    assert rows(Blocking("standard", keys, balance="own")) == want
    assert calls == [("blocking", 2, None), ("balance", 8)]


def test_settings_hold_for_the_jobs_only(spark, sf):
    seen = []
    name = "spark.sql.shuffle.partitions"
    before = spark.conf.get(name)
    w = scenarios.single_key(sf, config=StepConfig(params={name: "3"}), pre=(lambda s, ctx: seen.append(s.conf.get(name)) or ctx,))
    execute(spark, w)
    assert seen == ["3"] and spark.conf.get(name) == before


def test_efficiency_report(spark, sf):
    """Planned and actual comparisons and the time of each reducer: balancing evens them, the second key saves some."""
    rows = scenarios.w_efficiency(spark, sf, reducers=4).collect()
    load = {b: sorted((r["pairs_planned"], r["pairs_actual"]) for r in rows if r["balance"] == b) for b in ("none", "split", "adaptive", "multipass")}
    assert all(len(v) == 4 for v in load.values()) and all(r["millis"] is not None for r in rows)
    for balance in ("none", "split", "adaptive"):
        assert all(a == b for a, b in load[balance])
    total = sum(a for a, _ in load["none"])
    assert sum(a for a, _ in load["split"]) == sum(a for a, _ in load["adaptive"]) == total
    assert max(load["split"])[0] < max(load["none"])[0] and max(load["adaptive"])[0] < 1.2 * total / 4
    assert sum(b for _, b in load["multipass"]) < sum(a for a, _ in load["multipass"])


def test_event_log_times(spark, tmp_path):
    from spark_er.plans import cluster

    line = '{"Event":"SparkListenerTaskEnd","Stage ID":%d,"Task Info":{"Index":%d,"Launch Time":100,"Finish Time":%d,"Failed":%s},"Task Metrics":{"Executor Run Time":5,"Executor CPU Time":4000000,"Memory Bytes Spilled":0,"Shuffle Read Metrics":{"Total Records Read":7},"Shuffle Write Metrics":{"Shuffle Records Written":0}}}'
    (tmp_path / "log").write_text("\n".join([line % (1, 0, 110, "false"), line % (1, 1, 130, "false"), line % (1, 2, 130, "true"), '{"Event":"SparkListenerJobEnd"}']))
    times = cluster.task_times(spark, str(tmp_path / "log"))
    assert sorted((r["stage"], r["reducer"], r["millis"], r["cpu_millis"], r["records"]) for r in times.collect()) == [(1, 0, 10, 4, 7), (1, 1, 30, 4, 7)]
    row = cluster.stage_balance(times).first()
    assert (row["tasks"], row["longest"], row["mean"], row["imbalance"]) == (2, 30, 20.0, 1.5)


def test_another_key_raises_recall(spark, sf):
    one = scenarios.w_quality_single_key(spark, sf).first()
    two = scenarios.w_quality_two_keys(spark, sf).first()
    assert two["recall"] >= one["recall"] and one["precision"] == two["precision"] == 1.0


def test_balancing_evens_load(spark, sf):
    rows = {(r["skew"], r["balance"]): r["imbalance"] for r in scenarios.w_robustness(spark, sf).collect()}
    assert rows[1.0, "none"] > 2 > rows[1.0, "split"]
    assert rows[1.0, "split"] < rows[1.0, "none"] / 2
    none = [rows[s, "none"] for s in sorted(scenarios.SHARES)]
    assert none[0] < none[2] < none[-1]  # skew of the data becomes skew of the work


def test_sub_blocks_by_size_scale(spark, sf):
    split = {r["reducers"]: r["imbalance"] for r in scenarios.w_scalability(spark, sf).where("balance = 'split'").collect()}
    fine = {r["reducers"]: r["imbalance"] for r in scenarios.w_scalability_adaptive(spark, sf).collect()}
    assert set(fine) == set(split) and fine[32] <= split[32] and fine[8] < 1.2


def test_learners_off_their_training_entities(spark, sf):
    from spark_er.workloads import methods

    for name in ("tree", "logistic", "forest", "boosted"):
        row = methods.QUERIES[f"m_learned_{name}"](spark, sf).first()
        assert row["f_measure"] > 0.6, name
    folds = methods.m_cross_validation(spark, sf).collect()
    assert [r["fold"] for r in sorted(folds, key=lambda r: r["fold"])] == [0, 1, 2, 3] and all(r["f_measure"] > 0.5 for r in folds)
    runs = {r["run"]: r["f_measure"] for r in scenarios.w_learned(spark, sf).collect()}
    assert runs["learned"] > runs["one metric"]


def test_queue(spark, sf):
    """A workflow of one source and one of two, side by side."""
    pool = WorkflowExecutor(spark, 2)
    two = scenarios._dirty_workflow("two", Matching((Matcher("name", "p_name", "ngram"),), threshold=0.5))
    handles = [pool.submit(scenarios.single_key(sf, blocking=BALANCED)), pool.submit(two, scenarios._dirty_sources(spark, sf))]
    counts = [h.result(300).matches.count() for h in handles]
    assert all(counts) and [h.status() for h in handles] == ["done", "done"]
    assert all(h.progress()["step"] == "finished" for h in handles)
    pool.close()


def test_failed_workflow_is_reported(spark):
    pool = WorkflowExecutor(spark, 1)
    h = pool.submit(scenarios.single_key("/none"))
    with pytest.raises(Exception):
        h.result(60)
    assert h.status() == "failed"
    pool.close()


def test_learner_beats_nothing_and_saves(spark, sf, tmp_path):
    from spark_er.operators.decision import LearnedClassifier

    rows = [(i, i + 1, i / 20, (i % 5) / 5, 1.0 if i > 12 else 0.0) for i in range(20)]
    t = spark.createDataFrame(rows, "left_id long, right_id long, sim_a double, sim_b double, label double")
    for learner in ("tree", "svm", "logistic", "forest", "bayes"):
        made = LearnedClassifier(["a", "b"], learner).fit(t)
        assert made.report()[0][0] in ("a", "b")
    made = LearnedClassifier(["a", "b"], "tree").fit(t)
    made.save(str(tmp_path / "model"))
    again = LearnedClassifier.load(["a", "b"], "tree", str(tmp_path / "model"))
    assert again.apply(t).count() == made.apply(t).count() == t.where("label = 1").count()
    with pytest.raises(ValueError):
        LearnedClassifier(["a"], "odd").fit(t)
    with pytest.raises(ValueError):
        LearnedClassifier(["a"], "tree", {"odd": 1}).fit(t)


def test_metrics(spark):
    df = spark.createDataFrame([("night", "nacht", 1), ("", "", 2), ("ab", "ab", 3), (None, "a", 4)], "a string, b string, n int")
    from spark_er.plans.registry import find

    def sim(name, **p):
        m = find("matcher", name).make(**p)
        rows = df.select("n", m.prepare(F.col("a")).alias("x"), m.prepare(F.col("b")).alias("y")).select("n", m.compare(F.col("x"), F.col("y")).alias("s")).orderBy("n").collect()
        return [r["s"] for r in rows]

    assert sim("ngram", n=2)[:3] == [pytest.approx(1 / 7), None, 1.0] and sim("ngram", n=2)[3] is None
    assert sim("ngram", n=2, sim="dice")[0] == pytest.approx(2 / 8)
    assert sim("edit")[0] == pytest.approx(1 - 2 / 5) and sim("edit")[3] is None
    assert sim("exact")[2] == 1.0 and sim("phonetic")[2] == 1.0
    assert sim("jaro_winkler")[2] == 1.0


def test_late_rows_are_left_out(spark, tmp_path):
    from datetime import datetime

    from spark_er.streaming import windows

    def put(rows):
        spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))

    put([(1, datetime(2024, 1, 1, 0), 1, "a"), (2, datetime(2024, 1, 1, 0, 10), 1, "a")])
    put([(3, datetime(2024, 1, 2, 0), 1, "a")])
    put([(5, datetime(2024, 1, 2, 0, 5), 1, "a")])
    put([(4, datetime(2024, 1, 1, 0, 20), 1, "a")])  # a day late
    stream = windows.event_stream(spark, str(tmp_path / "in") + "/", files_per_trigger=1)
    out = windows.drain(windows.tumbling_counts(stream), "late")
    # the first window is closed by the second file's watermark; the next day's window is still open
    assert [(r["start"], r["n"]) for r in out.collect()] == [(datetime(2024, 1, 1, 0), 2)]


def test_workflow_leaves_only_its_matches(spark, sf):
    """Tables written on the way are gone when the matches are there."""
    import os

    from spark_er.sources.shared import shared_dir

    folder = shared_dir(spark).removeprefix("file:").replace("//", "/")
    before = set(os.listdir(folder))
    out = execute(spark, scenarios.single_key(sf, blocking=Blocking("multipass", scenarios.TWO_KEYS.keys, balance="adaptive")))
    left = {p.rsplit("-", 1)[0] for p in set(os.listdir(folder)) - before}
    assert left == {"bdm", "matches"} and out.matches.count() >= 0 and out.context["bdm"].count() > 0

"""A workflow as up to three jobs: train a classifier, analyse the blocks, match.

Training is planned only for a learner, analysis only for a balancing strategy. Jobs of the user run
before and after and share the context.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spark_er.functions.similarity import attach, feature_names, score, size_bound
from spark_er.operators import balancing, blocking, multipass, neighborhood, setjoin
from spark_er.operators.decision import LearnedClassifier, ThresholdClassifier
from spark_er.operators.distribution import block_distribution, block_distribution_linked, block_stats, block_stats_linked
from spark_er.plans.registry import find
from spark_er.plans.workflow import Workflow
from spark_er.sources.shared import small, staged, temporary_tables
from spark_er.sources.tables import canonicalise, read_csv


@dataclass
class Step:
    name: str
    run: Callable[[SparkSession, dict], dict]


@dataclass
class JobPlan:
    workflow: Workflow
    steps: list[Step]

    def names(self) -> list[str]:
        return [s.name for s in self.steps]


@dataclass
class WorkflowResult:
    matches: DataFrame
    context: dict
    timings: dict[str, float] = field(default_factory=dict)


def _read(spark: SparkSession, source) -> DataFrame:
    if source.form == "csv":
        return read_csv(spark, source.path)
    if source.form == "view":
        return spark.table(source.path)
    return spark.read.format(source.form).load(source.path)


def _entities(spark: SparkSession, w: Workflow, ctx: dict) -> list[DataFrame]:
    """Sources with the attributes that keys and matchers use."""
    if "entities" not in ctx:
        out = []
        for s in w.sources:
            raw = ctx["sources"][s.name] if s.name in ctx.get("sources", {}) else _read(spark, s)
            out.append(canonicalise(raw, s.id_col, [c for c in raw.columns if c != s.id_col and c not in ("src", "eid", "part_no")], src=s.name, partitions=w.config.input_partitions))
        ctx["entities"] = out
    return ctx["entities"]


def _featured(w: Workflow, ents: list[DataFrame]) -> list[DataFrame]:
    """Per source: ids, block keys as columns k0, k1, ... and features. All are computed before any shuffle."""
    out = []
    for side, e in zip(("left", "right"), ents):
        keys = [k.build(side == "right").alias(f"k{i}") for i, k in enumerate(w.blocking.keys)]
        attr = lambda m: m.right_attr if side == "right" and m.right_attr else m.attr
        out.append(e.select("src", "eid", "part_no", *keys, *(m.build().prepare(F.col(attr(m))).alias(f"f_{m.name}") for m in w.matching.matchers)))
    return out


def _train(w: Workflow):
    def run(spark: SparkSession, ctx: dict) -> dict:
        feats = _featured(w, _entities(spark, w, ctx))
        training = ctx.get("training")
        if training is None:
            training = spark.read.parquet(w.matching.training_path)
        scored = score(attach(training, feats[0], feats[-1]), w.matching.matchers)
        names = [m.name for m in w.matching.matchers]
        ctx["classifier"] = LearnedClassifier(names, w.matching.learner, dict(w.matching.params)).fit(staged(scored, "training"))
        return ctx

    return run


def _analyse(w: Workflow):
    def run(spark: SparkSession, ctx: dict) -> dict:
        feats = _featured(w, _entities(spark, w, ctx))
        if w.blocking.strategy == "multipass":
            keys = multipass.key_array([F.col(f"k{i}") for i in range(len(w.blocking.keys))])
            feats = [balancing.multipass_copies(f, keys).withColumnRenamed("bkey", "k0") for f in feats]
        if len(feats) == 2:
            bdm = block_distribution_linked(feats[0], feats[1], F.col("k0"), F.col("k0"))
            ctx["bdm"] = staged(bdm, "bdm")
            ctx["block_stats"] = block_stats_linked(ctx["bdm"])
        else:
            ctx["bdm"] = staged(block_distribution(feats[0], F.col("k0")), "bdm")
            ctx["block_stats"] = block_stats(ctx["bdm"])
        return ctx

    return run


def _candidates(w: Workflow, feats: list[DataFrame], ctx: dict) -> DataFrame:
    keep = feature_names(w.matching.matchers)
    b, r = w.blocking, w.config.reducers
    two = len(feats) == 2
    key = F.col("k0")
    right = feats[1] if two else None
    if b.strategy == "cartesian":
        if two:
            return blocking.side(feats[0], None, "left", keep).crossJoin(blocking.side(right, None, "right", keep))
        return blocking.cartesian_pairs(feats[0], keep=keep)
    columns = [F.col(f"k{i}") for i in range(len(b.keys))]
    if b.strategy == "multipass":
        keys = multipass.key_array(columns)
        if b.balance:
            return balancing.balanced_multipass(feats[0], keys, r, balance=b.balance, keep=keep, right=right, **b.params)
        return multipass.multipass_pairs(feats[0], keys, keep=keep, right=right, **b.params)
    if b.strategy == "neighborhood":
        if two:
            return neighborhood.neighborhood_link(feats[0], right, key, keep=keep, **b.params)
        return neighborhood.neighborhood_pairs(feats[0], key, keep=keep, **b.params)
    if b.strategy != "standard":
        return find("blocking", b.strategy).make(feats[0], columns, keep=keep, right=right, **b.params)
    if b.balance in ("split", "adaptive"):
        bdm = ctx["bdm"]
        if b.balance == "adaptive":
            if two:
                feats = [staged(x, "parts") for x in balancing.adaptive_parts_linked(*feats, key, key, r, bdm=bdm)]
                bdm = staged(block_distribution_linked(*feats, key, key), "bdm")
            else:
                feats = [staged(balancing.adaptive_parts(feats[0], key, r, bdm=bdm), "parts")]
                bdm = staged(block_distribution(feats[0], key), "bdm")
        plan = balancing.assign_greedy(balancing.plan_match_tasks(bdm, r, linked=two), r)
        ctx["planned_load"] = balancing.planned_load(*plan)
        return balancing.execute_match_tasks(feats[0], key, *plan, r, keep=keep, right=feats[1] if two else None, right_key=key if two else None)
    if b.balance == "pair_range":
        pairs = balancing.pair_range_link(*feats, key, key, r) if two else balancing.pair_range_pairs(feats[0], key, r)
        return attach(pairs, *(f.select("eid", *keep) for f in feats))
    if b.balance == "none":
        return balancing.unbalanced_pairs(feats[0], key, r, keep=keep, right=right, right_key=key)
    if b.balance:
        return find("balance", b.balance).make(feats[0], key, r, keep=keep)
    if two:
        return blocking.standard_link(feats[0], right, key, key, keep=keep)
    return blocking.standard_pairs(feats[0], key, keep=keep, **b.params)


def _by_sets(w: Workflow) -> bool:
    """Whether the match tasks can compare bitmaps of n-gram sets: one source, one Jaccard of n-grams, and a threshold that alone decides."""
    b, m = w.blocking, w.matching
    if len(w.sources) != 1 or b.strategy != "standard" or b.balance not in ("split", "adaptive") or m.threshold is None or not 0 < m.threshold < 1 or m.params.get("inclusive"):
        return False
    one = m.matchers[0]
    return len(m.matchers) == 1 and one.metric == "ngram" and one.weight == 1 and set(one.params) <= {"n", "sim"} and one.params.get("sim", "jaccard") == "jaccard"


def _set_scores(w: Workflow, ents: DataFrame, ctx: dict) -> DataFrame:
    """``reducer, left_id, right_id, sim`` of the pairs above the threshold: the plan's match tasks, where no pair carries its features."""
    one, r, key = w.matching.matchers[0], w.config.reducers, F.col("block_key")
    rows = ents.select("eid", "part_no", w.blocking.keys[0].build().alias("block_key"), F.lower(F.col(one.attr).cast("string")).alias("text")).where(key.isNotNull())
    several = ctx["block_stats"].where("pairs > 0").select("block_key")
    sets = setjoin.gram_sets(rows.join(small(several, 1_000_000), "block_key", "left_semi"), one.params.get("n", 3))
    bdm = ctx["bdm"]
    if w.blocking.balance == "adaptive":
        sets = balancing.adaptive_parts(sets, key, r, bdm=bdm)
        bdm = staged(block_distribution(sets, key), "bdm")
    plan = balancing.assign_greedy(balancing.plan_match_tasks(bdm, r), r)
    ctx["planned_load"] = balancing.planned_load(*plan)
    bitmaps = staged(setjoin.gram_bitmaps(sets), "bitmaps")
    return balancing.route_once(bitmaps, *plan, r).mapInArrow(setjoin.match_tasks(w.matching.threshold), "reducer int, left_id long, right_id long, sim double")


def _scores(w: Workflow, ents: list[DataFrame], ctx: dict) -> DataFrame:
    """Candidates with their similarities."""
    if _by_sets(w):
        return _set_scores(w, ents[0], ctx).withColumnRenamed("sim", f"sim_{w.matching.matchers[0].name}")
    candidates = _candidates(w, _featured(w, ents), ctx)
    bound = None if w.matching.learner else size_bound(w.matching.matchers, w.matching.threshold)
    if bound is not None:  # part of the join condition: no intersection is made for a pair that cannot match
        candidates = candidates.where(bound)
    return score(candidates, w.matching.matchers)


def _match(w: Workflow):
    def run(spark: SparkSession, ctx: dict) -> dict:
        ents = _entities(spark, w, ctx)
        with temporary_tables(spark):  # what the comparison writes on its way is not read again
            scored = _scores(w, ents, ctx)
            if w.matching.learner:
                matches = ctx["classifier"].apply(scored)
            else:
                weights = {m.name: m.weight for m in w.matching.matchers}
                matches = ThresholdClassifier(weights, w.matching.threshold, **w.matching.params).apply(scored)
            if w.config.output:
                matches.write.mode("overwrite").parquet(w.config.output)
                matches = spark.read.parquet(w.config.output)
            else:
                matches = staged(matches, "matches", keep=True)
        ctx["matches"] = matches
        return ctx

    return run


def plan(w: Workflow) -> JobPlan:
    w.validate()
    steps = [Step(f"pre:{getattr(f, '__name__', 'job')}", f) for f in w.pre]
    if w.matching.learner:
        steps.append(Step("train", _train(w)))
    if w.blocking.balance in ("split", "adaptive", "pair_range"):
        steps.append(Step("analyse", _analyse(w)))  # the block distribution, over the blocks of all keys
    steps.append(Step("match", _match(w)))
    steps += [Step(f"post:{getattr(f, '__name__', 'job')}", f) for f in w.post]
    return JobPlan(w, steps)


def execute(spark: SparkSession, w: Workflow, ctx: dict | None = None, on_step: Callable[[str], None] | None = None) -> WorkflowResult:
    """Run the plan; the result has the matches, what the jobs left in the context, and seconds for each step."""
    ctx, timings = dict(ctx or {}), {}
    before = {k: spark.conf.get(k, None) for k in w.config.params}
    try:
        for k, v in w.config.params.items():
            spark.conf.set(k, v)
        for step in plan(w).steps:
            if on_step:
                on_step(step.name)
            began = time.monotonic()
            ctx = step.run(spark, ctx) or ctx
            timings[step.name] = time.monotonic() - began
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    return WorkflowResult(ctx["matches"], ctx, timings)

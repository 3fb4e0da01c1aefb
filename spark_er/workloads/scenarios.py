"""The two demonstration scenarios - match quality and cluster use - on the given tables."""

from __future__ import annotations

import math

from pyspark.sql import functions as F

from spark_er.functions import keys
from spark_er.functions.similarity import Matcher
from spark_er.operators import balancing, blocking, decision, distribution, multipass, neighborhood, quality
from spark_er.plans import cluster
from spark_er.plans.planner import execute
from spark_er.plans.workflow import Blocking, KeySpec, Matching, Source, StepConfig, Workflow
from spark_er.sources.shared import staged
from spark_er.sources.tables import canonicalise, load
from spark_er.workloads import methods as m
from spark_er.workloads.methods import K3, K8, documents, query, rounded


def single_key(d: str, **changes) -> Workflow:
    """Key: first 8 characters; 3-gram Jaccard above 0.8."""
    made = {
        "name": "single-key", "sources": (Source(f"{d}/documents.parquet", "doc_id"),), "blocking": Blocking("standard", (KeySpec("prefix", {"cols": "text", "k": 8}),)),
        "matching": Matching((m.NGRAM,), threshold=0.8), "config": StepConfig(),
    }
    return Workflow(**(made | changes))


TWO_KEYS = Blocking("multipass", (KeySpec("prefix", {"cols": "text", "k": 8}), KeySpec("suffix", {"cols": "text", "k": 8})))
BLOCK8 = f"select a.id as left_id, b.id as right_id from g a join g b on a.k = b.k and a.id < b.id where {m.JACCARD} > 0.8"


@query(f"with {m.GRAM_SQL.format(key=K8)} {BLOCK8}")
def w_matches_single_key(spark, d):
    return execute(spark, single_key(d)).matches.select("left_id", "right_id")


@query(f"with {m.GRAM_SQL.format(key=K8)} {BLOCK8}")
def w_matches_balanced(spark, d):
    """The same workflow with sub-blocks by block size."""
    adaptive = Blocking("standard", (KeySpec("prefix", {"cols": "text", "k": 8}),), balance="adaptive")
    return execute(spark, single_key(d, blocking=adaptive)).matches.select("left_id", "right_id")


@query(m._quality_sql(BLOCK8))
def w_quality_single_key(spark, d):
    return rounded(quality.match_quality(execute(spark, single_key(d)).matches, m.reference(spark, d)))


TWO_SQL = "select left_id, right_id from ref join documents x on x.doc_id = left_id join documents y on y.doc_id = right_id where lower(substr(x.text,1,8)) = lower(substr(y.text,1,8)) or lower(right(x.text,8)) = lower(right(y.text,8))"


@query(m._quality_sql(TWO_SQL))
def w_quality_two_keys(spark, d):
    """A second key raises recall."""
    return rounded(quality.match_quality(execute(spark, single_key(d, blocking=TWO_KEYS)).matches, m.reference(spark, d)))


DIRTY_KEYS = Blocking("standard", (KeySpec("attribute", {"cols": ["p_brand", "p_type"]}),))


def _dirty_workflow(name: str, matching: Matching, **changes) -> Workflow:
    return Workflow(name, (Source("", "eid", name="R"), Source("", "eid", name="S")), changes.pop("blocking", DIRTY_KEYS), matching, **changes)


def _dirty_sources(spark, d) -> dict:
    """Parts and their copies as context; the keyed attributes have no errors."""
    return {"sources": {name: e.drop("src", "part_no") for name, e in zip("RS", m.dirty_parts(spark, d))}}


@query()
def w_learned(spark, d):
    """A learner chooses and combines the metrics in a workflow of two sources; quality off its training entities, beside that of one metric and a threshold."""
    ctx = _dirty_sources(spark, d)
    training, held = decision.split_by_entity(staged(m.dirty_pairs(spark, d), "scored"), 4, 0)
    ctx["training"] = staged(training.select("left_id", "right_id", "label"), "training")
    features = tuple(m.DIRTY_FEATURES)
    learned = execute(spark, _dirty_workflow("learned", Matching(features, learner="tree", training_path="context", params={"max_depth": 5})), ctx).matches
    plain = execute(spark, _dirty_workflow("plain", Matching(features[:1], threshold=0.7)), ctx).matches
    fold = lambda df: df.where((decision.entity_fold(F.col("left_id"), 4) == 0) & (decision.entity_fold(F.col("right_id"), 4) == 0))
    truth = ctx["sources"]["R"].select(F.col("eid").alias("left_id"), F.col("eid").alias("right_id"))
    return rounded(quality.compare_runs([("learned", fold(learned)), ("one metric", fold(plain))], staged(fold(truth), "truth")))


RUN_SQL = {
    "prefix8": m.pairs_sql(K8),
    "prefix8+suffix8": "select a.doc_id as left_id, b.doc_id as right_id from documents a join documents b on a.doc_id < b.doc_id and (lower(substr(a.text,1,8)) = lower(substr(b.text,1,8)) or lower(right(a.text,8)) = lower(right(b.text,8)))",
    "prefix3": m.pairs_sql(K3),
} | {f"neighborhood-{w}": m.sn_sql(w).replace("lower(text)", "text") for w in (2, 5, 10, 20)}


@query(
    f"with {m.GRAM_SQL.format(key=K8)}, {m.REFERENCE}, runs as (" + " union all ".join(f"select '{n}' as run, * from ({q})" for n, q in RUN_SQL.items()) + "), "
    "c as (select run, count(*) as tp, (select count(*) from ref) as nref from runs join ref using (left_id, right_id) group by 1) "
    "select run, tp, 0 as fp, nref - tp as fn, cast(1 as double) as precision, round(tp / nref, 6) as recall, round(2 * tp / (tp + nref), 6) as f_measure from c"
)
def w_compare_runs(spark, d):
    """Definitions changed one after the other: quality of each run."""
    prefix = lambda k: Blocking("standard", (KeySpec("prefix", {"cols": "text", "k": k}),))
    runs = [("prefix8", prefix(8)), ("prefix8+suffix8", TWO_KEYS), ("prefix3", prefix(3))]
    runs += [(f"neighborhood-{w}", Blocking("neighborhood", (KeySpec("attribute", {"cols": "text"}),), params={"window": w})) for w in (2, 5, 10, 20)]
    results = [(name, execute(spark, single_key(d, blocking=b)).matches) for name, b in runs]
    return rounded(quality.compare_runs(results, staged(m.reference(spark, d), "reference")))


@query(f"with {m.BDM}, {m.STATS} select block_key, n, pairs from st order by pairs desc, block_key limit 20")
def w_skew_blocks(spark, d):
    """The largest blocks."""
    stats = distribution.block_stats(distribution.block_distribution(documents(spark, d), m.prefix3()))
    return stats.withColumn("pairs", F.col("pairs").cast("long")).orderBy(F.desc("pairs"), "block_key").limit(20)


@query(f"with {m.BDM}, {m.STATS}, b as (select *, row_number() over (order by block_key) - 1 as no from st) select cast(no % 8 as integer) as reducer, cast(sum(pairs) as bigint) as pairs_planned from b group by 1")
def w_load_none(spark, d):
    """Comparisons of each reducer without balancing (blocks dealt out by number)."""
    blocks = distribution.enumerate_blocks(distribution.block_stats(distribution.block_distribution(documents(spark, d), m.prefix3())))
    return blocks.groupBy((F.col("block_no") % 8).cast("int").alias("reducer")).agg(F.sum("pairs").cast("long").alias("pairs_planned"))


@query()
def w_load_none_hash(spark, d):
    """The same by Spark's own placement, counted where the pairs are made."""
    return balancing.actual_load(balancing.unbalanced_pairs(documents(spark, d), m.prefix3(), 8))


@query(f"with {m.TASKS} select count(*) filter (i is null) as whole_blocks, count(*) filter (i = j) as sub_blocks, count(*) filter (i < j) as products, cast(sum(cmp) as bigint) as pairs from tasks")
def w_load_split(spark, d):
    """Match tasks by type."""
    tasks = balancing.plan_match_tasks(distribution.block_distribution(documents(spark, d), m.prefix3()), 8)
    return tasks.agg(F.count_if(F.expr("i is null")).alias("whole_blocks"), F.count_if(F.expr("i = j")).alias("sub_blocks"), F.count_if(F.expr("i < j")).alias("products"), F.sum("cmp").alias("pairs"))


def _study(spark, d, partitions: int = 4):
    """The distribution of documents by their first 3 characters, once for each number of reducers."""
    bdm = distribution.block_distribution(documents(spark, d, partitions), m.prefix3())
    return bdm.select("*", F.explode(F.array(*(F.lit(r) for r in (2, 4, 8, 16, 32)))).alias("reducers")).withColumn("case", F.col("reducers"))


DEALT = "cast(('0x' || substr(md5(block_key), 1, 8)) as bigint) % r"


def study_sql(bdm: str) -> str:
    """Imbalance of blocks dealt out by hash, and of the greedy plan, over rows bdm(c, r, block_key, part_no, n)."""
    return (
        f"with recursive {bdm}, st as (select c, r, block_key, sum(n) as n, sum(n) * (sum(n) - 1) // 2 as pairs from bdm group by 1, 2, 3), tot as (select c, sum(pairs) as total from st group by 1), "
        f"dealt as (select c, r, {DEALT} as q, sum(pairs) as l from st where pairs > 0 group by 1, 2, 3), "
        "t as (select st.c, r, pairs as cmp from st join tot using (c) where pairs > 0 and pairs * r <= total union all "
        "select a.c, a.r, case when a.part_no = b.part_no then a.n * (a.n - 1) // 2 else a.n * b.n end from bdm a join bdm b on a.c = b.c and a.block_key = b.block_key and a.part_no <= b.part_no "
        "join st on st.c = a.c and st.block_key = a.block_key join tot on tot.c = a.c where st.pairs * a.r > total and (a.part_no < b.part_no or a.n > 1)), "
        f"{m.GREEDY} "
        "select c, 'none' as balance, cast(r as integer) as reducers, count(*) as busy, round(max(l) * r / sum(l), 4) as imbalance from dealt group by c, r union all "
        "select c, 'split', cast(len(loads) as integer), len(list_filter(loads, lambda x: x > 0)), round(list_max(loads) * len(loads) / list_sum(loads), 4) from last"
    )


@query(study_sql(f"{m.BDM.replace('bdm as', 'b0 as', 1)}, bdm as (select unnest([2, 4, 8, 16, 32]) as c, c as r, * from b0)").replace("select c, 'none' as balance", "select 'none' as balance").replace("select c, 'split'", "select 'split'"))
def w_scalability(spark, d):
    """Imbalance (largest over mean load) for several numbers of reducers, with and without balancing."""
    return balancing.plan_study(staged(_study(spark, d), "bdm")).drop("case").withColumn("imbalance", F.round("imbalance", 4))


@query()
def w_scalability_adaptive(spark, d):
    """The same with sub-blocks by block size."""
    out = None
    ents = staged(documents(spark, d).select("src", "eid", "part_no", m.prefix3().alias("k")), "keyed")
    bdm = staged(distribution.block_distribution(ents, F.col("k")), "bdm")
    for r in (2, 4, 8, 16, 32):
        fine = distribution.block_distribution(balancing.adaptive_parts(ents, F.col("k"), r, bdm=bdm), F.col("k"))
        fine = fine.select("*", F.lit(r).alias("reducers"), F.lit(r).alias("case"))
        out = fine if out is None else out.unionByName(fine)
    study = balancing.plan_study(staged(out, "fine")).where("balance = 'split'")
    return study.select("reducers", F.lit("adaptive").alias("balance"), "busy", F.round("imbalance", 4).alias("imbalance"))


SHARES = {s: [sum(math.exp(-s * j) for j in range(k + 1)) / sum(math.exp(-s * j) for j in range(100)) for k in range(99)] for s in (0.0, 0.2, 0.4, 0.6, 0.8, 1.0)}


def skewed_orders(spark, d, s: float):
    """``orders`` with keys of 100 blocks whose sizes fall as e^(-s k); key from the order number by cumulative shares."""
    return canonicalise(load(spark, d, "orders").withColumn("block_key", _skewed_key(SHARES[s])), "o_orderkey", ["block_key"])


def _skewed_key(cuts):
    u = F.pmod(F.col("o_orderkey") * 7919, F.lit(10007)) / 10007.0
    return F.size(F.filter(F.array(*(F.lit(c) for c in cuts)), lambda c: c <= u)).cast("string")


@query(
    study_sql(
        "o as (select o_orderkey as id, (o_orderkey * 7919 % 10007) / 10007.0 as u from orders), "
        + ", ".join(f"o{n} as (select {s} as c, id, len(list_filter([{', '.join(map(repr, cuts))}]::double[], lambda x: x <= u)) as k from o)" for n, (s, cuts) in enumerate(SHARES.items()))
        + ", bdm as (" + " union all ".join(f"select cast(c as double) as c, 8 as r, cast(k as varchar) as block_key, id % 4 as part_no, count(*) as n from o{n} group by all" for n in range(len(SHARES))) + ")"
    ).replace("select c, 'none'", "select c as skew, 'none'")
)
def w_robustness(spark, d):
    """Imbalance on 8 reducers with and without balancing for several degrees of skew: all of them in one pass."""
    made = F.explode(F.array(*(F.struct(F.lit(s).alias("case"), _skewed_key(cuts).alias("k")) for s, cuts in SHARES.items()))).alias("x")
    ents = canonicalise(load(spark, d, "orders"), "o_orderkey", []).withColumnRenamed("eid", "o_orderkey").select("o_orderkey", "part_no", made)
    bdm = ents.groupBy("x.case", F.col("x.k").alias("block_key"), "part_no").agg(F.count("*").alias("n")).withColumn("reducers", F.lit(8))
    return balancing.plan_study(staged(bdm, "bdm")).withColumnRenamed("case", "skew").withColumn("imbalance", F.round("imbalance", 4))


@query()
def w_efficiency(spark, d, reducers: int = 8):
    """Planned comparisons, actual comparisons and time of each reducer for one workflow and its data, by strategy.

    The work of a pair is its 3-gram similarity. 'multipass' adds a second key, so fewer pairs are compared than planned.
    """
    grams = m.NGRAM.build()
    ents = documents(spark, d).select("src", "eid", "part_no", m.prefix3().alias("k"), m.prefix8().alias("k8"), m.suffix8().alias("s8"), grams.prepare(F.col("text")).alias("f"))
    ents = staged(ents, "features")
    key = F.col("k")
    parts = staged(balancing.adaptive_parts(ents, key, reducers), "parts")
    plain = distribution.block_stats(distribution.block_distribution(ents, key)).groupBy(F.pmod(F.hash("block_key"), F.lit(reducers)).alias("reducer")).agg(F.sum("pairs").cast("long").alias("pairs_planned"))
    runs = [("none", balancing.unbalanced_pairs(ents, key, reducers, keep=["f"]), plain)]
    for name, e in (("split", ents), ("adaptive", parts)):
        plan = balancing.assign_greedy(balancing.plan_match_tasks(staged(distribution.block_distribution(e, key), "bdm"), reducers), reducers)
        runs.append((name, balancing.execute_match_tasks(e, key, *plan, reducers, keep=["f"]), balancing.planned_load(*plan)))
    keys_ = multipass.key_array([F.col("k8"), F.col("s8")])
    copies = staged(balancing.multipass_copies(ents, keys_), "copies")
    plan = balancing.assign_greedy(balancing.plan_match_tasks(staged(distribution.block_distribution(copies, F.col("bkey")), "bdm"), reducers), reducers)
    runs.append(("multipass", balancing.balanced_multipass(ents, keys_, reducers, balance="split", keep=["f"]), balancing.planned_load(*plan)))
    out = None
    for name, pairs, planned in runs:
        measured = cluster.measured_load(pairs, grams.compare(F.col("left_f"), F.col("right_f")), reducers)
        row = cluster.load_report(planned, measured).select(F.lit(name).alias("balance"), "reducer", "pairs_planned", "pairs_actual", "millis")
        out = row if out is None else out.unionByName(row)
    return out


@query(f"{m.NAIVE.split('select a.id')[0]} select (select count(*) from k a join k b on a.p = b.p and a.k = b.k and a.id < b.id) as emitted, (select count(*) from ({m.DISTINCT.split(m.KEYED)[1]})) as distinct_pairs")
def w_redundancy(spark, d):
    return multipass.redundancy_report(documents(spark, d), multipass.key_array(m.three())).drop("saved")


@query(f"select count(*) as pairs from ({m.NAIVE})")
def w_redundancy_none(spark, d):
    return multipass.multipass_pairs(documents(spark, d), multipass.key_array(m.three()), redundancy="none").agg(F.count("*").alias("pairs"))


@query(f"select count(*) as pairs from ({m.DISTINCT})")
def w_redundancy_smallest_key(spark, d):
    return multipass.multipass_pairs(documents(spark, d), multipass.key_array(m.three())).agg(F.count("*").alias("pairs"))


@query("select c_custkey as left_id, s_suppkey as right_id from customer join supplier on c_nationkey = s_nationkey")
def w_link_customer_supplier(spark, d):
    c = canonicalise(load(spark, d, "customer"), "c_custkey", ["c_nationkey"])
    s = canonicalise(load(spark, d, "supplier"), "s_suppkey", ["s_nationkey"], src="S")
    return blocking.standard_link(c, s, keys.attribute("c_nationkey"), keys.attribute("s_nationkey"))


@query("select a.p_partkey as left_id, b.p_partkey as right_id from part a join part b on a.p_name = b.p_name and a.p_partkey % 2 = 0 and b.p_partkey % 2 = 1")
def w_link_part(spark, d):
    part = canonicalise(load(spark, d, "part"), "p_partkey", ["p_name"])
    key = keys.attribute("p_name")
    return balancing.split_link(part.where("eid % 2 = 0"), part.where("eid % 2 = 1"), key, key, 8).drop("reducer")


def _sn_found(window: int):
    def run(spark, d):
        pairs = neighborhood.neighborhood_pairs(documents(spark, d), F.lower("text"), window)
        ref = m.reference(spark, d)
        return pairs.agg(F.count("*").alias("pairs")).crossJoin(ref.join(pairs, ["left_id", "right_id"], "left_semi").agg(F.count("*").alias("found")))

    return run


for _w in (2, 5, 10, 20):
    query(f"with {m.GRAM_SQL.format(key=K8)}, {m.REFERENCE}, sn as (select * from ({m.sn_sql(_w)})) select (select count(*) from sn) as pairs, (select count(*) from ref join sn using (left_id, right_id)) as found", f"w_sn_{_w}")(_sn_found(_w))


@query(f"select (select count(*) from ({m.sn_sql(5)})) as exact, (select count(*) from ({m.sn_sql(5, 250)})) as isolated")
def w_sn_isolated(spark, d):
    """Pairs lost at partition boundaries."""
    ents = documents(spark, d)
    count = lambda name, **o: neighborhood.neighborhood_pairs(ents, F.lower("text"), 5, bucket_rows=250, **o).agg(F.count("*").alias(name))
    return count("exact").crossJoin(count("isolated", strategy="isolated"))


HOST = "lower(regexp_extract(url, '^[a-zA-Z]+://([^/?#]+)', 1))"


@query(f"select {HOST} as block_key, count(*) as n, count(*) * (count(*) - 1) // 2 as pairs from pages group by 1")
def w_pages_host(spark, d):
    pages = canonicalise(load(spark, d, "pages"), "page_id", ["url"])
    stats = distribution.block_stats(distribution.block_distribution(pages, keys.regexp_key("url", "^[a-zA-Z]+://([^/?#]+)")))
    return stats.withColumn("pairs", F.col("pairs").cast("long"))


@query(f"with k as (select conv_id * 1000 + turn as id, {K3} as k from conversations) select a.id as left_id, b.id as right_id from k a join k b on a.k = b.k and a.id < b.id")
def w_conversations(spark, d):
    turns = load(spark, d, "conversations").withColumn("id", F.col("conv_id") * 1000 + F.col("turn"))
    return blocking.standard_pairs(canonicalise(turns, "id", ["text"]), m.prefix3())


def _count_blocks(table: str, id_col: str, attrs: list[str], key):
    def run(spark, d):
        ents = canonicalise(load(spark, d, table), id_col, attrs)
        return balancing.split_pairs(ents, key(), 8).agg(F.count("*").alias("pairs"), F.bit_xor(F.col("left_id") * 1000003 + F.col("right_id")).alias("checksum"))

    return run


def _count_sql(table: str, id_: str, key: str) -> str:
    return f"with k as (select {id_} as id, {key} as k from {table}) select count(*) as pairs, bit_xor(a.id * 1000003 + b.id) as checksum from k a join k b on a.k = b.k and a.id < b.id"


query(_count_sql("part", "p_partkey", "substr(p_name, 1, 3)"), "w_part_blocks")(_count_blocks("part", "p_partkey", ["p_name"], lambda: keys.prefix("p_name", 3)))
query(_count_sql("orders", "o_orderkey", "substr(o_orderpriority, 1, 1) || strftime(o_orderdate, '%Y%m')"), "w_orders_blocks")(
    _count_blocks("orders", "o_orderkey", ["o_orderpriority", "o_orderdate"], lambda: keys.attribute([F.substring("o_orderpriority", 1, 1), F.date_format("o_orderdate", "yyyyMM")]))
)
query(_count_sql("(select l_orderkey * 8 + l_linenumber as id, * from lineitem)", "id", "l_partkey"), "w_lineitem_blocks")(
    lambda spark, d: balancing.split_pairs(
        canonicalise(load(spark, d, "lineitem").withColumn("id", F.col("l_orderkey") * 8 + F.col("l_linenumber")), "id", ["l_partkey"]), keys.attribute("l_partkey"), 8
    ).agg(F.count("*").alias("pairs"), F.bit_xor(F.col("left_id") * 1000003 + F.col("right_id")).alias("checksum"))
)


def _dirty(part):
    """A copy of each part with a rule-made error: the true partner has the same number."""
    name = F.col("p_name")
    dirty = F.when(F.col("p_partkey") % 3 == 0, F.concat(F.substring(name, 1, 4), F.substring(name, 6, 100))).when(F.col("p_partkey") % 3 == 1, F.upper(name)).otherwise(F.concat(name, F.lit(" x")))
    return part.withColumn("p_name", dirty)


@query(
    "with b as (select p_partkey as id, p_brand as k, p_name || ' ' || p_brand || ' ' || p_partkey as t from part), "
    "s as (select id, k, case id % 3 when 0 then substr(t, 1, 4) || substr(t, 6, 100) when 1 then upper(t) else t || ' x' end as t from b), "
    "x as (select id, k, list_distinct(list_transform(range(1, length(t) - 1), lambda i: substr(lower(t), i, 3))) as g from b), "
    "y as (select id, k, list_distinct(list_transform(range(1, length(t) - 1), lambda i: substr(lower(t), i, 3))) as g from s), "
    f"res as (select a.id as l, b.id as r from x a join y b on a.k = b.k where {m.JACCARD} > 0.7), c as (select count(*) filter (l = r) as tp, count(*) as nres, (select count(*) from part) as nref from res) "
    "select tp, nres - tp as fp, nref - tp as fn, round(tp / nres, 6) as precision, round(tp / nref, 6) as recall, round(2 * tp / (nres + nref), 6) as f_measure from c"
)
def w_dirty_parts(spark, d):
    """Linking to constructed dirty copies, where the truth is known and not defined by the metric."""
    base = load(spark, d, "part").withColumn("p_name", F.concat_ws(" ", "p_name", "p_brand", F.col("p_partkey").cast("string")))
    ctx = {"sources": {"R": base.select("p_partkey", "p_name", "p_brand"), "S": _dirty(base).select("p_partkey", "p_name", "p_brand")}}
    w = Workflow("dirty", (Source("", "p_partkey", name="R"), Source("", "p_partkey", name="S")), Blocking("standard", (KeySpec("attribute", {"cols": "p_brand"}),), balance="adaptive"), Matching((Matcher("name", "p_name", "ngram"),), threshold=0.7))
    truth = base.select(F.col("p_partkey").alias("left_id"), F.col("p_partkey").alias("right_id"))
    return rounded(quality.match_quality(execute(spark, w, ctx).matches, truth))


@query(f"with {m.KEYED}, {m.GRAM_SQL.format(key=K8)}, p as (select distinct a.id as l, b.id as r from k a join k b on a.p = b.p and a.k = b.k and a.id < b.id where a.p < 2) select l as left_id, r as right_id from p join g a on a.id = l join g b on b.id = r where {m.JACCARD} > 0.8")
def w_balanced_multipass(spark, d):
    """A workflow of two keys on balanced tasks."""
    two = Blocking("multipass", TWO_KEYS.keys, balance="adaptive")
    return execute(spark, single_key(d, blocking=two)).matches.select("left_id", "right_id")


@query(m._quality_sql(BLOCK8))
def w_match_quality(spark, d):
    """Quality as a job after the workflow, on a shared context."""

    def measure(spark, ctx):
        ctx["quality"] = rounded(quality.match_quality(ctx["matches"], m.reference(spark, d)))
        return ctx

    return execute(spark, single_key(d, post=(measure,))).context["quality"]

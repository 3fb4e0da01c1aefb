"""Queries of the methods: blocking, neighborhood, distribution, balancing, similarity, decision, quality."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spark_er.functions import keys, tfidf
from spark_er.functions.similarity import Matcher, score
from spark_er.operators import balancing, blocking, components, decision, distribution, multipass, neighborhood, quality
from spark_er.operators.classes import binned_pairs, class_pairs
from spark_er.operators.setjoin import similar_counts, similar_texts
from spark_er.operators.tiles import Grams, Vectors, tile_scores
from spark_er.sources.shared import staged
from spark_er.sources.tables import canonicalise, load

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def register(f: Query) -> Query:
        QUERIES[name or f.__name__] = f
        if sql:
            SQL[name or f.__name__] = sql
        return f

    return register


def documents(spark: SparkSession, d: str, m: int = 4) -> DataFrame:
    return canonicalise(load(spark, d, "documents"), "doc_id", ["text", "lang", "source", "n_chars"], partitions=m)


def benchmark(spark: SparkSession, d: str) -> DataFrame:
    return canonicalise(load(spark, d, "benchmark"), "item_id", ["text"], src="S")


# Columns exist only inside a session, so keys are made when they are asked for.
def prefix3():
    return keys.prefix("text", 3)


def prefix8():
    return keys.prefix("text", 8)


def suffix8():
    return keys.suffix("text", 8)


def three():
    return [prefix8(), suffix8(), keys.attribute(["lang", F.floor(F.col("n_chars") / 50)])]


NGRAM = Matcher("ngram", "text", "ngram", params={"n": 3})

K3, K8, S8, LL = "lower(substr(text,1,3))", "lower(substr(text,1,8))", "lower(right(text,8))", "lang || chr(31) || (n_chars // 50)"


def pairs_sql(key: str, table: str = "documents", id_: str = "doc_id") -> str:
    return f"with k as (select {id_} as id, {key} as k from {table}) select a.id as left_id, b.id as right_id from k a join k b on a.k = b.k and a.id < b.id"


KEYED = f"k as (select doc_id as id, 0 as p, {K8} as k from documents union all select doc_id, 1, {S8} from documents union all select doc_id, 2, {LL} from documents)"
NAIVE = f"with {KEYED} select a.id as left_id, b.id as right_id from k a join k b on a.p = b.p and a.k = b.k and a.id < b.id"
DISTINCT = NAIVE.replace("select a.id as left_id", "select distinct a.id as left_id", 1)
LINK3 = f"select d.doc_id as left_id, b.item_id as right_id from documents d join benchmark b on lower(substr(d.text,1,3)) = lower(substr(b.text,1,3))"
ORDERED = "r as (select doc_id as id, row_number() over (order by lower(text), doc_id) - 1 as n from documents)"


def sn_sql(window: int, bucket: int | None = None) -> str:
    same = f" and a.n // {bucket} = b.n // {bucket}" if bucket else ""
    return f"with {ORDERED} select least(a.id, b.id) as left_id, greatest(a.id, b.id) as right_id from r a join r b on b.n - a.n between 1 and {window - 1}{same}"


GRAM_SQL = "g as (select doc_id as id, case when length(t) = 0 then [] when length(t) <= 3 then [t] else list_distinct(list_transform(range(1, length(t) - 1), lambda i: substr(t, i, 3))) end as g, k from (select doc_id, lower(text) as t, {key} as k from documents))"


INTER = "len(list_intersect(a.g, b.g))"
JACCARD = f"({INTER} / (len(a.g) + len(b.g) - {INTER}))"
REFERENCE = (
    "n as (select id, len(g) as s from g), u as (select id, s, hash(unnest(g)) as t from g join n using (id)), "
    "o as (select a.id as l, b.id as r, count(*) as c, any_value(a.s + b.s) as z from u a join u b on a.t = b.t and a.id < b.id and a.s > 0.8 * b.s and b.s > 0.8 * a.s group by 1, 2), "
    "ref as (select l as left_id, r as right_id from o where c / (z - c) > 0.8)"
)


# --- blocking -------------------------------------------------------------------------------------------------


@query(pairs_sql(K3))
def m_standard_pairs(spark, d):
    return blocking.standard_pairs(documents(spark, d), prefix3())


@query(LINK3)
def m_standard_link(spark, d):
    return blocking.standard_link(documents(spark, d), benchmark(spark, d), prefix3(), prefix3())


@query("select a.item_id as left_id, b.item_id as right_id from benchmark a join benchmark b on a.item_id < b.item_id")
def m_cartesian(spark, d):
    return blocking.cartesian_pairs(benchmark(spark, d))


def _multipass(how: str) -> Query:
    return lambda spark, d: multipass.multipass_pairs(documents(spark, d), multipass.key_array(three()), redundancy=how)


query(NAIVE, "m_multipass_naive")(_multipass("none"))
query(DISTINCT, "m_multipass_smallest_key")(_multipass("smallest_key"))
query(DISTINCT, "m_multipass_min_common")(_multipass("min_common"))
query(DISTINCT, "m_multipass_distinct")(_multipass("distinct"))


def least_key_pairs(ents: DataFrame, key_set) -> DataFrame:
    """``left_id, right_id, bkey``: each pair once, in the block of its least common key."""
    each = multipass.emit(ents, multipass.key_array([key_set], shared_namespace=True, sets=True))
    a = each.select("bkey", F.col("eid").alias("left_id"), F.col("smaller").alias("sa"))
    b = each.select("bkey", F.col("eid").alias("right_id"), F.col("smaller").alias("sb"))
    return a.join(b, "bkey").where("left_id < right_id and not arrays_overlap(sa, sb)").select("left_id", "right_id", "bkey")


@query(
    "with k as (select o_orderkey as id, o_custkey || '|' || strftime(o_orderdate, '%Y%m') as k from orders union select o_orderkey, o_custkey || '|' || o_orderpriority from orders) "
    "select a.id as left_id, b.id as right_id, min(a.k) as bkey from k a join k b on a.k = b.k and a.id < b.id group by 1, 2"
)
def m_example_two_entities(spark, d):
    """Orders of a customer by month and by priority: two that share both keys are compared once, in the block of the lesser key."""
    orders = canonicalise(load(spark, d, "orders"), "o_orderkey", ["o_custkey", "o_orderdate", "o_orderpriority"])
    return least_key_pairs(orders, F.array(*(F.concat_ws("|", keys.attribute("o_custkey"), k) for k in (keys.date_key("o_orderdate"), keys.attribute("o_orderpriority")))))


@query(
    "with w as (select distinct doc_id as id, unnest(string_split_regex(lower(text), '\\s+')) as k from documents), r as (select k from w where k <> '' group by 1 having count(*) between 2 and 5) "
    "select distinct a.id as left_id, b.id as right_id from w a join w b on a.k = b.k and a.id < b.id join r on r.k = a.k"
)
def m_token_keys(spark, d):
    """Sets of keys: the rare words of the whole text."""
    ents = multipass.with_rare_keys(documents(spark, d), keys.token_keys("text"), 5)
    return multipass.multipass_pairs(ents, F.col("rare"))


@query(
    f"with {KEYED}, {KEYED.replace('k as', 's as', 1).replace('doc_id', 'item_id').replace('documents', 'benchmark').replace(LL, 'chr(0)')} "
    "select distinct k.id as left_id, s.id as right_id from k join s on k.p = s.p and k.k = s.k"
)
def m_multipass_link(spark, d):
    """Two sources under two keys each."""
    return multipass.multipass_pairs(documents(spark, d), multipass.key_array(three()[:2]), right=benchmark(spark, d), right_keys=multipass.key_array(three()[:2]))


# --- sorted neighborhood --------------------------------------------------------------------------------------


def _sn(window: int, **options) -> Query:
    return lambda spark, d: neighborhood.neighborhood_pairs(documents(spark, d), F.lower("text"), window, **options)


query(sn_sql(5), "m_sn_exact")(_sn(5))
query(sn_sql(5), "m_sn_replicated")(_sn(5, bucket_rows=100))
query(sn_sql(5), "m_sn_second_pass")(_sn(5, bucket_rows=100, strategy="second_pass"))
query(sn_sql(5, 250), "m_sn_isolated")(_sn(5, bucket_rows=250, strategy="isolated"))


@query(
    "with u as (select 'R' as src, doc_id as id, lower(text) as k from documents union all select 'S', item_id, lower(text) from benchmark), "
    "r as (select src, id, row_number() over (order by k, src, id) as n from u) "
    "select case when a.src = 'R' then a.id else b.id end as left_id, case when a.src = 'R' then b.id else a.id end as right_id "
    "from r a join r b on b.n - a.n between 1 and 9 and a.src <> b.src"
)
def m_sn_link(spark, d):
    return neighborhood.neighborhood_link(documents(spark, d), benchmark(spark, d), F.lower("text"), 10, bucket_rows=100)


@query(
    "with r as (select doc_id as id, row_number() over (order by lower(text), doc_id) as n, row_number() over (order by lower(right(text, 20)), doc_id) as m from documents) "
    "select least(a.id, b.id) as left_id, greatest(a.id, b.id) as right_id from r a join r b on a.id < b.id and (abs(a.n - b.n) < 5 or abs(a.m - b.m) < 5)"
)
def m_sn_multipass(spark, d):
    return neighborhood.multipass_neighborhood(documents(spark, d), [F.lower("text"), F.lower(F.right("text", F.lit(20)))], 5, bucket_rows=100)


@query("with r as (select row_number() over (order by lower(text), doc_id) - 1 as n from documents) select cast(n // 100 as bigint) as bucket, count(*) as n, cast(sum(least(n, 4)) as bigint) as pairs from r group by 1")
def m_sn_load(spark, d):
    """Entities and comparisons of each rank bucket: equal, whatever the keys."""
    return neighborhood.neighborhood_load(documents(spark, d), F.lower("text"), 5, bucket_rows=100)


# --- analysis -------------------------------------------------------------------------------------------------

BDM = f"bdm as (select {K3} as block_key, cast(doc_id % 4 as integer) as part_no, count(*) as n from documents group by 1, 2)"
STATS = "st as (select block_key, cast(sum(n) as bigint) as n, cast(sum(n) * (sum(n) - 1) / 2 as bigint) as pairs from bdm group by 1)"


@query(f"with {BDM} select * from bdm")
def m_bdm(spark, d):
    return distribution.block_distribution(documents(spark, d), prefix3())


@query(f"with {BDM} select block_key, {', '.join(f'cast(coalesce(sum(n) filter (part_no = {p}), 0) as bigint) as p{p}' for p in range(4))} from bdm group by 1")
def m_bdm_matrix(spark, d):
    return distribution.distribution_matrix(distribution.block_distribution(documents(spark, d), prefix3()), 4)


@query(
    "select k as block_key, cast(p as integer) as part_no, cast(sum(l) as bigint) as n_left, cast(sum(r) as bigint) as n_right from "
    f"(select {K3} as k, doc_id % 4 as p, 1 as l, 0 as r from documents union all select {K3}, item_id % 4, 0, 1 from benchmark) group by 1, 2"
)
def m_bdm_two_source(spark, d):
    return distribution.block_distribution_linked(documents(spark, d), benchmark(spark, d), prefix3(), prefix3())


@query(f"with {BDM}, {STATS} select * from st")
def m_block_stats(spark, d):
    return distribution.block_stats(distribution.block_distribution(documents(spark, d), prefix3())).withColumn("pairs", F.col("pairs").cast("long"))


@query(
    f"with {BDM}, {STATS} select block_key, n, pairs, row_number() over (order by block_key) - 1 as block_no, "
    "cast(coalesce(sum(pairs) over (order by block_key rows between unbounded preceding and 1 preceding), 0) as bigint) as pair_offset from st"
)
def m_enumerate_blocks(spark, d):
    out = distribution.enumerate_blocks(distribution.block_stats(distribution.block_distribution(documents(spark, d), prefix3())))
    return out.withColumns({c: F.col(c).cast("long") for c in ("pairs", "pair_offset", "block_no")})


@query(f"select {K3} as block_key, cast(doc_id % 4 as integer) as part_no, doc_id as eid, row_number() over (partition by {K3} order by doc_id % 4, doc_id) - 1 as pos from documents")
def m_enumerate_entities(spark, d):
    ents = documents(spark, d)
    return distribution.enumerate_entities(ents, prefix3(), staged(distribution.block_distribution(ents, prefix3()), "bdm")).withColumn("pos", F.col("pos").cast("long"))


@query(
    f"with e as (select doc_id as id, {K3} as k, row_number() over (partition by {K3} order by doc_id % 4, doc_id) as i from documents) "
    "select least(a.id, b.id) as left_id, greatest(a.id, b.id) as right_id, row_number() over (order by a.k, a.i, b.i) - 1 as pair_no from e a join e b on a.k = b.k and a.i < b.i"
)
def m_enumerate_pairs(spark, d):
    """The number of every pair, from the enumeration alone."""
    ents = documents(spark, d)
    bdm = staged(distribution.block_distribution(ents, prefix3()), "bdm")
    blocks = distribution.enumerate_blocks(distribution.block_stats(bdm))
    rows = staged(distribution.enumerate_entities(ents, prefix3(), bdm).join(blocks, "block_key"), "positions")
    a = rows.select("block_key", "n", "pair_offset", F.col("eid").alias("a"), F.col("pos").alias("i"))
    b = rows.select("block_key", F.col("eid").alias("b"), F.col("pos").alias("j"))
    number = F.col("pair_offset") + distribution.pair_no(F.col("i"), F.col("j"), F.col("n"))
    return a.join(b, "block_key").where("i < j").select(F.least("a", "b").alias("left_id"), F.greatest("a", "b").alias("right_id"), number.cast("long").alias("pair_no"))


@query(
    f"with {BDM}, {STATS} select count(*) as blocks, cast(sum(n) as bigint) as entities, cast(sum(pairs) as bigint) as pairs, max(n) as largest, "
    "round(max(pairs) / sum(pairs), 6) as largest_share, round(stddev_pop(n) / avg(n), 6) as variation, "
    "round((select sum((2 * i - 1) * n) / (count(*) * sum(n)) - 1 from (select n, row_number() over (order by n) as i from st)), 6) as gini from st"
)
def m_skew_report(spark, d):
    out = distribution.skew_report(distribution.block_stats(distribution.block_distribution(documents(spark, d), prefix3())))
    return out.withColumn("pairs", F.col("pairs").cast("long")).withColumns({c: F.round(c, 6) for c in ("largest_share", "variation", "gini")})


# --- balancing ------------------------------------------------------------------------------------------------

TASKS = (
    f"{BDM}, {STATS}, lim as (select sum(pairs) / 8.0 as l from st), "
    "tasks as (select block_key, cast(null as integer) as i, cast(null as integer) as j, pairs as cmp from st, lim where pairs <= l and pairs > 0 union all "
    "select a.block_key, a.part_no, b.part_no, case when a.part_no = b.part_no then a.n * (a.n - 1) // 2 else a.n * b.n end from bdm a join bdm b on a.block_key = b.block_key and a.part_no <= b.part_no "
    "join st on st.block_key = a.block_key, lim where st.pairs > l and (a.part_no < b.part_no or a.n > 1))"
)


@query(f"with {TASKS} select * from tasks")
def m_match_tasks(spark, d):
    return balancing.plan_match_tasks(distribution.block_distribution(documents(spark, d), prefix3()), 8)


@query(pairs_sql(K3))
def m_split_pairs(spark, d):
    return balancing.split_pairs(documents(spark, d), prefix3(), 8).drop("reducer")


@query(LINK3)
def m_split_link(spark, d):
    return balancing.split_link(documents(spark, d), benchmark(spark, d), prefix3(), prefix3(), 8).drop("reducer")


@query(pairs_sql(K3))
def m_adaptive_pairs(spark, d):
    return balancing.adaptive_pairs(documents(spark, d), prefix3(), 8).drop("reducer")


@query(pairs_sql(K3))
def m_unbalanced_pairs(spark, d):
    return balancing.unbalanced_pairs(documents(spark, d), prefix3(), 8).drop("reducer")


@query(LINK3)
def m_adaptive_link(spark, d):
    return balancing.adaptive_link(documents(spark, d), benchmark(spark, d), prefix3(), prefix3(), 8).drop("reducer")


@query(LINK3)
def m_unbalanced_link(spark, d):
    return balancing.unbalanced_pairs(documents(spark, d), prefix3(), 8, right=benchmark(spark, d), right_key=prefix3()).drop("reducer")


@query(LINK3)
def m_pair_range_link(spark, d):
    return balancing.pair_range_link(documents(spark, d), benchmark(spark, d), prefix3(), prefix3(), 8).drop("reducer")


@query()
def m_aqe_load(spark, d):
    """Spark's own baseline: comparisons in the busiest of its join's partitions, which it cuts by bytes."""
    load_ = balancing.actual_load(balancing.aqe_pairs(documents(spark, d), prefix3()))
    return load_.agg(F.count("*").alias("partitions"), F.sum("pairs_actual").alias("pairs"), F.max("pairs_actual").alias("largest"))


@query(DISTINCT)
def m_balanced_multipass(spark, d):
    """Several keys on balanced tasks, each pair once."""
    return balancing.balanced_multipass(documents(spark, d), multipass.key_array(three()), 8).drop("reducer")


@query(DISTINCT)
def m_split_multipass(spark, d):
    return balancing.balanced_multipass(documents(spark, d), multipass.key_array(three()), 8, balance="split").drop("reducer")


@query(SQL["m_multipass_link"])
def m_balanced_multipass_link(spark, d):
    keys_ = multipass.key_array(three()[:2])
    return balancing.balanced_multipass(documents(spark, d), keys_, 8, right=benchmark(spark, d), right_keys=keys_).drop("reducer")


@query("select a.item_id as left_id, b.item_id as right_id from benchmark a join benchmark b on a.item_id < b.item_id")
def m_split_cartesian(spark, d):
    """All pairs without a key: one constant block, split."""
    return balancing.split_pairs(benchmark(spark, d), keys.constant_key(), 8).drop("reducer")


@query(pairs_sql(K3))
def m_pair_range_pairs(spark, d):
    return balancing.pair_range_pairs(documents(spark, d), prefix3(), 8).drop("reducer")


@query(
    f"with {BDM}, {STATS}, t as (select cast(sum(pairs) as bigint) as p from st) "
    "select cast(r as integer) as reducer, cast(ceil(p * (r + 1) / 8) - ceil(p * r / 8) as bigint) as pairs_actual from t, range(8) as x(r)"
)
def m_pair_range_load(spark, d):
    return balancing.actual_load(balancing.pair_range_pairs(documents(spark, d), prefix3(), 8))


def _greedy(spark, d, m: int = 4, r: int = 8):
    bdm = staged(distribution.block_distribution(documents(spark, d, m), prefix3()), "bdm")
    return balancing.assign_greedy(balancing.plan_match_tasks(bdm, r), r)


# greedy assignment of the rows of t(c, r, cmp): case, reducers, comparisons
GREEDY = (
    "nt as (select c, r, cmp, row_number() over (partition by c order by cmp desc) as n from t), "
    "gr(c, n, loads) as (select distinct c, cast(0 as bigint), list_transform(range(r), lambda x: cast(0 as bigint)) from nt union all "
    "select gr.c, nt.n, list_transform(loads, lambda x, k: case when k = list_position(loads, list_min(loads)) then x + cast(cmp as bigint) else x end) from gr join nt on nt.c = gr.c and nt.n = gr.n + 1), "
    "last as (select c, arg_max(loads, n) as loads from gr group by 1)"
)


@query(f"with recursive {TASKS}, t as (select 0 as c, 8 as r, cmp from tasks), {GREEDY}, o as (select unnest(list_reverse_sort(loads)) as pairs_planned, generate_subscripts(loads, 1) - 1 as reducer from last) select cast(reducer as integer) as reducer, pairs_planned, pairs_planned as pairs_actual from o")
def m_greedy_load(spark, d):
    """Planned and executed comparisons of each reducer."""
    plan = _greedy(spark, d)
    done = balancing.execute_match_tasks(documents(spark, d), prefix3(), *plan, 8)
    return balancing.planned_load(*plan).drop("tasks").join(balancing.actual_load(done), "reducer", "left")


@query(
    f"with {KEYED}, e as (select *, cast(id % 4 as integer) as part from k), b as (select p, k, part, count(*) as n from e group by 1, 2, 3), st as (select p, k, sum(n) as n, sum(n) * (sum(n) - 1) / 2 as pairs from b group by 1, 2), "
    "lim as (select sum(pairs) / 8.0 as l from st), "
    "tk as (select p, k, -1 as i, -1 as j, pairs as planned from st, lim where pairs <= l and pairs > 0 union all "
    "select a.p, a.k, a.part, b.part, case when a.part = b.part then a.n * (a.n - 1) // 2 else a.n * b.n end from b a join b on a.p = b.p and a.k = b.k and a.part <= b.part "
    "join st on st.p = a.p and st.k = a.k, lim where st.pairs > l and (a.part < b.part or a.n > 1)), "
    "em as (select a.p, a.k, a.part as pa, b.part as pb, row_number() over (partition by a.id, b.id order by a.p, a.k) as nth from e a join e b on a.p = b.p and a.k = b.k and a.id < b.id), "
    "ac as (select em.p, em.k, case when st.pairs > l then least(pa, pb) else -1 end as i, case when st.pairs > l then greatest(pa, pb) else -1 end as j, count(*) as pairs_actual from em join st on st.p = em.p and st.k = em.k, lim where nth = 1 group by all) "
    "select cast(p as integer) as pass, k as key, cast(i as integer) as i, cast(j as integer) as j, cast(planned as bigint) as pairs_planned, coalesce(pairs_actual, 0) as pairs_actual from tk left join ac using (p, k, i, j)"
)
def m_actual_load_multipass(spark, d):
    """Comparisons of each match task before and after redundant pairs fall out."""
    return balancing.multipass_task_load(documents(spark, d), multipass.key_array(three()), 8)


@query(
    f"with recursive {TASKS}, t as (select 0 as c, 8 as r, cmp from tasks), {GREEDY} select len(list_filter(loads, lambda x: x > 0)) as busy, cast(list_max(loads) as double) as largest, "
    "list_sum(loads) / 8 as mean, round(list_max(loads) * 8 / list_sum(loads), 6) as imbalance from last"
)
def m_load_summary(spark, d):
    """The planned load in one row."""
    return balancing.load_summary(balancing.planned_load(*_greedy(spark, d)), "pairs_planned", 8).withColumn("imbalance", F.round("imbalance", 6))


@query(
    f"with {TASKS}, rd as (select n as x from tasks join st using (block_key) where i is null union all select n from tasks join bdm on bdm.block_key = tasks.block_key and part_no = i union all "
    "select n from tasks join bdm on bdm.block_key = tasks.block_key and part_no = j where i < j), e as (select cast(sum(n) as bigint) as entities from st where block_key in (select block_key from tasks)) "
    "select entities, cast((select sum(x) from rd) as bigint) as records, round((select sum(x) from rd) / entities, 6) as replication from e"
)
def m_replication(spark, d):
    """What splitting costs in records."""
    bdm = staged(distribution.block_distribution(documents(spark, d), prefix3()), "bdm")
    return balancing.replication(bdm, 8).withColumn("replication", F.round("replication", 6))


# --- similarity, decision, quality ----------------------------------------------------------------------------


def _scored(spark, d, matchers=(NGRAM,)):
    ents = documents(spark, d).select("src", "eid", "part_no", prefix8().alias("bkey"), *(m.build().prepare(F.col(m.attr)).alias(f"f_{m.name}") for m in matchers))
    pairs = blocking.standard_pairs(ents, F.col("bkey"), keep=[f"f_{m.name}" for m in matchers])
    return score(pairs, matchers)


def _gram_scores(spark, d, sim: str = "jaccard", above: float | None = None, name: str = "sim_ngram") -> DataFrame:
    """Pairs of a block by their 3-grams, in tiles."""
    rows = documents(spark, d).select("eid", prefix8().alias("bkey"), F.lower("text").alias("text"))
    return tile_scores(rows, Grams(NGRAM.params["n"], sim, above)).withColumnRenamed("sim", name)


@query(f"with {GRAM_SQL.format(key=K8)} select a.id as left_id, b.id as right_id, round({JACCARD}, 6) as sim_ngram from g a join g b on a.k = b.k and a.id < b.id")
def m_ngram_jaccard(spark, d):
    return _gram_scores(spark, d).withColumn("sim_ngram", F.round("sim_ngram", 6))




def _set_metric(sim: str) -> Query:
    return lambda spark, d: _gram_scores(spark, d, sim, name="sim_s").withColumn("sim_s", F.round("sim_s", 6))


for _sim, _sql in (("dice", f"2 * {INTER} / (len(a.g) + len(b.g))"), ("overlap", f"{INTER} / least(len(a.g), len(b.g))"), ("cosine", f"{INTER} / sqrt(len(a.g) * len(b.g))")):
    query(f"with {GRAM_SQL.format(key=K8)} select a.id as left_id, b.id as right_id, round({_sql}, 6) as sim_s from g a join g b on a.k = b.k and a.id < b.id", f"m_ngram_{_sim}")(_set_metric(_sim))


WORDS = "w as (select doc_id as id, unnest(string_split_regex(lower(text), '\\s+')) as term from documents), tw as (select * from w where term <> '')"
IDF = "idf as (select term, count(distinct id) as df, ln((select count(*) from documents) / count(distinct id)) as idf from tw group by 1)"


@query(f"with {WORDS}, {IDF} select term, df, round(idf, 6) as idf from idf")
def m_term_weights(spark, d):
    return tfidf.term_weights(documents(spark, d), "text").withColumn("idf", F.round("idf", 6))


@query(
    f"with {WORDS}, {IDF}, tf as (select id, term, count(*) as c from tw group by 1, 2), v as (select id, term, c * idf as x from tf join idf using (term) where idf > 0), "
    f"nv as (select id, term, x / sqrt(sum(x * x) over (partition by id)) as x from v), k as (select doc_id as id, {K8} as k from documents), "
    "p as (select a.id as l, b.id as r from k a join k b on a.k = b.k and a.id < b.id) "
    "select l as left_id, r as right_id, round(coalesce((select sum(a.x * b.x) from nv a join nv b on a.term = b.term where a.id = l and b.id = r), 0), 5) as sim_tfidf from p"
)
def m_tfidf_cosine(spark, d):
    return cosine_scores(spark, d).withColumn("sim_tfidf", F.round("sim_tfidf", 5))


def cosine_scores(spark, d, above: float | None = None, name: str = "sim_tfidf", **weighting) -> DataFrame:
    """Pairs of a block by the cosine of their term vectors, in tiles."""
    ents = documents(spark, d)
    tokens = {k: v for k, v in weighting.items() if k != "idf"}
    vectors = tfidf.term_vectors(ents, "text", tfidf.term_weights(ents, "text", **weighting), **tokens)
    elements = F.transform(F.map_keys("vector"), lambda t: F.xxhash64(t))
    rows = ents.select("eid", prefix8().alias("bkey")).where("bkey is not null").join(vectors, "eid").select("eid", "bkey", elements.alias("elements"), F.map_values("vector").alias("weights"))
    return tile_scores(staged(rows, "vectors"), Vectors(above)).withColumnRenamed("sim", name)


LEN_RATIO = Matcher("ratio", "text", "length_ratio", weight=1.0)


@query(
    f"with {GRAM_SQL.format(key=K8)}, s as (select a.id as left_id, b.id as right_id, (3 * {JACCARD} + least(x.n_chars, y.n_chars) / greatest(x.n_chars, y.n_chars)) / 4 as score "
    "from g a join g b on a.k = b.k and a.id < b.id join (select doc_id, length(text) as n_chars from documents) x on x.doc_id = a.id join (select doc_id, length(text) as n_chars from documents) y on y.doc_id = b.id) "
    "select left_id, right_id, round(score, 6) as score from s where score > 0.75"
)
def m_threshold_weighted(spark, d):
    scored = _scored(spark, d, matchers=[NGRAM, LEN_RATIO])
    return decision.ThresholdClassifier({"ngram": 3.0, "ratio": 1.0}, 0.75).apply(scored, bounded=True).select("left_id", "right_id", F.round("score", 6).alias("score"))




def reference(spark, d) -> DataFrame:
    """All pairs of documents above 0.8 by 3-grams."""
    return similar_texts(documents(spark, d).select("eid", F.lower("text").alias("text")), NGRAM.params["n"], 0.8)


@query(f"with {GRAM_SQL.format(key=K8)}, {REFERENCE} select * from ref")
def m_reference_result(spark, d):
    return reference(spark, d)




def _quality_sql(result: str) -> str:
    return (
        f"with {GRAM_SQL.format(key=K8)}, {REFERENCE}, res as ({result}), "
        "c as (select (select count(*) from res join ref using (left_id, right_id)) as tp, (select count(*) from res) as nres, (select count(*) from ref) as nref) "
        "select tp, nres - tp as fp, nref - tp as fn, round(tp / nullif(nres, 0), 6) as precision, round(tp / nullif(nref, 0), 6) as recall, round(2 * tp / nullif(nres + nref, 0), 6) as f_measure from c"
    )


def rounded(df: DataFrame) -> DataFrame:
    return df.withColumns({c: F.round(c, 6) for c in ("precision", "recall", "f_measure")})


def _key_counts(ents: DataFrame) -> DataFrame:
    """``candidates, found, ref`` of the first 8 characters as a key against the reference: counted where the reference's pairs are made, as no pair has to be kept."""
    rows = ents.select("eid", F.lower("text").alias("text"), prefix8().alias("bkey"))
    sizes = rows.where("bkey is not null").groupBy("bkey").agg(F.count("*").alias("n"))
    candidates = sizes.agg(F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0)).alias("candidates"))
    return candidates.crossJoin(similar_counts(rows, NGRAM.params["n"], 0.8).select("found", F.col("pairs").alias("ref")))


@query(_quality_sql("select a.id as left_id, b.id as right_id from g a join g b on a.k = b.k and a.id < b.id"))
def m_quality(spark, d):
    """Quality of blocks taken for matches as they are: full recall of the key, low precision."""
    return rounded(quality.counted_quality(_key_counts(documents(spark, d))))




@query(
    f"with {GRAM_SQL.format(key=K8)}, {REFERENCE}, cand as (select a.id as left_id, b.id as right_id from g a join g b on a.k = b.k and a.id < b.id), "
    "c as (select (select count(*) from cand) as candidates, (select count(*) * (count(*) - 1) // 2 from documents) as all_pairs, (select count(*) from cand join ref using (left_id, right_id)) as found, (select count(*) from ref) as nref) "
    "select candidates, cast(all_pairs as bigint) as all_pairs, found, round(1 - candidates / all_pairs, 6) as reduction, round(found / nref, 6) as completeness, round(found / candidates, 6) as pair_quality from c"
)
def m_blocking_quality(spark, d):
    ents = documents(spark, d)
    n = ents.count()
    out = quality.blocking_measures(_key_counts(ents), n * (n - 1) // 2)
    return out.withColumns({c: F.round(c, 6) for c in ("reduction", "completeness", "pair_quality")})




# Parts with rule-made dirty copies: a part and its copy have one number, which no feature sees.
DIRTY_FEATURES = [
    Matcher("name", "p_name", "ngram", params={"n": 3}), Matcher("words", "p_name", "token_jaccard"), Matcher("price", "p_retailprice", "numeric"), Matcher("size", "p_size", "numeric"),
    Matcher("type", "p_type", "exact"),
]


def dirty_parts(spark, d):
    """Two sources: parts, and copies with an error in the name, the price or the size. Ids tell which belong together."""
    part = load(spark, d, "part").select("p_partkey", "p_name", "p_brand", "p_type", F.col("p_size").cast("double").alias("p_size"), "p_retailprice")
    name, k = F.col("p_name"), F.col("p_partkey")
    dirty = F.when(k % 4 == 0, F.concat(F.substring(name, 1, 4), F.substring(name, 6, 100))).when(k % 4 == 1, F.upper(name)).when(k % 4 == 2, F.concat(name, F.lit(" x"))).otherwise(F.substring_index(name, " ", 1))
    price = F.when(k % 3 == 0, F.round(F.col("p_retailprice") * (1 + (k % 7) / 500), 2)).otherwise(F.col("p_retailprice"))
    size = F.when(k % 5 == 0, F.col("p_size") + 1).otherwise(F.col("p_size"))
    copies = part.select("p_partkey", dirty.alias("p_name"), "p_brand", "p_type", size.alias("p_size"), price.alias("p_retailprice"))
    attrs = ["p_name", "p_brand", "p_type", "p_size", "p_retailprice"]
    return canonicalise(part, "p_partkey", attrs), canonicalise(copies, "p_partkey", attrs, src="S")


def dirty_pairs(spark, d) -> DataFrame:
    """Scored candidates of the parts and their copies, by brand and first letters, with the true ``label``."""
    feats = []
    for e in dirty_parts(spark, d):
        feats.append(e.select("src", "eid", "part_no", keys.attribute(["p_brand", F.lower(F.substring("p_name", 1, 3))]).alias("bkey"), *(x.build().prepare(F.col(x.attr)).alias(f"f_{x.name}") for x in DIRTY_FEATURES)))
    names = [f"f_{x.name}" for x in DIRTY_FEATURES]
    pairs = blocking.standard_link(*feats, F.col("bkey"), F.col("bkey"), keep=names)
    return score(pairs, DIRTY_FEATURES).withColumn("label", (F.col("left_id") == F.col("right_id")).cast("double"))


def dirty_sides(spark, d, folds: int) -> list[DataFrame]:
    """Parts and copies as classes of entities with equal attributes: their features, entities in each fold and, of the parts, true pairs by class."""
    sides = []
    for e in dirty_parts(spark, d):
        rows = e.withColumn("bkey", keys.attribute(["p_brand", F.lower(F.substring("p_name", 1, 3))])).where("bkey is not null")
        attrs = ["bkey", *dict.fromkeys(x.attr for x in DIRTY_FEATURES)]
        sides.append((rows.select("eid", *attrs).withColumn("cid", F.min("eid").over(Window.partitionBy(*attrs))), attrs))
    (left, attrs), (right, _) = sides
    partners = left.select("eid", "bkey", F.col("cid").alias("left_id")).join(right.select("eid", "bkey", F.col("cid").alias("right_id")), ["eid", "bkey"])
    true = partners.groupBy("left_id", "right_id").agg(decision.fold_sizes(F.col("eid"), folds).alias("n")).groupBy("left_id").agg(F.collect_list(F.struct("right_id", "n")).alias("true"))
    feats = []
    for rows in (left, right):
        classes = rows.groupBy("cid", *attrs).agg(decision.fold_sizes(F.col("eid"), folds).alias("n")).withColumnRenamed("cid", "eid")
        feats.append(classes.select("eid", "n", *attrs, *(x.build().prepare(F.col(x.attr)).alias(f"f_{x.name}") for x in DIRTY_FEATURES)))
    feats[0] = feats[0].join(true, feats[0]["eid"] == true["left_id"], "left").drop("left_id")
    return [staged(f, "classes") for f in feats]


def dirty_classes(spark, d, folds: int = 4, of: Sequence[int] | None = None) -> DataFrame:
    """The pairs of ``dirty_pairs`` by classes of entities with equal attributes: similarities of two classes, and the pairs of entities that they stand for, of each fold or of the folds ``of``.

    Pairs of two classes have one feature vector, so copies cost no pairs of their own.
    """
    return class_pairs(*dirty_sides(spark, d, folds), DIRTY_FEATURES, range(folds) if of is None else of)


def dirty_bins(spark, d, folds: int = 4, of: Sequence[int] | None = None) -> DataFrame:
    """The pairs of ``dirty_pairs`` counted by the bins of their similarities: as many as a tree tells apart."""
    return binned_pairs(*dirty_sides(spark, d, folds), DIRTY_FEATURES, range(folds) if of is None else of)


def _learned(learner: str, **params) -> Query:
    """Trained on pairs of some entities, measured on pairs of others."""

    def run(spark, d):
        made = dirty_bins if learner in decision.BINNED else dirty_classes
        training, held = decision.weighted_split(staged(made(spark, d, of=[0]), "scored"), 0)
        made = decision.LearnedClassifier([x.name for x in DIRTY_FEATURES], learner, params).fit(training)
        return rounded(decision.weighted_quality(made.predict(held)))

    return run


query(None, "m_learned_tree")(_learned("tree", max_depth=5))
query(None, "m_learned_svm")(_learned("svm", max_iter=30, reg=0.001))
query(None, "m_learned_logistic")(_learned("logistic", max_iter=30))
query(None, "m_learned_forest")(_learned("forest", trees=10, seed=1))
query(None, "m_learned_boosted")(_learned("boosted", max_iter=8, seed=1))
query(None, "m_learned_bayes")(_learned("bayes", modelType="gaussian"))


@query()
def m_cross_validation(spark, d):
    """Quality on each of four folds of entities, each judged by a tree that the other three trained."""
    classes = staged(dirty_bins(spark, d), "scored")
    return rounded(decision.cross_validate(classes, [x.name for x in DIRTY_FEATURES], "tree", {"max_depth": 5}, folds=4))


@query()
def m_feature_report(spark, d):
    """What the learner made of the metrics."""
    training, _ = decision.weighted_split(staged(dirty_bins(spark, d, of=[0]), "scored"), 0)
    made = decision.LearnedClassifier([x.name for x in DIRTY_FEATURES], "tree", {"max_depth": 5}).fit(training)
    return spark.createDataFrame(made.report(), "feature string, weight double")


@query(
    f"with {GRAM_SQL.format(key=K8)}, c as (select {JACCARD} as s from g a join g b on a.k = b.k and a.id < b.id), x as (select unnest(range(1, 20)) / 20 as threshold), "
    "n as (select threshold, count(*) filter (s > threshold and s > 0.8) as tp, count(*) filter (s > threshold and not s > 0.8) as fp, count(*) filter (not s > threshold and s > 0.8) as fn from c, x group by 1) "
    "select threshold, tp, fp, fn, round(2 * tp / (2 * tp + fp + fn), 6) as f_measure from n"
)
def m_tune_threshold(spark, d):
    """Pairs of a block, all of them: the reference holds just those above 0.8 by the same metric, so a pair's label follows from its score."""
    scored = _gram_scores(spark, d, name="score").withColumn("label", (F.col("score") > 0.8).cast("double"))
    return decision.tune_threshold(scored, [x / 20 for x in range(1, 20)]).withColumn("f_measure", F.round("f_measure", 6))


@query(
    f"with recursive {GRAM_SQL.format(key=K8)}, e0 as (select a.id as l, b.id as r from g a join g b on a.k = b.k and a.id < b.id where {JACCARD} > 0.8), "
    "e as (select l, r from e0 union select r, l from e0), w(x, y) as (select l, l from e union select w.x, e.r from w join e on e.l = w.y) "
    "select x as eid, min(y) as component from w group by 1"
)
def m_components(spark, d):
    return components.connected_components(_gram_scores(spark, d, above=0.8))



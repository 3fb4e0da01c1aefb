"""Queries of the operators, sources and functions around the methods."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from spark_er.functions.similarity import jaro_winkler_of, ngram_set, vector_cosine
from spark_er.operators import temporal
from spark_er.operators.distribution import block_distribution, block_stats
from spark_er.operators.tiles import tile_nearest
from spark_er.sources.shared import shared_path
from spark_er.sources.tables import load, read_csv, write_csv
from spark_er.workloads import methods as m
from spark_er.workloads.methods import K3, K8, documents, query


@query("select l_orderkey, l_quantity from lineitem where l_shipdate >= timestamp '1995-01-01' and l_quantity > 45")
def op_scan_parquet(spark, d):
    return load(spark, d, "lineitem").where("l_shipdate >= timestamp_ntz'1995-01-01' and l_quantity > 45").select("l_orderkey", "l_quantity")


@query("select p_partkey, p_name, p_brand, p_type, p_size, p_retailprice from part")
def op_scan_csv_roundtrip(spark, d):
    part = load(spark, d, "part").select("p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice")
    path = shared_path(spark, "part-csv")
    write_csv(part, path)
    return read_csv(spark, path, part.schema)


@query("select event_id, user_id, event_type, value from events")
def op_scan_json_roundtrip(spark, d):
    events = load(spark, d, "events").select("event_id", "user_id", "event_type", "value")
    path = shared_path(spark, "events-json")
    events.write.json(path)
    return spark.read.schema(events.schema).json(path)


@query(m.pairs_sql(m.S8))
def op_sink_partitioned(spark, d):
    """Matches written by pass; one pass read back with partition pruning."""
    each = m.multipass.emit(documents(spark, d), m.multipass.key_array(m.three()))
    a = each.select("bkey", F.col("eid").alias("left_id"))
    pairs = a.join(each.select("bkey", F.col("eid").alias("right_id")), "bkey").where("left_id < right_id")
    path = shared_path(spark, "pairs")
    pairs.select("left_id", "right_id", F.col("bkey.pass").alias("pass")).write.partitionBy("pass").parquet(path)
    return spark.read.parquet(path).where("pass = 1").select("left_id", "right_id")


@query("select doc_id from documents where n_chars between 100 and 2000 and lang in ('en', 'de') and text like '%th%' and regexp_matches(text, '[aeiou]{2}') and lang is not null and source is not distinct from 'src1'")
def op_filter_predicates(spark, d):
    t = load(spark, d, "documents")
    return t.where(F.col("n_chars").between(100, 2000) & F.col("lang").isin("en", "de") & F.col("text").like("%th%") & F.col("text").rlike("[aeiou]{2}") & F.col("lang").isNotNull() & F.col("source").eqNullSafe("src1")).select("doc_id")


@query("select o_orderkey, case when o_totalprice > 200000 then 'high' when o_totalprice > 100000 then 'mid' else 'low' end as band, coalesce(cast(o_custkey as varchar), '') as cust from orders")
def op_project_case(spark, d):
    p = F.col("o_totalprice")
    return load(spark, d, "orders").select("o_orderkey", F.when(p > 200000, "high").when(p > 100000, "mid").otherwise("low").alias("band"), F.coalesce(F.col("o_custkey").cast("string"), F.lit("")).alias("cust"))


@query("select c_custkey, n_name, r_name from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey")
def op_join_broadcast(spark, d):
    n, r = load(spark, d, "nation"), load(spark, d, "region")  # fixed dimensions of 25 and 5 rows
    return load(spark, d, "customer").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).select("c_custkey", "n_name", "r_name")


@query("select o_orderkey, l_linenumber from orders join lineitem on o_orderkey = l_orderkey where o_orderstatus = 'F'")
def op_join_sort_merge(spark, d):
    return load(spark, d, "orders").where("o_orderstatus = 'F'").hint("merge").join(load(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).select("o_orderkey", "l_linenumber")


@query("select p_brand, count(*) as n, round(sum(l_quantity), 2) as quantity from lineitem join part on l_partkey = p_partkey group by 1")
def op_join_shuffle_hash(spark, d):
    part = load(spark, d, "part").hint("shuffle_hash")
    return load(spark, d, "lineitem").join(part, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("select a.s_suppkey as left_id, b.s_suppkey as right_id from supplier a join supplier b on a.s_suppkey < b.s_suppkey and abs(a.s_acctbal - b.s_acctbal) < 100")
def op_join_nested_loop(spark, d):
    s = load(spark, d, "supplier")
    a, b = s.select(F.col("s_suppkey").alias("left_id"), F.col("s_acctbal").alias("x")), s.select(F.col("s_suppkey").alias("right_id"), F.col("s_acctbal").alias("y"))
    return a.join(b, (F.col("left_id") < F.col("right_id")) & (F.abs(F.col("x") - F.col("y")) < 100)).select("left_id", "right_id")


@query("select a.item_id as left_id, b.item_id as right_id from benchmark a, benchmark b")
def op_join_cross(spark, d):
    b = load(spark, d, "benchmark")
    return b.select(F.col("item_id").alias("left_id")).crossJoin(b.select(F.col("item_id").alias("right_id")))


@query("select a.p_partkey as left_id, b.p_partkey as right_id from part a join part b on abs(a.p_retailprice - b.p_retailprice) <= 0.5")
def op_join_range(spark, d):
    part = load(spark, d, "part")
    return temporal.range_join(part, part, "p_retailprice", 0.5, left_id="p_partkey", right_id="p_partkey")


CLICKS = "select a.event_id as first_id, b.event_id as then_id from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts >= a.ts and b.ts <= a.ts + interval 1 hour"


@query(CLICKS)
def op_join_interval(spark, d):
    e = load(spark, d, "events")
    return temporal.interval_join(e.where("event_type = 'click'"), e.where("event_type = 'purchase'"), "user_id", "ts", 3600, "event_id")


@query(
    "select p.event_id, (select max(v.ts) from events v where v.user_id = p.user_id and v.event_type = 'view' and v.ts <= p.ts) as asof_seen from events p where p.event_type = 'purchase'"
)
def op_join_asof(spark, d):
    e = load(spark, d, "events")
    views = e.where("event_type = 'view'").select("user_id", "ts", F.col("ts").alias("seen"))
    return temporal.as_of_join(e.where("event_type = 'purchase'").select("event_id", "user_id", "ts"), views, ["user_id"], "ts", "seen").select("event_id", "asof_seen")


@query(f"with p as ({m.pairs_sql(K8)}) select doc_id from documents where doc_id in (select left_id from p union select right_id from p)")
def op_join_semi(spark, d):
    p = m.blocking.standard_pairs(documents(spark, d), m.prefix8())
    ids = p.select(F.explode(F.array("left_id", "right_id")).alias("doc_id"))
    return load(spark, d, "documents").select("doc_id").join(ids, "doc_id", "left_semi")


@query(f"with p as ({m.pairs_sql(K8)}) select doc_id from documents where doc_id not in (select left_id from p union select right_id from p)")
def op_join_anti(spark, d):
    p = m.blocking.standard_pairs(documents(spark, d), m.prefix8())
    ids = p.select(F.explode(F.array("left_id", "right_id")).alias("doc_id"))
    return load(spark, d, "documents").select("doc_id").join(ids, "doc_id", "left_anti")


@query(f"select d.k as dk, b.k as bk, d.n as dn, b.n as bn from (select {K3} as k, count(*) as n from documents group by 1) d full join (select {K3} as k, count(*) as n from benchmark group by 1) b on d.k = b.k")
def op_join_outer(spark, d):
    a = documents(spark, d).groupBy(m.prefix3().alias("dk")).agg(F.count("*").alias("dn"))
    b = m.benchmark(spark, d).groupBy(m.prefix3().alias("bk")).agg(F.count("*").alias("bn"))
    return a.join(b, F.col("dk") == F.col("bk"), "full")


@query("select l_returnflag, l_linestatus, count(*) as n, round(sum(l_quantity), 2) as quantity, round(avg(l_discount), 6) as discount, min(l_tax) as least_tax, max(l_tax) as most_tax from lineitem group by 1, 2")
def op_agg_basic(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(
        F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"), F.round(F.avg("l_discount"), 6).alias("discount"), F.min("l_tax").alias("least_tax"), F.max("l_tax").alias("most_tax")
    )


@query(f"select lang, count(distinct {K3}) as blocks, count(distinct source) as sources from documents group by 1")
def op_agg_distinct(spark, d):
    return documents(spark, d).groupBy("lang").agg(F.count_distinct(m.prefix3()).alias("blocks"), F.count_distinct("source").alias("sources"))


@query()
def op_agg_approx(spark, d):
    return documents(spark, d).groupBy("lang").agg(F.approx_count_distinct(m.prefix8()).alias("blocks"), F.percentile_approx("n_chars", 0.5).alias("median"))


@query()
def op_agg_heavy_hitters(spark, d):
    """A count-min sketch of block keys: how blocks are found to be large when keys are nearly unique."""
    return documents(spark, d).agg(F.length(F.count_min_sketch(m.prefix3(), F.lit(0.01), F.lit(0.95), F.lit(7))).alias("bytes"))


@query(f"select {K8} as block_key, string_agg(cast(doc_id as varchar), ',' order by doc_id) as members from documents group by 1")
def op_agg_sort(spark, d):
    return documents(spark, d).groupBy(m.prefix8().alias("block_key")).agg(F.array_join(F.transform(F.array_sort(F.collect_list("eid")), lambda x: x.cast("string")), ",").alias("members"))


_LEVELS = "select lang, source, count(*) as n, cast(sum(n_chars) as bigint) as chars from documents group by "


@query(_LEVELS + "grouping sets ((lang), (source), ())")
def op_agg_grouping_sets(spark, d):
    load(spark, d, "documents").createOrReplaceTempView("grouping_documents")
    return spark.sql("select lang, source, count(*) as n, sum(n_chars) as chars from grouping_documents group by grouping sets ((lang), (source), ())")


@query(_LEVELS + "cube (lang, source)")
def op_agg_cube(spark, d):
    return load(spark, d, "documents").cube("lang", "source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@query(_LEVELS + "rollup (lang, source)")
def op_agg_rollup(spark, d):
    return load(spark, d, "documents").rollup("lang", "source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@query(m.SQL["m_bdm_matrix"])
def op_agg_pivot(spark, d):
    bdm = block_distribution(documents(spark, d), m.prefix3())
    wide = bdm.groupBy("block_key").pivot("part_no", [0, 1, 2, 3]).agg(F.sum("n")).fillna(0)
    return wide.select("block_key", *(F.col(str(p)).alias(f"p{p}") for p in range(4)))


@query(f"select {K3} as block_key, count(*) as n from documents group by 1 having count(*) > 1 order by n desc, block_key limit 10")
def op_agg_having_topk(spark, d):
    return block_stats(block_distribution(documents(spark, d), m.prefix3())).where("n > 1").orderBy(F.desc("n"), "block_key").limit(10).select("block_key", "n")


@query(
    "select doc_id, rank() over w as rank, dense_rank() over w as dense, row_number() over (partition by lang order by n_chars, doc_id) as row, ntile(4) over (partition by lang order by n_chars, doc_id) as quarter "
    "from documents window w as (partition by lang order by n_chars)"
)
def op_window_ranking(spark, d):
    w, o = Window.partitionBy("lang").orderBy("n_chars"), Window.partitionBy("lang").orderBy("n_chars", "doc_id")
    return load(spark, d, "documents").select("doc_id", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.row_number().over(o).alias("row"), F.ntile(4).over(o).alias("quarter"))


@query("select doc_id, lag(doc_id) over w as before, lead(doc_id) over w as after from documents window w as (partition by lang order by lower(text), doc_id)")
def op_window_lag(spark, d):
    w = Window.partitionBy("lang").orderBy(F.lower("text"), "doc_id")
    return load(spark, d, "documents").select("doc_id", F.lag("doc_id").over(w).alias("before"), F.lead("doc_id").over(w).alias("after"))


@query(f"with {m.BDM} select block_key, part_no, cast(coalesce(sum(n) over (partition by block_key order by part_no rows between unbounded preceding and 1 preceding), 0) as bigint) as before from bdm")
def op_window_running(spark, d):
    w = Window.partitionBy("block_key").orderBy("part_no").rowsBetween(Window.unboundedPreceding, -1)
    return block_distribution(documents(spark, d), m.prefix3()).select("block_key", "part_no", F.coalesce(F.sum("n").over(w), F.lit(0)).alias("before"))


@query("select event_id, count(*) over (partition by user_id order by epoch_us(ts) range between 3600000000 preceding and current row) as recent from events")
def op_window_range(spark, d):
    e = load(spark, d, "events").withColumn("t", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("t").rangeBetween(-3_600_000_000, 0)
    return e.select("event_id", F.count("*").over(w).alias("recent"))


@query("select doc_id, n_chars from documents order by n_chars desc, doc_id limit 25")
def op_sort_limit(spark, d):
    return load(spark, d, "documents").select("doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id").limit(25)


@query(f"with s as (select *, row_number() over (partition by left_id order by sim_ngram desc, right_id) as r from ({m.SQL['m_ngram_jaccard']})) select left_id, right_id from s where r = 1")
def op_topk_per_group(spark, d):
    """The best partner of each entity."""
    s = m._scored(spark, d).withColumn("sim_ngram", F.round("sim_ngram", 6))
    return s.groupBy("left_id").agg(F.max_by("right_id", F.struct("sim_ngram", -F.col("right_id"))).alias("right_id"))


def _two(spark, d):
    ents = documents(spark, d)
    return m.blocking.standard_pairs(ents, m.prefix8()), m.blocking.standard_pairs(ents, m.suffix8())


@query(f"({m.pairs_sql(K8)}) union ({m.pairs_sql(m.S8)})")
def op_set_union(spark, d):
    a, b = _two(spark, d)
    return a.unionByName(b).distinct()


@query(f"({m.pairs_sql(K8)}) intersect ({m.pairs_sql(m.S8)})")
def op_set_intersect(spark, d):
    a, b = _two(spark, d)
    return a.intersect(b)


@query(f"({m.pairs_sql(K8)}) except all ({m.pairs_sql(m.S8)})")
def op_set_except(spark, d):
    a, b = _two(spark, d)
    return a.exceptAll(b)


@query(
    "select p_partkey, trim(upper(p_name)) as up, substr(p_name, 2, 4) as mid, right(p_name, 3) as tail, regexp_replace(p_brand, '[^0-9]', '', 'g') as digits, "
    "string_split(p_name, ' ')[1] as word, concat_ws('-', p_brand, p_type) as both, translate(p_name, 'aeiou', 'AEIOU') as vowels from part"
)
def op_str_functions(spark, d):
    n = F.col("p_name")
    return load(spark, d, "part").select(
        "p_partkey", F.trim(F.upper(n)).alias("up"), F.substring(n, 2, 4).alias("mid"), F.right(n, F.lit(3)).alias("tail"), F.regexp_replace("p_brand", "[^0-9]", "").alias("digits"),
        F.split(n, " ")[0].alias("word"), F.concat_ws("-", "p_brand", "p_type").alias("both"), F.translate(n, "aeiou", "AEIOU").alias("vowels"),
    )


def name_pairs(spark, d):
    """Pairs of different names with one first letter."""
    n = load(spark, d, "part").select("p_name").distinct().withColumn("k", F.substring("p_name", 1, 1))
    return n.select("k", F.col("p_name").alias("a")).join(n.select("k", F.col("p_name").alias("b")), "k").drop("k")


NAME_PAIRS = "with n as (select distinct p_name from part), p as (select a.p_name as a, b.p_name as b from n a join n b on substr(a.p_name, 1, 1) = substr(b.p_name, 1, 1))"


@query(f"{NAME_PAIRS} select a, b, levenshtein(a, b) as distance from p")
def op_str_levenshtein(spark, d):
    return name_pairs(spark, d).withColumn("distance", F.levenshtein("a", "b").cast("long"))


# Letters as digits; H and W (7) do not part two letters of one digit, and all else that is no consonant does.
SOUNDEX_DIGITS = "replace(translate(regexp_replace(upper({t}), '[^A-Z]', 'A', 'g'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', '01230127022455012623017202'), '7', '')"


def soundex_sql(t: str) -> str:
    """Code of a text that starts with a letter other than H and W."""
    once = SOUNDEX_DIGITS.format(t=t)
    for digit in "0123456":
        once = f"regexp_replace({once}, '{digit}+', '{digit}', 'g')"
    return f"upper(substr({t}, 1, 1)) || substr(replace(substr({once}, 2), '0', '') || '000', 1, 3)"


@query(f"select p_partkey, {soundex_sql('p_name')} as code from part")
def op_str_soundex(spark, d):
    return load(spark, d, "part").select("p_partkey", F.soundex("p_name").alias("code"))


@query(
    "select page_id, lower(regexp_extract(url, '^[a-zA-Z]+://([^/?#]+)', 1)) as host, regexp_extract(url, '^[a-zA-Z]+://[^/?#]+([^?#]*)', 1) as path, regexp_extract(html, '<title>([^<]*)</title>', 1) as title from pages"
)
def op_url_html(spark, d):
    return load(spark, d, "pages").select(
        "page_id", F.lower(F.regexp_extract("url", "^[a-zA-Z]+://([^/?#]+)", 1)).alias("host"), F.regexp_extract("url", "^[a-zA-Z]+://[^/?#]+([^?#]*)", 1).alias("path"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title")
    )


@query(
    "select o_orderkey, strftime(o_orderdate, '%Y-%m') as month, date_diff('day', cast(o_orderdate as date), date '2000-01-01') as days, cast(floor(o_totalprice / 1000) as bigint) as thousands, abs(o_custkey - 700) as gap, "
    "round(ln(o_totalprice), 6) as log_price, o_orderkey % 7 as seventh from orders"
)
def op_date_math(spark, d):
    return load(spark, d, "orders").select(
        "o_orderkey", F.date_format("o_orderdate", "yyyy-MM").alias("month"), F.datediff(F.lit("2000-01-01").cast("date"), F.col("o_orderdate")).cast("long").alias("days"), F.floor(F.col("o_totalprice") / 1000).alias("thousands"),
        F.abs(F.col("o_custkey") - 700).alias("gap"), F.round(F.ln("o_totalprice"), 6).alias("log_price"), F.pmod("o_orderkey", F.lit(7)).alias("seventh"),
    )


@query(f"with {m.GRAM_SQL.format(key=K8)} select id as doc_id, len(g) as grams, len(list_filter(g, lambda x: contains(x, ' '))) as at_blanks from g")
def op_array_functions(spark, d):
    g = ngram_set(F.col("text"), **m.NGRAM.params)
    return load(spark, d, "documents").select("doc_id", F.size(g).cast("long").alias("grams"), F.size(F.filter(g, lambda x: F.contains(x, F.lit(" ")))).cast("long").alias("at_blanks"))


@query("with w as (select doc_id, unnest(string_split_regex(lower(text), '\\s+')) as t from documents) select doc_id, count(distinct t) as terms, count(*) filter (t = 'the') as n_the from w where t <> '' group by 1")
def op_map_functions(spark, d):
    words = F.filter(F.split(F.lower("text"), r"\s+"), lambda t: t != "")
    counts = load(spark, d, "documents").select("doc_id", F.explode(words).alias("t")).groupBy("doc_id", "t").agg(F.count("*").alias("n"))
    tf = counts.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("t", "n"))).alias("tf"))
    return tf.select("doc_id", F.size(F.map_keys("tf")).cast("long").alias("terms"), F.coalesce(F.try_element_at("tf", F.lit("the")), F.lit(0)).alias("n_the"))


@query("select event_id, json_extract_string(props, '$.k') as k from events")
def op_json(spark, d):
    return load(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


@query(
    "select a, b from (select x.vec_id as a, y.vec_id as b, row_number() over (partition by x.vec_id order by round(list_cosine_similarity(x.embedding, y.embedding), 4) desc, y.vec_id) as r "
    "from embeddings x join embeddings y on x.label = y.label and x.vec_id <> y.vec_id) where r = 1"
)
def op_vector_cosine(spark, d):
    """The nearest vector inside the label's block."""
    v = load(spark, d, "embeddings").select(F.col("vec_id").alias("eid"), F.col("label").alias("bkey"), vector_cosine().prepare(F.col("embedding")).alias("vector"))
    return tile_nearest(v, digits=4).select(F.col("eid").alias("a"), F.col("other").alias("b"))


@query(f"{NAME_PAIRS} select a, b, round(jaro_winkler_similarity(a, b), 6) as similarity from p")
def op_udf_pandas(spark, d):
    @F.pandas_udf("double")
    def winkler(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([jaro_winkler_of(x, y) for x, y in zip(a, b)], dtype="float64")

    return name_pairs(spark, d).withColumn("similarity", F.round(winkler("a", "b"), 6))


@query("select lang, round(avg(n_chars), 4) as mean_chars from documents group by 1")
def op_udaf(spark, d):
    @F.pandas_udf("double")
    def mean(values: pd.Series) -> float:
        return float(values.mean())

    return load(spark, d, "documents").groupBy("lang").agg(F.round(mean(F.col("n_chars").cast("double")), 4).alias("mean_chars"))


@query("select p_partkey, unnest(list_transform(range(1, length(p_name) - 1), lambda i: substr(p_name, i, 3))) as gram from part where length(p_name) >= 3")
def op_udtf(spark, d):
    @udtf(returnType="gram string")
    class Grams:
        def eval(self, text: str, n: int):
            for i in range(len(text) - n + 1):
                yield (text[i : i + n],)

    spark.udtf.register("character_grams", Grams)
    load(spark, d, "part").select("p_partkey", "p_name").createOrReplaceTempView("gram_parts")
    return spark.sql("select p_partkey, gram from gram_parts, lateral character_grams(p_name, 3)")


@query(m.sn_sql(5))
def op_grouped_map(spark, d):
    """The sliding window as a grouped map over rank buckets of bounded size."""
    from spark_er.operators.neighborhood import global_rank

    window, size = 5, 100
    ranked = global_rank(documents(spark, d), F.lower("text"))
    home = F.floor(F.col("rank") / size)
    copies = F.when(F.col("rank") % size >= size - (window - 1), F.array(home, home + 1)).otherwise(F.array(home))

    def slide(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("rank")
        ids, own, out = pdf["eid"].tolist(), (pdf["home"] == pdf["bucket"]).tolist(), []
        for j in range(len(ids)):
            if own[j]:
                out += [(min(ids[i], ids[j]), max(ids[i], ids[j])) for i in range(max(0, j - window + 1), j)]
        return pd.DataFrame(out, columns=["left_id", "right_id"]).astype("int64")

    return ranked.select("eid", "rank", home.alias("home"), F.explode(copies).alias("bucket")).groupBy("bucket").applyInPandas(slide, "left_id long, right_id long")

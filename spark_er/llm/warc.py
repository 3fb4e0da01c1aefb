"""Resolution of not-modified revisits in web captures.

A revisit record says that a page had not changed: it has headers and a validator but no content.
It is resolved to the latest *earlier* full response with the same canonical URL. Its validators are checked
against that response's - entity tags, weak or strong, where both have one, else the ``Last-Modified`` headers -
and of the revisit's headers those that a 304 answer may update replace the stored ones.

The as-of join is a running "last response" in two levels. Records of one URL are cut by time into
slices of ``slice_length``; inside a slice a window carries the last response on, and over slices
only each slice's last response is carried. A URL with a third of all records is thus many
slices. Content never moves: the join carries record ids and headers.

Defined results: records without URL or time are left out; of responses at one time the one with the greater
id is the later; a revisit at the time of a response does not see it; without an earlier
response a revisit is ``missing``; without a validator that both sides have it is ``unchecked``; unequal
ones are ``mismatch`` and merge nothing; null headers are empty; of header names that differ in case alone the
alphabetically first one is read; repeated rows are resolved once each; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spark_er.llm.staging import staged

# Header fields that a not-modified answer may update.
PERMITTED = ("cache-control", "content-location", "date", "etag", "expires", "vary")
# Query parameters that do not name content.
TRACKING = r"(?:utm_[a-z]+|ref|fbclid|gclid)"


def canonical_url(url: Column) -> Column:
    """Lower-case host without scheme, www or m, default port, fragment, tracking parameters or index endings."""
    bare = F.regexp_replace(F.trim(url), "#.*$", "")
    bare = F.regexp_replace(bare, r"^(?i)[a-z][a-z0-9+.-]*://", "")
    host = F.lower(F.regexp_extract(bare, r"^([^/?]*)", 1))
    host = F.regexp_replace(F.regexp_replace(host, r"^(www|m)\.", ""), r":(80|443)$", "")
    path = F.regexp_replace(F.regexp_replace(F.regexp_extract(bare, r"^[^/?]*([^?]*)", 1), r"(index)?\.html?$", ""), r"/+$", "")
    query = F.regexp_extract(bare, r"\?(.*)$", 1)
    kept = F.array_sort(F.filter(F.split(query, "&"), lambda p: (p != "") & ~p.rlike(f"^{TRACKING}(=|$)")))
    return F.concat(host, path, F.when(F.size(kept) > 0, F.concat(F.lit("?"), F.array_join(kept, "&"))).otherwise(F.lit("")))


def header(headers: Column, name: str) -> Column:
    """Value of a header, whatever its case; null if there is none."""
    named = F.array_sort(F.map_entries(F.map_filter(headers, lambda k, v: F.lower(k) == name)))
    return F.get(named, F.lit(0))["value"]


def resolve_revisits(records: DataFrame, *, slice_length: int = 4096) -> DataFrame:
    """Each revisit with its response.

    ``records`` has record_id long, url string, at long, kind string ('response' or 'revisit'), etag string,
    headers map<string,string>. Result: record_id, url, at, response_id, status, headers.
    """
    empty = F.create_map().cast("map<string,string>")
    rows = records.select(
        "record_id", canonical_url(F.col("url")).alias("url"), F.col("at").cast("long").alias("at"), (F.col("kind") == "revisit").alias("revisit"), "etag", F.coalesce("headers", empty).alias("headers")
    ).where(F.col("url").isNotNull() & F.col("at").isNotNull() & F.col("kind").isin("response", "revisit"))
    rows = staged(rows.withColumn("part", F.floor(F.col("at") / slice_length)), "captures")
    full = F.when(~F.col("revisit"), F.struct("at", F.col("record_id").alias("id"), "etag", "headers"))
    # at one time revisits come first, so they do not see that time's response
    order = [F.col("at"), F.col("revisit").desc(), F.col("record_id")]
    inside = Window.partitionBy("url", "part").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    local = rows.withColumn("own", F.last(full, ignorenulls=True).over(inside)).where("revisit")
    last = rows.where("not revisit").groupBy("url", "part").agg(F.max_by(F.struct("at", F.col("record_id").alias("id"), "etag", "headers"), F.struct("at", "record_id")).alias("end"))
    marks = last.unionByName(rows.where("revisit").select("url", "part").distinct(), allowMissingColumns=True)
    marks = marks.groupBy("url", "part").agg(F.max_by("end", F.when(F.col("end").isNotNull(), 1)).alias("end"))
    earlier = Window.partitionBy("url").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    carried = staged(marks.select(F.col("url").alias("u"), F.col("part").alias("p"), F.last("end", ignorenulls=True).over(earlier).alias("before")), "carried")
    local = staged(local, "revisits")
    found = local.join(carried, (F.col("url") == F.col("u")) & (F.col("part") == F.col("p")), "left").withColumn("hit", F.coalesce("own", "before"))
    tags = [F.regexp_replace(t, "^W/", "") for t in (F.col("hit.etag"), F.col("etag"))]
    dates = [header(h, "last-modified") for h in (F.col("hit.headers"), F.col("headers"))]
    agree = F.coalesce(tags[0] == tags[1], dates[0] == dates[1])
    status = F.when(F.col("hit").isNull(), "missing").when(agree.isNull(), "unchecked").when(agree, "resolved").otherwise("mismatch")
    found = found.withColumn("status", status)
    allowed = F.map_filter("headers", lambda k, v: F.lower(k).isin(*PERMITTED))
    stored = F.map_filter(F.col("hit.headers"), lambda k, v: ~F.array_contains(F.transform(F.map_keys(allowed), lambda n: F.lower(n)), F.lower(k)))
    merged = F.when(F.col("status").isin("resolved", "unchecked"), F.map_concat(stored, allowed))
    return found.select("record_id", "url", "at", F.when(F.col("status") != "mismatch", F.col("hit.id")).alias("response_id"), "status", merged.alias("headers"))


def captures_of(pages: DataFrame) -> DataFrame:
    """A capture log made of a table of pages: each page is fetched once and found not modified another time.

    Page p is fetched at time 2 p; its revisit follows after an odd delay of up to 2,001 that is derived from
    the page id, with the tag of the page's content. Of every seven pages one sends an older version's tag, one only a
    ``Last-Modified`` date, one no validator, and one is revisited as long before its fetch.
    """
    text, kind = F.coalesce(F.col("html"), F.lit("")), F.pmod("page_id", F.lit(7))
    dated = F.concat(F.lit("day "), F.pmod(F.char_length(text), F.lit(28)).cast("string"))
    delay = F.pmod(F.col("page_id") * 7919, F.lit(1001)) * 2 + 1
    then = F.col("page_id") * 2
    page = pages.select(
        "page_id", "url", F.md5(text).alias("etag"), dated.alias("dated"), kind.alias("kind"), then.alias("fetched"), F.when(kind == 3, then - delay).otherwise(then + delay).alias("again")
    )
    fetched = page.select(
        F.col("fetched").alias("record_id"), "url", F.col("fetched").alias("at"), F.lit("response").alias("kind"), "etag",
        F.create_map(F.lit("Content-Type"), F.lit("text/html"), F.lit("Date"), F.col("fetched").cast("string"), F.lit("Last-Modified"), F.col("dated"), F.lit("Server"), F.lit("origin")).alias("headers"),
    )
    plain = F.create_map(F.lit("Date"), F.col("again").cast("string"), F.lit("Set-Cookie"), F.lit("id=1"))
    again = page.select(
        (F.col("fetched") + 1).alias("record_id"), "url", F.col("again").alias("at"), F.lit("revisit").alias("kind"),
        F.when(F.col("kind") == 0, F.concat(F.lit("old-"), "etag")).when(~F.col("kind").isin(1, 2), F.col("etag")).alias("etag"),
        F.when(F.col("kind") == 1, F.map_concat(plain, F.create_map(F.lit("last-modified"), F.col("dated")))).otherwise(plain).alias("headers"),
    )
    return fetched.union(again)


ORACLE = """
with p as (
  select page_id, md5(coalesce(html, '')) as etag, 'day ' || (length(coalesce(html, '')) % 28) as dated, ((page_id * 7919) % 1001) * 2 + 1 as delay,
    regexp_replace(regexp_replace(trim(url), '#.*$', ''), '^[a-zA-Z][a-zA-Z0-9+.-]*://', '') as bare from pages where url is not null),
q as (
  select page_id, etag, dated, delay, regexp_replace(regexp_replace(lower(regexp_extract(bare, '^([^/?]*)', 1)), '^(www|m)\\.', ''), ':(80|443)$', '') as host,
    regexp_replace(regexp_replace(regexp_extract(bare, '^[^/?]*([^?]*)', 1), '(index)?\\.html?$', ''), '/+$', '') as path,
    list_sort(list_filter(string_split(regexp_extract(bare, '\\?(.*)$', 1), '&'), lambda x: x <> '' and not regexp_matches(x, '^(utm_[a-z]+|ref|fbclid|gclid)(=|$)'))) as args from p),
u as (
  select page_id, etag, dated, host || path || case when len(args) > 0 then '?' || array_to_string(args, '&') else '' end as url, page_id * 2 as t,
    case when page_id % 7 = 3 then page_id * 2 - delay else page_id * 2 + delay end as later from q),
r as (
  select page_id * 2 + 1 as record_id, url, later as "at", case when page_id % 7 = 0 then 'old-' || etag when page_id % 7 not in (1, 2) then etag end as tag,
    case when page_id % 7 = 1 then dated end as since, (select max(w.t) from u w where w.url = v.url and w.t < v.later) as seen from u v),
s as (
  select record_id, r.url, r."at", seen, w.dated,
    case when seen is null then 'missing' when coalesce(tag = w.etag, since = w.dated) is null then 'unchecked' when coalesce(tag = w.etag, since = w.dated) then 'resolved' else 'mismatch' end as status
  from r left join u w on w.url = r.url and w.t = seen)
select record_id, url, "at", case when status <> 'mismatch' then seen end as response_id, status,
  case when status in ('resolved', 'unchecked') then 'Content-Type=text/html;Date=' || "at" || ';Last-Modified=' || dated || ';Server=origin' end as headers
from s
"""

"""Secret scan with corpus-wide ownership frequency, in DataFrame functions only.

Three patterns find candidates in the text; a fourth kind, ``opaque``, are long mixed-case
runs with digits that no pattern covers. Each candidate's value is hashed, and the
corpus tells how many distinct repositories and owners hold that hash:

* ``live``: one owner and at most ``max_live_repos`` repositories - it looks like a working credential;
* ``shared``: ``min_shared_owners`` owners or more - a widely copied example;
* ``unclear``: between the two.

Pattern spans always stay; live opaque values are added as spans of their own.

Positions come from the texts between matches: their code-point lengths and the matches'
lengths add up to offsets, so no Python is needed. Counting is by partial aggregation, first on
(hash, owner, repository), so a value in a third of all rows is combined before the shuffle.

Defined results: null text is an empty text; null owner or repository counts as one unnamed
owner or repository; repeated rows get equal results; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spark_er.llm.staging import hot_keys, skew_join, staged

# The candidate patterns by kind, with the group that holds the value.
PATTERNS = {
    "assign": (r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2),
    "access": (r"AKIA[A-Z0-9]{16,}", 0),
    "hex": (r"[0-9a-f]{24,}", 0),
    "opaque": (r"[A-Za-z0-9+/_]{28,}", 0),
}
ORDER = list(PATTERNS)
CHUNK = 256
CANDIDATE = "array<struct<start:int,at:int,kind:string,stop:int,hash:binary>>"


def _candidates(text: Column, kind: str) -> Column:
    """Array of (start, at, kind, stop, hash) of one kind; ``at`` is the kind's place in the list."""
    pattern, group = PATTERNS[kind]
    whole = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    value = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else whole
    between = F.split(text, pattern, -1)
    parts = F.arrays_zip(F.slice(between, 1, F.size(whole)).alias("gap"), whole.alias("whole"), value.alias("value"))

    def step(acc: Column, x: Column) -> Column:
        low = acc["pos"] + F.char_length(x["gap"])
        high = low + F.char_length(x["whole"])
        found = F.struct(low.alias("start"), F.lit(ORDER.index(kind)).alias("at"), F.lit(kind).alias("kind"), high.alias("stop"), F.unhex(F.sha2(x["value"], 256)).alias("hash"))
        keep = F.lit(True)
        if kind == "assign":
            keep = F.char_length(x["value"]) >= 6
        elif kind == "opaque":
            keep = x["value"].rlike("[a-z]") & x["value"].rlike("[A-Z]") & x["value"].rlike("[0-9]")
        return F.struct(high.alias("pos"), F.when(keep, F.array_append(acc["out"], found)).otherwise(acc["out"]).alias("out"))

    named = F.transform(parts, lambda x: F.struct(x["gap"].alias("gap"), x["whole"].alias("whole"), x["value"].alias("value")))
    # matches go in chunks: an array that grows by one match at a time is copied each time, so it must stay short
    width = lambda x: F.char_length(x["gap"]) + F.char_length(x["whole"])
    chunks = F.transform(F.sequence(F.lit(0), F.floor((F.size(whole) - 1) / CHUNK).cast("int")), lambda k: F.slice(named, k * CHUNK + 1, F.lit(CHUNK)))
    begin = F.struct(F.lit(0).alias("pos"), F.array().cast("array<int>").alias("out"))
    lengths = F.transform(chunks, lambda c: F.aggregate(c, F.lit(0), lambda acc, x: acc + width(x)))
    starts = F.aggregate(lengths, begin, lambda acc, n: F.struct((acc["pos"] + n).alias("pos"), F.array_append(acc["out"], acc["pos"]).alias("out")), lambda acc: acc["out"])
    found = F.zip_with(chunks, starts, lambda c, at: F.aggregate(c, F.struct(at.alias("pos"), F.array().cast(CANDIDATE).alias("out")), step, lambda acc: acc["out"]))
    return F.when(text.rlike(pattern), F.flatten(found)).otherwise(F.array().cast(CANDIDATE))


def _listed(spans: Column) -> Column:
    one = lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["stop"].cast("string"))
    return F.array_join(F.transform(F.array_sort(spans), one), ",")


def candidates(docs: DataFrame, *, id_col: str, text_col: str, repo_col: str, owner_col: str) -> DataFrame:
    """``doc_id, repo, owner, base, opaque`` with the candidate arrays of each row."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(repo_col).cast("string").alias("repo"), F.col(owner_col).cast("string").alias("owner"), text.alias("text"))
    base = F.flatten(F.array(*(_candidates(F.col("text"), k) for k in ORDER[:3])))
    found = rows.select("doc_id", "repo", "owner", base.alias("base"), _candidates(F.col("text"), "opaque").alias("opaque"))
    # an opaque run inside a pattern's span is no finding of its own
    free = F.filter("opaque", lambda o: ~F.exists("base", lambda b: (b["start"] < o["stop"]) & (o["start"] < b["stop"])))
    return found.withColumn("opaque", free)


def ownership(found: DataFrame, *, max_live_repos: int, min_shared_owners: int) -> DataFrame:
    """``hash, n_owners, n_repos, n_rows, verdict`` of every candidate value."""
    each = found.select("repo", "owner", F.explode(F.array_distinct(F.transform(F.concat("base", "opaque"), lambda s: s["hash"]))).alias("hash"))
    held = each.groupBy("hash", "owner", "repo").agg(F.count("*").alias("rows"))
    unnamed = lambda c: F.coalesce(c, F.lit("\0"))
    counted = held.groupBy("hash").agg(F.count_distinct(unnamed(F.col("owner"))).alias("n_owners"), F.count_distinct(unnamed(F.col("repo"))).alias("n_repos"), F.sum("rows").alias("n_rows"))
    verdict = F.when((F.col("n_owners") == 1) & (F.col("n_repos") <= max_live_repos), "live").when(F.col("n_owners") >= min_shared_owners, "shared").otherwise("unclear")
    return counted.withColumn("verdict", verdict)


def scan_secrets(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", repo_col: str = "source", owner_col: str = "source", max_live_repos: int = 3, min_shared_owners: int = 3
) -> DataFrame:
    """Spans of each row and how its values are owned.

    Columns: doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_live, n_shared, live_spans.
    """
    found = staged(candidates(docs, id_col=id_col, text_col=text_col, repo_col=repo_col, owner_col=owner_col), "candidates")
    owned = ownership(found, max_live_repos=max_live_repos, min_shared_owners=min_shared_owners)
    owned = staged(owned.where("verdict <> 'unclear'").select("hash", "verdict", F.col("n_rows").alias("n")), "owned")
    hashes = F.array_distinct(F.transform(F.concat("base", "opaque"), lambda s: s["hash"]))
    # values are public to a row by its id; rows that repeat an id share one answer
    wanted = found.where(F.size(hashes) > 0).select("doc_id", F.explode(hashes).alias("hash")).distinct()
    rows = owned.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    judged = skew_join(wanted, owned.drop("n"), "hash", hot_keys(owned, "hash", rows)).groupBy("doc_id").agg(
        F.collect_set(F.when(F.col("verdict") == "live", F.col("hash"))).alias("live"), F.collect_set(F.when(F.col("verdict") == "shared", F.col("hash"))).alias("shared")
    )
    none = F.array().cast("array<binary>")
    judged = judged.withColumnRenamed("doc_id", "judged_id")
    rows = found.join(judged, found["doc_id"].eqNullSafe(judged["judged_id"]), "left").select(
        "doc_id", "base", "opaque", F.coalesce("live", none).alias("live"), F.coalesce("shared", none).alias("shared")
    )
    within = lambda spans, of: F.filter(spans, lambda s: F.array_contains(of, s["hash"]))
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    everything = F.concat("base", "opaque")
    return rows.select(
        "doc_id",
        *(count(k) for k in ORDER[:3]),
        F.sha2(_listed(F.col("base")), 256).alias("base_sha256"),
        _listed(F.concat(F.col("base"), within("opaque", F.col("live")))).alias("spans"),
        F.size(within(everything, F.col("live"))).cast("long").alias("n_live"),
        F.size(within(everything, F.col("shared"))).cast("long").alias("n_shared"),
        _listed(within(everything, F.col("live"))).alias("live_spans"),
    )

"""Personal data: pattern matches, and terms that give a protected entity away.

Patterns find e-mail addresses, IPv4 addresses, payment cards and phone numbers. Each
distinct value of a match is a *protected entity*. A corpus pass then estimates how
strongly a word reveals an entity: words within ``window`` words of a mention
co-occur with it. With ``df(t)`` documents holding term t, ``both`` documents holding t near
entity e, ``df(e)`` holding e and ``w`` *different* surroundings of e among the ``both`` (so copies of
one text count once),

    P(e | t) = w / (w + df(t) - both + prior)   and   disclosure(t, e) = log2(P(e | t) * N / df(e)).

The prior counts so many documents more that hold t without e: few witnesses weigh less, and a term that
stands beside a rare entity only still counts. A term whose disclosure and probability both reach their
thresholds is a disclosing term wherever it stands. The spans of patterns and of terms are returned and, in the
sanitised text, patterns are generalised to a kind label and terms are removed
to ``[TERM]``.

Terms are counted over all documents by per-partition counters and one
aggregation. The disclosing terms are shipped to the second pass if a count proves them
few; beyond that the words of all texts meet them in a join on the term.

Defined results: null text is an empty text with no spans; repeated rows get equal results; a term that
reaches both thresholds exactly is a disclosing one; an empty table gives no rows; offsets are code points, ends
exclusive.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterable, Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spark_er.llm.arrow import slices, text_batches, values
from spark_er.llm.staging import staged

KINDS = ("email", "ip", "card", "phone")
LOCAL = re.compile(r"[A-Za-z0-9._%+-]+\Z")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
NOT_LOCAL = re.compile(r"[^A-Za-z0-9._%+-]")
IP = re.compile(r"(?<![0-9])[0-9]+(?:\.[0-9]+){3}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
WORD = re.compile(r"[^\W_]+")
DIGIT = re.compile(r"[0-9]")
DOUBLED = (0, 2, 4, 6, 8, 1, 3, 5, 7, 9)
FLUSH = 100_000


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        v = ord(c) - 48
        total += DOUBLED[v] if k & 1 else v
    return total % 10 == 0


def _at_most_255(digits: str) -> bool:
    """Whatever the number of leading zeros."""
    plain = digits.lstrip("0")
    return len(plain) <= 3 and int(plain or "0") <= 255


class Covered:
    """The places that spans cover, as disjoint intervals in order."""

    def __init__(self, spans: Iterable[tuple[str, int, int]]) -> None:
        self.starts: list[int] = []
        self.ends: list[int] = []
        for a, b in sorted((a, b) for _, a, b in spans):
            if self.ends and a <= self.ends[-1]:
                self.ends[-1] = max(self.ends[-1], b)
            else:
                self.starts.append(a)
                self.ends.append(b)

    def __contains__(self, place: int) -> bool:
        i = bisect_right(self.starts, place) - 1
        return i >= 0 and place < self.ends[i]


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost non-overlapping matches, found from each at sign: linear in long runs."""
    end, at = 0, text.find("@")
    while at >= 0:
        low = at
        while low > end and not NOT_LOCAL.match(text, low - 1):
            low -= 1
        m = DOMAIN.match(text, at + 1) if low < at else None
        if m:
            yield low, m.end()
            end = m.end()
        at = text.find("@", max(at + 1, end))


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """Pattern spans, by kind as listed, then start."""
    out = [("email", a, b) for a, b in _emails(text)] if "@" in text else []
    if DIGIT.search(text):
        for m in IP.finditer(text):
            if all(_at_most_255(part) for part in m[0].split(".")):
                out.append(("ip", *m.span()))
        for m in CARD.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 16 <= len(digits) <= 19 and luhn(digits):
                out.append(("card", *m.span()))
        if "+" in text:
            for m in PHONE.finditer(text):
                if 8 <= len(DIGIT.findall(m[0])) <= 15:
                    out.append(("phone", *m.span()))
    return out


def term_spans(text: str, spans: list[tuple[str, int, int]], terms: frozenset[str]) -> list[tuple[str, int, int]]:
    """Spans of disclosing terms that start outside the pattern spans."""
    if not terms:
        return []
    hidden = Covered(spans)
    return [("term", *m.span()) for m in WORD.finditer(text) if m[0].lower() in terms and m.start() not in hidden]


def entity_of(kind: str, value: str) -> int:
    """64-bit id of a protected value; numbers are compared by their digits."""
    plain = value.lower() if kind == "email" else value if kind == "ip" else re.sub("[^0-9]", "", value)
    return xxhash.xxh64_intdigest(f"{kind}:{plain}") - (1 << 63)


STATS = "term string, entity long, context long, n long"


def _statistics(window: int):
    """Rows (term, null, null, documents), (null, entity, null, documents) and (term, entity, context, documents)."""

    def flush(seen: Counter) -> pa.RecordBatch:
        rows = list(seen)
        out = pa.RecordBatch.from_arrays(
            [pa.array([r[0] for r in rows], pa.string()), pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.int64()), pa.array(list(seen.values()), pa.int64())],
            names=["term", "entity", "context", "n"],
        )
        seen.clear()
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()
        words: Counter = Counter()
        for b in batches:
            for text in values(b.column(0)):
                seen[None, None, None] += 1
                if not text:
                    continue
                words.update(set(WORD.findall(text.lower())))
                spans = base_spans(text)
                if spans:
                    seen.update(_near(text, spans, window))
                if len(words) + len(seen) > FLUSH:
                    seen.update({(w, None, None): n for w, n in words.items()})
                    words.clear()
                    yield flush(seen)
        seen.update({(w, None, None): n for w, n in words.items()})
        if seen:
            yield flush(seen)

    return run


def _near(text: str, spans: list[tuple[str, int, int]], window: int) -> set[tuple]:
    """Distinct (term, entity, context) and (null, entity, null) of one text."""
    out: set[tuple] = set()
    hidden = Covered(spans)
    reach = 40 * window
    for kind, a, b in spans:
        e = entity_of(kind, text[a:b])
        out.add((None, e, None))
        low, high = max(0, a - reach), min(len(text), b + reach)
        before = [(m.start(), m[0].lower()) for m in WORD.finditer(text, low, a)][-window:]
        after = []
        for m in WORD.finditer(text, b, high):
            after.append((m.start(), m[0].lower()))
            if len(after) == window:
                break
        terms = {w for p, w in before + after if p not in hidden}
        context = xxhash.xxh64_intdigest(" ".join(sorted(terms))) - (1 << 63)
        out |= {(t, e, context) for t in terms}
    return out


def disclosing_terms(
    texts: DataFrame, *, window: int = 8, prior: float = 1.0, min_bits: float = 6.0, min_probability: float = 0.5
) -> DataFrame:
    """``term, entity, df, both, contexts, probability, bits`` of the terms that exceed the thresholds.

    ``texts`` has one column, text.
    """
    text_batches(texts.sparkSession)
    rows = texts.mapInArrow(_statistics(window), STATS).groupBy("term", "entity", "context").agg(F.sum("n").alias("n"))
    rows = staged(rows, "terms")
    total = rows.where("term is null and entity is null").agg(F.sum("n").alias("total"))
    pairs = rows.where("term is not null and entity is not null").groupBy("term", "entity").agg(F.sum("n").alias("both"), F.count("*").alias("contexts"))
    df = rows.where("term is not null and entity is null").select(F.col("term").alias("t"), F.col("n").alias("df"))
    of_entity = rows.where("term is null and entity is not null").select(F.col("entity").alias("e"), F.col("n").alias("entity_df"))
    joined = pairs.join(df, F.col("term") == F.col("t")).join(of_entity, F.col("entity") == F.col("e")).join(F.broadcast(total))
    # both counts mentions' surroundings; a document with two of them counts once at most
    both = F.least("both", "df", "entity_df")
    seen = F.least("contexts", both)
    probability = seen / (seen + F.col("df") - both + F.lit(prior))
    scored = joined.select(
        "term", "entity", "df", both.alias("both"), "contexts", probability.alias("probability"), F.log2(probability * F.col("total") / F.col("entity_df")).alias("bits")
    )
    return scored.where((F.col("probability") >= min_probability) & (F.col("bits") >= min_bits))


SPANS = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_term long, clean string"


def joined_spans(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def sanitised(text: str, spans: list[tuple[str, int, int]]) -> str:
    """Text with each span replaced by its kind's label; of overlapping spans the longer earlier one rules."""
    out, at = [], 0
    for k, a, b in sorted(spans, key=lambda s: (s[1], -s[2], s[0])):
        if a >= at:
            out += [text[at:a], f"[{k.upper()}]"]
            at = b
        elif b > at:
            at = b
    return "".join(out) + text[at:]


def _spans(terms: frozenset[str], with_text: bool):
    """Input columns: doc_id, text and, for the joined path, the row's own disclosing terms."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, 2000):
            own = b.column(2).to_pylist() if b.num_columns > 2 else None
            counts: list[list[int]] = [[], [], [], []]
            digest, all_spans, n_term, clean = [], [], [], []
            for i, text in enumerate(values(b.column(1))):
                text = text or ""
                spans = base_spans(text)
                kinds = Counter(s[0] for s in spans)
                for k, c in zip(KINDS, counts):
                    c.append(kinds[k])
                digest.append(hashlib.sha256(joined_spans(spans).encode()).hexdigest())
                flagged = terms if own is None else frozenset(own[i] or ())
                extra = term_spans(text, spans, flagged)
                n_term.append(len(extra))
                all_spans.append(joined_spans(spans + extra))
                clean.append(sanitised(text, spans + extra) if with_text else None)
            yield pa.RecordBatch.from_arrays(
                [b.column(0), *(pa.array(c, pa.int64()) for c in counts), pa.array(digest, pa.string()), pa.array(all_spans, pa.string()), pa.array(n_term, pa.int64()), pa.array(clean, pa.string())],
                names=["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_term", "clean"],
            )

    return run


def _words_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in slices(batches, 500):
        found = [sorted(set(WORD.findall((t or "").lower()))) for t in values(b.column(1))]
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(found, pa.list_(pa.string()))], names=["doc_id", "words"])


def find_personal_data(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False, shipped_terms: int = 200_000, **thresholds
) -> DataFrame:
    """Spans of each row of ``docs``: counts, digest of pattern spans, all spans, sanitised text if asked."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    terms = staged(disclosing_terms(rows.select("text"), **thresholds).select("term").distinct(), "disclosing")
    few = [r["term"] for r in terms.limit(shipped_terms + 1).collect()]
    if len(few) <= shipped_terms:
        out = rows.mapInArrow(_spans(frozenset(few), with_text), SPANS)
    else:
        # rows are told apart by id and text digest; each word meets the terms in a join
        keyed = rows.withColumn("key", F.struct("doc_id", F.xxhash64("text").alias("h")))
        words = keyed.select("key", "text").mapInArrow(_words_of, "doc_id struct<doc_id:long,h:long>, words array<string>")
        hits = words.select("doc_id", F.explode("words").alias("term")).join(terms, "term").groupBy("doc_id").agg(F.collect_set("term").alias("terms"))
        own = keyed.join(hits.withColumnRenamed("doc_id", "own_key"), F.col("key").eqNullSafe(F.col("own_key")), "left").select(keyed["doc_id"], "text", "terms")
        out = own.mapInArrow(_spans(frozenset(), with_text), SPANS)
    return out if with_text else out.drop("clean")


def sanitise(docs: DataFrame, *, text_col: str = "text", length_col: str | None = "n_chars", shipped_terms: int = 200_000, **thresholds) -> DataFrame:
    """``docs`` with sanitised text; all columns stay, and ``length_col`` follows a changed text.

    Null texts stay null.
    """
    text = F.col(text_col).cast("string")
    terms = staged(disclosing_terms(docs.select(text.alias("text")), **thresholds).select("term").distinct(), "disclosing")
    few = [r["term"] for r in terms.limit(shipped_terms + 1).collect()]
    flagged = frozenset(few)

    def clean(value: str | None, own: frozenset[str]) -> str | None:
        if not value:
            return value
        spans = base_spans(value)
        spans += term_spans(value, spans, own)
        return sanitised(value, spans) if spans else value

    @F.arrow_udf("string")
    def shipped(texts: pa.Array) -> pa.Array:
        return pa.array((clean(v, flagged) for v in values(texts)), pa.string())

    @F.arrow_udf("string")
    def joined(texts: pa.Array, own: pa.Array) -> pa.Array:
        return pa.array((clean(v, frozenset(o or ())) for v, o in zip(values(texts), values(own))), pa.string())

    if len(few) <= shipped_terms:
        out = docs.withColumn("__clean", shipped(text))
    else:
        h = F.xxhash64(text)
        words = docs.select(h.alias("doc_id"), text.alias("text")).where(text.isNotNull()).distinct().mapInArrow(_words_of, "doc_id long, words array<string>")
        hits = words.select(F.col("doc_id").alias("__h"), F.explode("words").alias("term")).join(terms, "term").groupBy("__h").agg(F.collect_set("term").alias("__own"))
        out = docs.join(hits, h == F.col("__h"), "left").withColumn("__clean", joined(text, F.col("__own")))
    changed = F.col("__clean") != text
    columns = []
    for c in docs.columns:
        if c == text_col:
            columns.append(F.col("__clean").alias(c))
        elif c == length_col:
            columns.append(F.when(changed, F.char_length("__clean").cast(docs.schema[c].dataType)).otherwise(F.col(c)).alias(c))
        else:
            columns.append(F.col(c))
    return out.select(*columns)

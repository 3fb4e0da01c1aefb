"""Training-data operators against brute force, round trips and edge cases."""

import hashlib
import itertools
import math
import random
import re
import zlib
from collections import Counter
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from spark_er.llm import chat, decontaminate, language, ngram_join, packing, pii, secrets, staging, token_counts, tokens, topk, warc

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
LONG = " ".join(f"w{i}" for i in range(5000))
EDGE = [
    (1, None, None, None, None), (2, "", "en", "a", 0), (3, "one", "en", "a", 3), (4, "one", "en", "b", 3), (4, "one", "en", "b", 3), (5, " \t\n", "en", "a", 3),
    (6, LONG, "de", "a", len(LONG)), (7, LONG, "de", "b", len(LONG)), (8, "x" * 20_000, None, "c", 20_000), (9, "日本語 текст é " * 3, "fr", "c", 5), (None, "no id here at all", "en", "a", 1),
]
# columns whose names the operators use inside
CLASH = {"rank": 1, "n": 2, "spans": "x", "component_id": 0, "__rank": 0, "length": 9, "words": "y", "score": 0.5, "text_": "t", "element": 1}


def with_clash(df):
    return df.withColumns({k: F.lit(v) for k, v in CLASH.items()})


@pytest.fixture(scope="module")
def edge(spark):
    return with_clash(spark.createDataFrame(EDGE, DOCS))


@pytest.fixture(scope="module")
def none(spark):
    return with_clash(spark.createDataFrame([], DOCS))


def rows(df):
    return [r.asDict() for r in df.collect()]


def by_id(df, key="doc_id"):
    return {r[key]: r for r in rows(df)}


# --- secrets --------------------------------------------------------------------------------------------------

ASSIGN = re.compile(r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")


def secret_spans(text):
    out = [("assign", *m.span()) for m in ASSIGN.finditer(text or "") if len(m[2]) >= 6]
    out += [("access", *m.span()) for m in re.finditer(r"AKIA[A-Z0-9]+", text or "") if len(m[0]) >= 20]
    out += [("hex", *m.span()) for m in re.finditer(r"[0-9a-f]+", text or "") if len(m[0]) >= 24]
    order = ["assign", "access", "hex"]
    return sorted(out, key=lambda s: (s[1], order.index(s[0])))


SECRET_TEXTS = [
    "password = 'hunter22' and Token:abc", "secret= token: abcdefgh", "token=token=abcdefg", "AKIA" + "A" * 16 + " AKIAAKIA" + "B" * 12, "é日 API_KEY=\"0123456789abcdef0123456789\" 🎉 passwd:short1",
    "a" * 30 + " " + "0123456789abcdef" * 2, "token = \"" + "f" * 40 + "\"", "secret=ab\"secret=abcdefgh", "AKIA short", "", "Zx9" * 12 + " and Zx9" + "q" * 40, "apikey:" + "z" * 6 + ";api_key = y",
]


def test_secrets_equal_regular_expressions(spark):
    docs = spark.createDataFrame([(i, t, "en", f"s{i % 3}", 0) for i, t in enumerate(SECRET_TEXTS)], DOCS)
    got = by_id(secrets.scan_secrets(docs))
    for i, t in enumerate(SECRET_TEXTS):
        want = secret_spans(t)
        joined = ",".join(f"{k}:{a}:{b}" for k, a, b in want)
        assert got[i]["base_sha256"] == hashlib.sha256(joined.encode()).hexdigest(), t
        assert (got[i]["n_assign"], got[i]["n_access"], got[i]["n_hex"]) == tuple(sum(s[0] == k for s in want) for k in ("assign", "access", "hex"))
        assert set(joined.split(",")) - {""} <= set(got[i]["spans"].split(","))
    assert any("opaque:" in r["spans"] for r in got.values())


def test_secret_ownership(spark):
    live, shared = "token=onlyhere99", "password=changeme1"
    docs = spark.createDataFrame([(i, f"{shared} x" + (live if i < 3 else ""), "en", f"s{i}" if i >= 3 else "s0", 0) for i in range(8)], DOCS)
    got = by_id(secrets.scan_secrets(docs))
    assert [got[i]["n_live"] for i in range(8)] == [1, 1, 1, 0, 0, 0, 0, 0] and all(got[i]["n_shared"] == 1 for i in range(8))


def test_ownership_of_repositories_and_owners(spark):
    """Two different columns, both with nulls, against a plain count."""
    rng = random.Random(12)
    values = [f"secretvalue{k}" for k in range(12)]
    data = []
    for i in range(120):
        k = min(int(rng.expovariate(0.4)), 11)
        owner = rng.choice(["o1", "o2", "o3", None]) if k < 3 else f"o{k % 3}" if k < 8 else rng.choice(["o1", "o2"])
        data.append((i, f"x token={values[k]} y", rng.choice([None, "r1", "r2"]) if k % 2 else f"r{rng.randint(0, 5)}", owner))
    held = {}
    for i, t, repo, owner in data:
        held.setdefault(t, []).append((repo, owner))
    want = {}
    for t, found in held.items():
        owners, repos = len({o for _, o in found}), len({r for r, _ in found})
        want[t] = "live" if owners == 1 and repos <= 3 else "shared" if owners >= 3 else "unclear"
    assert set(want.values()) == {"live", "shared", "unclear"}
    docs = spark.createDataFrame(data, "doc_id long, text string, repo string, owner string")
    got = by_id(secrets.scan_secrets(docs, repo_col="repo", owner_col="owner"))
    for i, t, _, _ in data:
        assert (got[i]["n_live"], got[i]["n_shared"]) == (want[t] == "live", want[t] == "shared"), t


def test_secrets_edges(edge, none):
    assert len(rows(secrets.scan_secrets(edge))) == len(EDGE) and not rows(secrets.scan_secrets(none))
    got = rows(secrets.scan_secrets(edge))
    blank = hashlib.sha256(b"").hexdigest()
    assert all(r["base_sha256"] == blank and r["spans"] == "" and r["n_assign"] == r["n_live"] == 0 for r in got)


def test_secrets_of_a_long_text(spark):
    """More matches than a chunk holds: offsets go on across chunks."""
    text = "".join(f"é token=value{i:05d}; AKIA{'Q' * 16} {'0123456789abcdef' * 2}\n" for i in range(700))
    got = rows(secrets.scan_secrets(spark.createDataFrame([(1, text, "en", "a", 0)], DOCS)))[0]
    joined = ",".join(f"{k}:{a}:{b}" for k, a, b in secret_spans(text))
    assert got["n_assign"] == got["n_access"] == got["n_hex"] == 700 and got["base_sha256"] == hashlib.sha256(joined.encode()).hexdigest()


# --- token counts ---------------------------------------------------------------------------------------------


def best_path(model, word):
    best = [(0.0, 0)]
    for i in range(1, len(word) + 1):
        found = [(best[k][0] + model.pieces[word[k:i]], best[k][1] - 1) for k in range(i) if word[k:i] in model.pieces]
        if word[i - 1] not in model.pieces:
            z = len(word[i - 1].encode())
            found.append((best[i - 1][0] + z * model.unknown, best[i - 1][1] - z))
        best.append(max(found))
    return -best[-1][1]


def test_trie_equals_plain_dynamic_programming():
    model = token_counts.vocabulary()
    rng = random.Random(1)
    words = ["".join(rng.choice("thaeironsdlé日🎉▁.") for _ in range(rng.randint(1, 14))) for _ in range(400)] + ["x" * 90]
    trie = token_counts.CountingTrie(model, 300, 64)  # small, so it is dropped now and then
    for at in range(0, len(words), 40):
        part = words[at : at + 40]
        assert [trie.total(Counter([w])) for w in part] == [best_path(model, "▁" + w) for w in part]
        assert trie.total(Counter(part)) == sum(best_path(model, "▁" + w) for w in part) and len(trie.children) <= 300


def test_trie_memory_is_bounded():
    trie = token_counts.CountingTrie(token_counts.vocabulary(), 1000, 64)
    many = Counter({f"w{i}" + "y" * (i % 90): 1 + i % 3 for i in range(3000)})
    assert trie.total(many) == sum(n * trie.model.count("▁" + w) for w, n in many.items())
    assert len(trie.children) <= 1000 and len(trie.terminal) <= 1000 and max(map(len, trie.terminal)) <= 64


def test_token_table_equals_plain_dynamic_programming(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model, known = token_counts.vocabulary(), {}

    def count(text):
        words = (text or "").split()
        for w in set(words) - set(known):
            known[w] = best_path(model, "▁" + w) if len(w) < 40 else model.count("▁" + w)
        return len(words), len(set(words)), sum(known[w] for w in words)

    got = by_id(token_counts.count_tokens(docs))
    assert {i: (r["n_words"], r["n_distinct"], r["n_tokens"]) for i, r in got.items()} == {r["doc_id"]: count(r["text"]) for r in docs.collect()}


def test_token_counts_edges(edge, none):
    got = rows(token_counts.count_tokens(edge))
    assert len(got) == len(EDGE) and not rows(token_counts.count_tokens(none))
    got = {r["doc_id"]: r for r in got}
    assert got[1]["n_tokens"] == got[2]["n_tokens"] == got[5]["n_words"] == 0 and got[6]["n_words"] == 5000


# --- chat -----------------------------------------------------------------------------------------------------

TURNS = "conv_id long, turn long, role string, text string"


def kept_conversations(data):
    full = {}
    for c, t, r, x in sorted({(c, t, r or "user", x or "") for c, t, r, x in data if c is not None and t is not None}):
        full.setdefault(c, []).append((r, x))
    return {c for c, v in full.items() if not any((len(w) > len(v) and w[: len(v)] == v) or (w == v and d < c) for d, w in full.items() if d != c)}, full


@pytest.mark.parametrize("slice_turns", [2, 256])
def test_snapshots_collapse(spark, slice_turns):
    rng = random.Random(2)
    data = [(c, t, "user" if t % 2 == 0 else "assistant", f"m{t}{'x' if c % 3 == 0 and t > 2 else ''}") for c in range(20) for t in range(rng.randint(1, 7))]
    data += [(50, 0, None, None), (51, 0, "user", ""), (None, 0, "user", "a"), (60, None, "user", "a"), data[0], data[0], (70, 5, "user", "a"), (70, 5, "assistant", "a")]
    kept, full = kept_conversations(data)
    got = rows(chat.format_chats(spark.createDataFrame(data, TURNS).withColumns({"position": F.lit(1), "part": F.lit(2)}), slice_turns=slice_turns))
    assert {r["conv_id"] for r in got} == kept
    for c in kept:
        mine = sorted((r["position"], r["rendered"]) for r in got if r["conv_id"] == c)
        assert [x for _, x in mine] == [f"<|im_start|>{r}\n{t}<|im_end|>\n" for r, t in full[c]]
    assert not rows(chat.format_chats(spark.createDataFrame([], TURNS)))


def test_giant_conversation_with_a_long_turn(spark):
    data = [(1, t, "user", f"m{t}") for t in range(3000)] + [(2, t, "user", f"m{t}") for t in range(2999)] + [(3, 0, "user", "z" * 200_000), (3, 1, None, "z" * 200_000)]
    got = rows(chat.format_chats(spark.createDataFrame(data, TURNS)))
    assert sorted({(r["conv_id"], r["n_turns"]) for r in got}) == [(1, 3000), (3, 2)] and len(got) == 3002
    assert [r["position"] for r in sorted(got, key=lambda r: (r["conv_id"], r["position"]))][:3000] == list(range(1, 3001))


# --- revisits -------------------------------------------------------------------------------------------------

REC = "record_id long, url string, at long, kind string, etag string, headers map<string,string>"


@pytest.mark.parametrize("length", [3, 4096])
def test_revisits_equal_brute_force(spark, length):
    rng = random.Random(3)
    data = [(i, rng.choice(["http://A.com/x/", "https://www.a.com/x#f", "a.com/y?utm_source=q&b=1"]), rng.randint(0, 25), rng.choice(["response", "revisit"]), rng.choice(["e", "W/e", "f", None, None]), {"Date": str(i), "Server": "s"} | rng.choice([{}, {"Last-Modified": "d"}, {"last-modified": "d"}, {"Last-Modified": "g"}])) for i in range(160)]
    data += [(1000, None, 1, "revisit", "e", None), (1001, "b.com", None, "revisit", "e", None), (1002, "alone.com", 5, "revisit", "e", None)]
    canon = {"http://A.com/x/": "a.com/x", "https://www.a.com/x#f": "a.com/x", "a.com/y?utm_source=q&b=1": "a.com/y?b=1", "alone.com": "alone.com"}
    got = by_id(warc.resolve_revisits(spark.createDataFrame(data, REC).withColumn("part", F.lit(1)), slice_length=length), "record_id")
    for rid, url, at, kind, tag, head in data:
        if kind != "revisit" or url is None or at is None:
            assert rid not in got
            continue
        before = [(t, i, e, h) for i, u, t, k, e, h in data if k == "response" and canon.get(u) == canon[url] and t is not None and t < at]
        if not before:
            assert got[rid]["status"] == "missing" and got[rid]["response_id"] is None
            continue
        t, i, e, stored = max(before, key=lambda x: x[:2])
        date = lambda h: {k.lower(): v for k, v in h.items()}.get("last-modified")
        if e is not None and tag is not None:
            want = "resolved" if e.removeprefix("W/") == tag.removeprefix("W/") else "mismatch"
        else:
            want = "unchecked" if date(stored) is None or date(head) is None else "resolved" if date(stored) == date(head) else "mismatch"
        assert got[rid]["status"] == want and got[rid]["response_id"] == (None if want == "mismatch" else i)
        if want != "mismatch":
            assert got[rid]["headers"] == stored | {"Date": str(rid)}
    assert {r["status"] for r in got.values()} == {"missing", "unchecked", "resolved", "mismatch"}


def test_revisits_edges(spark):
    assert not rows(warc.resolve_revisits(spark.createDataFrame([], REC)))
    data = [(1, "a.com/" + "x" * 50_000, 1, "response", "e", {"Body": "z" * 200_000}), (2, "a.com/" + "x" * 50_000, 9, "revisit", "e", None), (2, "a.com/" + "x" * 50_000, 9, "revisit", "e", None), (3, "", 4, "revisit", None, None), (None, "b.com", 4, "odd", None, None)]
    got = rows(warc.resolve_revisits(spark.createDataFrame(data, REC)))
    assert sorted((r["record_id"], r["status"]) for r in got) == [(2, "resolved"), (2, "resolved"), (3, "missing")]
    assert {len(r["headers"]["Body"]) for r in got if r["headers"]} == {200_000}


# --- packing --------------------------------------------------------------------------------------------------


def check_packing(got, docs, capacity=2048):
    bpe = tokens.byte_bpe()
    want = {}
    for i, text in docs:
        ids = np.append(np.array(bpe.tokenizer.encode(text or "", add_special_tokens=False).ids, np.uint32), np.uint32(0)).astype("<u4")
        first = len(ids) % capacity or capacity
        cuts = [0, *range(first, len(ids) + 1, capacity)]
        for p, (a, b) in enumerate(zip(cuts, cuts[1:])):
            want.setdefault((i, p, a, b - a, zlib.crc32(ids[a:b].tobytes())), 0)
            want[i, p, a, b - a, zlib.crc32(ids[a:b].tobytes())] += 1
    have = {}
    bins = {}
    for r in got:
        k = (r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"])
        have[k] = have.get(k, 0) + 1
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    assert have == want
    for held in bins.values():
        at = 0
        for offset, length in sorted(held):
            assert offset == at
            at += length
        assert at <= capacity
    return len(bins), sum(r["length"] for r in got)


def test_packing_edges(edge, none):
    n, total = check_packing(rows(packing.pack_documents(edge)), [(r[0], r[1]) for r in EDGE])
    assert n == -(-total // 2048)
    assert not rows(packing.pack_documents(none))


def test_packing_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    n, total = check_packing(rows(packing.pack_documents(docs)), [(r["doc_id"], r["text"]) for r in docs.collect()])
    assert n <= -(-total // 2048) + 1


@pytest.mark.parametrize("seed", range(6))
def test_local_search_only_helps(seed):
    rng = random.Random(seed)
    sizes = [rng.randint(1, 100) for _ in range(60)]
    hist = {s: sizes.count(s) for s in set(sizes)}
    fit = packing.best_fit(hist, 100)
    plan = packing.plan_packing(hist, 100)
    for runs in (fit, plan):
        held = [s for content, n in runs for _ in range(n) for s, t in content for _ in range(t)]
        assert sorted(held) == sorted(sizes) and all(sum(s * t for s, t in c) <= 100 for c, _ in runs)
    assert sum(n for _, n in plan) <= sum(n for _, n in fit)


def test_local_search_empties_a_bin():
    # best fit leaves 3 bins; an exchange makes 2 of them full
    assert len(packing.improve([[6], [5, 2], [4, 3]], 10)) == 2
    # one piece for two: 5 for 2 and 2 makes the first bin full, and 4 goes into the other
    assert len(packing.improve([[6, 2, 2], [5, 4], [4, 3]], 13)) == 2


def test_local_search_saves_on_the_table(spark, sf):
    """Best fit leaves more bins than the bound on this table; the search meets it."""
    pieces = packing.token_pieces(spark.read.parquet(f"{sf}/documents.parquet"))
    hist = {r["length"]: r["count"] for r in pieces.groupBy("length").count().collect()}
    bound = -(-sum(s * n for s, n in hist.items()) // 2048)
    assert sum(n for _, n in packing.best_fit(hist, 2048)) > bound == sum(n for _, n in packing.plan_packing(hist, 2048))


def has_step(bins, capacity):
    """Whether some bin can give one or two pieces to a fuller one for none or one, or one for two, and lose by it."""
    for s, source in enumerate(bins):
        gives = {sum(g) for k in (1, 2) for g in itertools.combinations(source, k)}
        singles = set(source)
        for t, taker in enumerate(bins):
            if s != t and sum(source) <= sum(taker):
                room = capacity - sum(taker)
                if any(0 < g - c <= room for g in gives for c in (0, *taker)) or any(0 < g - sum(c) <= room for g in singles for c in itertools.combinations(taker, 2)):
                    return True
    return False


@pytest.mark.parametrize("seed", range(3))
def test_local_search_leaves_no_step(seed):
    # more than 256 bins, the emptiest of which is soon stuck
    rng = random.Random(seed)
    sizes = [rng.randint(42, 90) for _ in range(1000)]
    hist = {s: sizes.count(s) for s in set(sizes)}
    plan = packing.plan_packing(hist, 204)
    held = [[s for s, t in content for _ in range(t)] for content, n in plan for _ in range(n)]
    assert sorted(s for b in held for s in b) == sorted(sizes) and max(map(sum, held)) <= 204
    assert len(held) < sum(n for _, n in packing.best_fit(hist, 204))
    assert len(held) == -(-sum(sizes) // 204) or not has_step(held, 204)


def test_rank_encoder_equals_tokenizer():
    bpe = tokens.byte_bpe()
    rng = random.Random(4)
    texts = ["".join(rng.choice(" \n\t'stredlaAéßÄ012.,!?_<>|$ªº²¼\xa1 ") for _ in range(rng.randint(0, 60))) for _ in range(1500)]
    texts += ["<|endoftext|> x", "a\xa0b", "日本 語", "a" * 3000, " " * 300 + "x", "\x1c\x85 a", "it's I'LL we've"]
    assert all(bpe.ids(t).tolist() == bpe.tokenizer.encode(t, add_special_tokens=False).ids for t in texts)


# --- personal data --------------------------------------------------------------------------------------------


def pii_spans(text):
    out = [("email", *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [("ip", *m.span()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = re.sub("[^0-9]", "", m[0])
        total = sum(int(c) if k % 2 == 0 else sum(map(int, str(2 * int(c)))) for k, c in enumerate(reversed(d)))
        if 16 <= len(d) <= 19 and total % 10 == 0:
            out.append(("card", *m.span()))
    out += [("phone", *m.span()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 8 <= len(re.findall("[0-9]", m[0])) <= 15]
    return out


def test_patterns_equal_regular_expressions():
    rng = random.Random(5)
    texts = ["a@b.c@d.e f@g", "x@y@z.com", "@a.b c@d", "1.2.3.4.5.6.7.8", "256.1.1.1 1.1.1.001", "4111 1111 1111 1111 5", "+49 (170) 123-45.67", "++1 2345678", "é a.b%@x-y.co.uk🎉 10.0.0.1"]
    texts += ["".join(rng.choice("a@.b1234 +-()%é") for _ in range(rng.randint(0, 50))) for _ in range(3000)]
    texts += ["".join(rng.choice("0123456789 -") for _ in range(40)) for _ in range(500)]
    for t in texts:
        assert pii.base_spans(t) == pii_spans(t), t


def revealing(n=6):
    """The name Quillfeather stands beside one address only; the other words are common."""
    out = [(i, f"note {i} about number {i * 7} Quillfeather writes from box@host.org every day {i}", "en", "a", 0) for i in range(n)]
    out += [(100 + i, f"common words writes from every day about number note {i} and more", "en", "a", 0) for i in range(600)]
    return out + [(900, "We met Quillfeather there.", "en", "a", 0)]


def test_disclosing_terms_are_flagged_everywhere(spark):
    docs = spark.createDataFrame(revealing(), DOCS)
    fast = by_id(pii.find_personal_data(docs, with_text=True))
    assert "term:7:19" in fast[900]["spans"] and fast[900]["clean"] == "We met [TERM] there." and fast[900]["n_email"] == 0
    assert fast[105]["n_term"] == 0 and fast[0]["clean"].count("[EMAIL]") == 1
    joined = by_id(pii.find_personal_data(docs, with_text=True, shipped_terms=0))
    assert joined == fast
    clean = {r["doc_id"]: r["text"] for r in rows(pii.sanitise(docs))}
    assert clean == {r["doc_id"]: r["text"] for r in rows(pii.sanitise(docs, shipped_terms=0))} == {i: r["clean"] for i, r in fast.items()}


def test_terms_of_entities_in_one_document(spark):
    docs = [(i, f"common words of every day about note number {i % 50} and more", "en", "a", 0) for i in range(1000)]
    docs += [(5000, "Thistlewick writes common words from box@host.org about every note", "en", "a", 0)]
    # one text five times, with a word that other texts hold as well
    docs += [(6000 + i, "Rare brambles about crate@host.org and more", "en", "a", 0) for i in range(5)]
    docs += [(7000 + i, f"brambles and note {i}", "en", "a", 0) for i in range(2)]
    got = {r["term"]: r for r in rows(pii.disclosing_terms(spark.createDataFrame(docs, DOCS).select("text")))}
    assert got["thistlewick"]["probability"] == 0.5 and "rare" in got
    assert {"brambles", "common", "note", "about"}.isdisjoint(got)
    spans = by_id(pii.find_personal_data(spark.createDataFrame(docs, DOCS)))
    assert "term:0:11" in spans[5000]["spans"] and spans[7000]["n_term"] == 0


def test_zero_runs_and_floods(spark):
    """Digit runs beyond what int() takes, and floods of digits, dots and at signs."""
    zeros = "1.2.3." + "0" * 5000
    floods = [zeros, "1.2.3." + "0" * 5000 + "7", "1.2.3." + "9" * 5000, "@" * 30_000, "a@" * 30_000, "1" * 30_000, "1." * 30_000, "+1(" * 20_000, "10.0.0.1 " * 5000]
    docs = spark.createDataFrame([(i, t, "en", "a", len(t)) for i, t in enumerate(floods)], DOCS)
    got = by_id(pii.find_personal_data(docs))
    assert [got[i]["n_ip"] for i in range(3)] == [1, 1, 0] and got[8]["n_ip"] == 5000
    clean = by_id(pii.sanitise(docs))
    assert clean[0]["text"] == "[IP]" and clean[8]["text"] == "[IP] " * 5000 and clean[3]["text"] == floods[3]


def test_disclosure_equals_brute_force(spark):
    """Every statistic of every disclosing term, from the definition."""
    rng = random.Random(9)
    vocabulary = [f"word{k}" for k in range(60)]
    texts = []
    for i in range(150):
        words = rng.choices(vocabulary, k=rng.randint(3, 25))
        for _ in range(rng.choice([0, 0, 1, 2])):
            words.insert(rng.randint(0, len(words)), rng.choice(["al@x.org", "bo@x.org", "cy@x.org", "10.0.0.9"]))
        if rng.random() < 0.1:
            words.append("brandywine cy@x.org")
        texts.append(" ".join(words))
    texts += [None, "", texts[0], texts[0]]
    window, prior = 3, 1.0
    df, entity_df, near = Counter(), Counter(), {}
    for t in texts:
        tokens_ = (t or "").split()
        is_entity = ["@" in w or w == "10.0.0.9" for w in tokens_]
        df.update({w for w, e in zip(tokens_, is_entity) if not e})
        entity_df.update({w for w, e in zip(tokens_, is_entity) if e})
        mine = set()
        for k, e in enumerate(is_entity):
            if not e:
                continue
            # a neighbouring entity's parts are words of the window as well, but no terms
            parts = lambda j: [(j, p) for p in re.findall("[a-z0-9]+", tokens_[j])]
            before = [x for j in range(k) for x in parts(j)][-window:]
            after = [x for j in range(k + 1, len(tokens_)) for x in parts(j)][:window]
            terms = {p for j, p in before + after if not is_entity[j]}
            mine |= {(w, tokens_[k], " ".join(sorted(terms))) for w in terms}
        for w, e, c in mine:
            near.setdefault((w, e), []).append(c)
    want = {}
    for (w, e), contexts in near.items():
        both = min(len(contexts), df[w], entity_df[e])
        witnesses = min(len(set(contexts)), both)
        p = witnesses / (witnesses + df[w] - both + prior)
        bits = math.log2(p * len(texts) / entity_df[e])
        if p >= 0.3 and bits >= 1.0:
            want[w, e] = (df[w], both, round(p, 9), round(bits, 9))
    frame = spark.createDataFrame([(t,) for t in texts], "text string")
    got = rows(pii.disclosing_terms(frame, window=window, prior=prior, min_bits=1.0, min_probability=0.3))
    code = {pii.entity_of("ip" if e == "10.0.0.9" else "email", e): e for e in entity_df}
    assert want and {(r["term"], code[r["entity"]]): (r["df"], r["both"], round(r["probability"], 9), round(r["bits"], 9)) for r in got} == want


def test_pii_edges(edge, none):
    got = rows(pii.find_personal_data(edge))
    assert len(got) == len(EDGE) and not rows(pii.find_personal_data(none))
    kept = pii.sanitise(edge)
    assert kept.columns == edge.columns and kept.count() == len(EDGE) and by_id(kept)[1]["text"] is None


# --- n-gram join ----------------------------------------------------------------------------------------------


def brute_components(data, words, t):
    sets = []
    for i, text in data:
        w = (text or "").encode().translate(ngram_join.LOWER).split()
        sets.append((i, {tuple(w[k : k + words]) for k in range(len(w) - words + 1)} if len(w) >= words else ({tuple(w)} if w else set())))
    label = {k: k for k in range(len(sets))}

    def root(k):
        while label[k] != k:
            k = label[k]
        return k

    for a in range(len(sets)):
        for b in range(a):
            x, y = sets[a][1], sets[b][1]
            if x and y and Fraction(len(x & y), len(x | y)) >= t:
                label[root(a)] = root(b)
    least = {}
    for k, (i, _) in enumerate(sets):
        least[root(k)] = min(least.get(root(k), i), i)
    return sorted((sets[k][0], len(sets[k][1]), least[root(k)]) for k in range(len(sets)))


def near_copies(seed, n=90):
    rng = random.Random(seed)
    vocabulary = [f"v{i}" for i in range(60)]
    out, bases = [], [[rng.choice(vocabulary) for _ in range(rng.choice([3, 6, 8, 30, 120]))] for _ in range(9)]
    for i in range(n):
        w = list(rng.choice(bases))
        for _ in range(rng.choice([0, 0, 1, 1, 2, 4])):
            w[rng.randrange(len(w))] = rng.choice(vocabulary).upper()
        out.append((i, " ".join(w) + rng.choice(["", " common line at the end of many texts here"])))
    return out


@pytest.mark.parametrize("seed,options", [(1, {}), (2, {"block_rows": 3, "pivots": 1}), (3, {"words": 5, "threshold": "0.8", "block_rows": 5, "pivots": 2})])
def test_join_equals_brute_force(spark, seed, options):
    data = near_copies(seed)
    docs = spark.createDataFrame([(i, t, "en", "a", 0) for i, t in data], DOCS)
    got = sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in rows(ngram_join.jaccard_components(docs, **options)))
    assert got == brute_components(data, options.get("words", 4), Fraction(options.get("threshold", "0.85")))


def test_join_of_a_chain(spark):
    """Neighbours link, ends do not; small blocks and a broadcast bound of nothing."""
    words = [f"u{i}" for i in range(140)]
    data = [(500 - k, " ".join(words[3 * k : 3 * k + 100])) for k in range(14)]
    docs = spark.createDataFrame([(i, t, "en", "a", 0) for i, t in data], DOCS)
    got = {r["doc_id"]: r["component_id"] for r in rows(ngram_join.jaccard_components(docs, block_rows=2, pivots=1, broadcast_rows=0))}
    assert set(got.values()) == {487} and [(i, c) for i, _, c in brute_components(data, 4, Fraction("0.85"))] == sorted(got.items())


def test_join_edges(edge, none):
    got = rows(ngram_join.jaccard_components(edge))
    assert len(got) == len(EDGE)
    label = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in got}
    assert label[1] == (0, 1) and label[2] == (0, 2) and label[5] == (0, 5) and label[3] == (1, 3) and label[4] == (1, 3) and label[7] == (4997, 6)
    assert not rows(ngram_join.jaccard_components(none))
    kept = ngram_join.keep_representatives(edge)
    assert kept.columns == edge.columns and sorted((r["doc_id"] for r in rows(kept)), key=str) == sorted([1, 2, 3, 5, 6, 8, 9, None], key=str)


# --- language -------------------------------------------------------------------------------------------------


def test_held_out_accuracy(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = by_id(language.identify_languages(docs))
    truth = {r["doc_id"]: r["lang"] for r in docs.collect()}
    for i, r in got.items():
        assert r["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 0) and 0 <= r["score"] <= 1
    tested = [i for i, r in got.items() if r["held_out"]]
    assert sum(got[i]["lang_pred"] == truth[i] for i in tested) >= 0.97 * len(tested)


def plain_ngrams(text):
    out = Counter()
    for w in "".join(c.lower() if c.isalpha() and len(c.lower()) == 1 else c if c.isalpha() else " " for c in text or "").split():
        padded = f" {w} "
        out.update(w)
        out.update(padded[k : k + n] for n in (2, 3) for k in range(len(padded) - n + 1) if n == 3 or len(padded) > 1)
    return out


def test_predictions_equal_brute_force(spark, sf):
    """Profiles, ranks and out-of-place distances by the definition, on all rows of the table."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    code = lambda g: (ord(g[0]) << 42) | (ord(g[1]) << 21) | ord(g[2]) if len(g) == 3 else (ord(g[0]) << 21) | ord(g[1]) if len(g) == 2 else ord(g)
    ranked = lambda c: [g for g, _ in sorted(c.items(), key=lambda x: (-x[1], code(x[0])))[:300]]
    learned = {}
    for r in docs:
        if r["lang"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 5:
            learned.setdefault(r["lang"], Counter()).update(plain_ngrams(r["text"]))
    profiles = {k: {g: n for n, g in enumerate(ranked(c))} for k, c in learned.items()}
    got = by_id(language.identify_languages(spark.read.parquet(f"{sf}/documents.parquet")))
    for r in docs:
        own = ranked(plain_ngrams(r["text"]))
        away = {k: sum(min(abs(p[g] - n), 300) if g in p else 300 for n, g in enumerate(own)) for k, p in profiles.items()}
        best = min(sorted(away), key=away.get)
        said = got[r["doc_id"]]
        assert (said["lang_pred"], said["held_out"]) == ((best, zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) if own else ("und", said["held_out"]))
        assert not own or said["score"] == pytest.approx(1 - away[best] / (300 * len(own)))


def test_language_edges(spark, edge, none):
    got = by_id(language.identify_languages(edge))
    assert got[1]["lang_pred"] == got[2]["lang_pred"] == got[5]["lang_pred"] == "und" and got[1]["score"] == 0.0
    assert not rows(language.identify_languages(none)) and not rows(language.keep_identified(none))
    kept = language.keep_identified(edge)
    assert kept.columns == edge.columns and {1, 2, 5}.isdisjoint(r["doc_id"] for r in rows(kept))
    unlabelled = spark.createDataFrame([(1, "abc", None, "a", 3), (2, "123", None, "a", 3)], DOCS)
    assert {r["lang_pred"] for r in rows(language.identify_languages(unlabelled))} == {"und"}
    assert [r["doc_id"] for r in rows(language.keep_identified(unlabelled))] == [1]


def test_gibberish_and_unlearned_languages_go(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rng = random.Random(3)
    odd = ["".join(rng.choices("abcdefghijklmnopqrstuvwxyz ", k=k)) for k in (60, 300, 3000)]
    odd += [
        "Wszyscy ludzie rodzą się wolni i równi pod względem swej godności i swych praw",
        "Kaikki ihmiset syntyvät vapaina ja tasavertaisina arvoltaan ja oikeuksiltaan",
    ]
    made = spark.createDataFrame([(10**9 + i, t, None, "a", len(t)) for i, t in enumerate(odd)], DOCS).select(*(F.col(c).cast(docs.schema[c].dataType) for c in docs.columns))
    kept = {r["doc_id"] for r in rows(language.keep_identified(docs.unionByName(made)))}
    assert not {i for i in kept if i >= 10**9}
    assert len(kept) >= 0.99 * docs.count()


def test_ngrams_by_hand():
    codes, counts = language.ngram_counts("Ab, ab1")
    b = language.BITS
    held = dict(zip(codes.tolist(), counts.tolist()))
    assert held == {97: 2, 98: 2, (32 << b) | 97: 2, (97 << b) | 98: 2, (98 << b) | 32: 2, (32 << 2 * b) | (97 << b) | 98: 2, (97 << 2 * b) | (98 << b) | 32: 2}


# --- decontamination ------------------------------------------------------------------------------------------

ITEM = "item_id long, text string"


def weighted_similarity(a, b):
    """Jaccard of two word lists' five-word shingles, each as heavy as its letters."""

    def bag(w):
        out = {}
        for k in range(len(w) - 4):
            s = " ".join(w[k : k + 5])
            out[s] = out.get(s, 0) + len(s) - 4
        return out

    x, y = bag(a), bag(b)
    both = sum(min(v, y.get(k, 0)) for k, v in x.items())
    return both / (sum(x.values()) + sum(y.values()) - both)


def test_contamination(spark):
    rng = random.Random(6)
    vocabulary = ["".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 9))) for _ in range(400)]
    say = lambda n: [rng.choice(vocabulary) for _ in range(n)]
    items = [(k, say(rng.randint(12, 60))) for k in range(12)]
    docs, near = [], set()
    for k, w in items:
        docs.append((k, " ".join(say(50)) + "\n" + " ".join(w).upper() + ". " + " ".join(say(30))))  # exact
        close = list(w)
        close[rng.choice([0, 2, len(w) // 2])] = "changed"
        docs.append((100 + k, " ".join(say(20) + close + say(20))))
        if weighted_similarity(close, w) >= 0.8:
            near.add((100 + k, k))
        docs.append((200 + k, " ".join(say(20) + w[: len(w) // 2] + say(40))))  # half of it
    docs += [(900, None), (901, ""), (902, "a b"), (903, " ".join(items[0][1])), (903, " ".join(items[0][1]))]
    bench = spark.createDataFrame([(k, " ".join(w)) for k, w in items] + [(77, "too short"), (78, None), (79, "")], ITEM)
    d = spark.createDataFrame(docs, "doc_id long, text string").withColumns({"start_word": F.lit(1), "weighted": F.lit(2)})
    for limit in (1_000_000, 0):  # broadcast and shuffled
        got = {(r["doc_id"], r["item_id"]): r for r in rows(decontaminate.contaminated_windows(d, bench, broadcast_rows=limit))}
        want = {(k, k) for k, _ in items} | near | {(903, 0)}
        assert near and set(got) == want and all(got[k, k]["similarity"] == 1.0 and got[k, k]["start_word"] == 50 for k, _ in items)
    kept = decontaminate.decontaminated(d, bench)
    assert kept.columns == d.columns and {r["doc_id"] for r in rows(kept)} == {i for i, _ in docs} - {a for a, _ in want}
    assert decontaminate.decontaminated(d, bench.limit(0)).count() == len(docs) and not rows(decontaminate.contaminated_windows(d.limit(0), bench))


def test_hamming_blocks_cover_the_radius(spark):
    """Any two fingerprints within the radius meet in the index: a block of one is a near pattern of the other's."""
    rng = random.Random(7)
    data = []
    for i in range(300):
        a = rng.getrandbits(64)
        b = a ^ sum(1 << k for k in rng.sample(range(64), 15))
        data.append((a - (1 << 63), b - (1 << 63)))
    df = spark.createDataFrame(data, "a long, b long")
    apart = F.array_min(F.transform(decontaminate.blocks_of(F.col("a").bitwiseXOR(F.col("b")), 4), F.bit_count))
    assert df.where(apart > 15 // 4).count() == 0
    patterns = decontaminate.near_patterns(16, 3)
    assert len(set(patterns)) == len(patterns) == 1 + 16 + 120 + 560 and max(bin(p).count("1") for p in patterns) == 3


def test_contamination_goes_by_row(spark):
    """A repeated id with another text, and null ids, hide no copy of an item."""
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    item = [word() for _ in range(30)]
    clean = lambda: " ".join(word() for _ in range(40))
    docs = [(1, " ".join(item)), (1, clean()), (1, " ".join(item[:5]) + " " + clean()), (None, " ".join(item)), (None, clean()), (2, clean()), (2, clean() + " " + " ".join(item)), (3, None)]
    bench = spark.createDataFrame([(7, " ".join(item)), (7, " ".join(item)), (8, "a b c d e f g h")], ITEM)
    d = spark.createDataFrame(docs, "doc_id long, text string")
    for options in ({}, {"broadcast_rows": 0}, {"exact": True}, {"exact": True, "broadcast_rows": 0}):
        assert sorted((r["doc_id"] or 0, r["similarity"]) for r in rows(decontaminate.contaminated_windows(d, bench, **options))) == [(0, 1.0), (1, 1.0), (2, 1.0)]
        kept = [(r["doc_id"], r["text"]) for r in rows(decontaminate.decontaminated(d, bench, **options))]
        assert sorted(kept, key=str) == sorted((x for x in docs if not x[1] or " ".join(item) not in x[1]), key=str)
    unnamed = spark.createDataFrame([(None, " ".join(item))], ITEM)
    assert decontaminate.decontaminated(d, unnamed).count() == len(docs) - 3 and [r["item_id"] for r in rows(decontaminate.contaminated_windows(d, unnamed))] == [None] * 3
    long = spark.createDataFrame([(1, (clean() + " ") * 2000 + " ".join(item))], "doc_id long, text string")
    assert [(r["doc_id"], r["start_word"]) for r in rows(decontaminate.contaminated_windows(long, bench))] == [(1, 80_000)]


def test_index_recall_on_the_tables(spark, sf):
    """Pairs found by fingerprints against those of the exact way."""
    docs, items = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    pairs = lambda **o: {(r["doc_id"], r["item_id"]) for r in rows(decontaminate.contaminated_windows(docs, items, **o))}
    want = pairs(exact=True)
    assert want and len(pairs() & want) >= 0.9 * len(want) and pairs() <= want


# --- top-k ----------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("block_rows", [40, 4096])
def test_top_k_equals_brute_force(spark, block_rows):
    rng = random.Random(8)
    data = [(i, [float(np.float32(rng.uniform(-1, 1))) for _ in range(6)]) for i in range(400)]
    data += [(1000 + i, data[50][1]) for i in range(60)] + [(2000, None), (2001, [1.0, None]), (2002, [float("nan")] * 6), (2003, [float("inf")] * 6), (2004, []), (2050, [0.5, 0.5]), (2051, [0.25, 1.0]), data[3], (100, data[100][1])]
    df = spark.createDataFrame(data, "vec_id long, embedding array<float>").withColumns({"rank": F.lit(1), "score": F.lit(2), "v": F.lit(3)})
    v = topk.whole_vectors(df)
    got = sorted((r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in rows(topk.exact_top_k(v, v.where("vec_id % 50 = 0"), k=5, block_rows=block_rows, query_rows=7)))
    whole = [(i, tuple(int(np.floor(256 * float(np.float32(x)))) for x in e)) for i, e in data if e and all(x is not None and np.isfinite(x) for x in e)]
    want = []
    for q, e in sorted({(i, e) for i, e in whole if i % 50 == 0}):
        best = sorted((-sum(a * b for a, b in zip(e, f)), i) for i, f in whole if i != q and len(f) == len(e))[:5]
        want += [(q, n, i, -s) for n, (s, i) in enumerate(best, 1)]
    assert got == sorted(want)
    assert not rows(topk.exact_top_k(v.limit(0), v.limit(0)))


def test_bounds_exclude_most_vectors(spark, sf):
    """In one block, with no floor from another: the share of vectors whose final score is worked out."""
    held = rows(topk.whole_vectors(spark.read.parquet(f"{sf}/embeddings.parquet")))
    ids, vectors = np.array([r["vec_id"] for r in held]), np.array([r["v"] for r in held])
    block = topk.SortedLists(ids, vectors)
    queries = [n for n, i in enumerate(ids) if i % 50 == 0]
    for n in queries:
        scores = vectors @ vectors[n]
        want = sorted((-int(s), int(i)) for s, i in zip(scores, ids) if i != ids[n])[:5]
        assert topk.best_in_chain([block], vectors[n], int(ids[n]), 5) == want
    assert block.resolved < 0.5 * len(queries) * len(ids)


# --- pipeline -------------------------------------------------------------------------------------------------


def test_pipeline_keeps_clean_documents(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    held = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, held, sf)
        assert after.columns == docs.columns
        assert after.count() >= 0.7 * held.count(), name
        held = after
    out = corpus_pipeline.run(spark, sf)
    assert {r["doc_id"] for r in rows(out.select("doc_id").distinct())} == {r["doc_id"] for r in rows(held.select("doc_id"))}


def plain_language_stage(docs):
    """Ids that stay: floor and scores from plain counters."""
    code = lambda g: (ord(g[0]) << 42) | (ord(g[1]) << 21) | ord(g[2]) if len(g) == 3 else (ord(g[0]) << 21) | ord(g[1]) if len(g) == 2 else ord(g)
    ranked = lambda c: [g for g, _ in sorted(c.items(), key=lambda x: (-x[1], code(x[0])))[:300]]
    sample = [r for r in docs if r["lang"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 5]
    learned = {}
    for r in sample:
        learned.setdefault(r["lang"], Counter()).update(plain_ngrams(r["text"]))
    profiles = {k: {g: n for n, g in enumerate(ranked(c))} for k, c in learned.items()}

    def scores(text):
        own = ranked(plain_ngrams(text))
        return {k: 1 - sum(min(abs(p[g] - n), 300) if g in p else 300 for n, g in enumerate(own)) / (300 * len(own)) for k, p in profiles.items()} if own else {}

    made = [(r["lang"], scores(r["text"])) for r in sample]
    low = np.percentile([max(s.values()) for _, s in made if s], 1)
    high = np.percentile([max(v for k, v in s.items() if k != lang) for lang, s in made if s], 90)
    floor = low - max(0.0, low - high) / 2
    return {r["doc_id"] for r in docs if max(scores(r["text"]).values(), default=-1) >= floor - 1e-12}


def plain_duplicate_stage(docs):
    sets = {}
    for r in docs:
        w = (r["text"] or "").encode().lower().split()
        sets[r["doc_id"]] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    up = {i: i for i in sets}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i, j in itertools.combinations(sorted(sets), 2):
        a, b = sets[i], sets[j]
        if min(len(a), len(b)) * 10 >= 8 * max(len(a), len(b)) > 0 and 10 * len(a & b) >= 8 * len(a | b):
            x, y = sorted((root(i), root(j)))
            up[y] = x
    return {i for i in sets if root(i) == i}


def plain_decontamination_stage(docs, items):
    """Every window of an item's length that shares a shingle with it, at any place."""
    words = lambda t: [w for w in re.split(r"[\W_]+", (t or "").lower()) if w]
    gone = set()
    bench = [w for w in (words(r["text"]) for r in items) if len(w) >= 5]
    asked = {}
    for n, w in enumerate(bench):
        for i in range(len(w) - 4):
            asked.setdefault(tuple(w[i : i + 5]), []).append((n, i))
    for r in docs:
        t = words(r["text"])
        starts = {(n, max(0, j - i)) for j in range(len(t) - 4) for n, i in asked.get(tuple(t[j : j + 5]), ())}
        if any(weighted_similarity(t[s : s + len(bench[n])], bench[n]) >= 0.8 for n, s in starts):
            gone.add(r["doc_id"])
    return {r["doc_id"] for r in docs} - gone


def plain_sanitised(docs):
    texts = [r["text"] or "" for r in docs]
    word = re.compile(r"[^\W_]+")
    entity = lambda k, v: (k, v.lower() if k == "email" else v if k == "ip" else re.sub("[^0-9]", "", v))
    df, entity_df, near = Counter(), Counter(), {}
    for t in texts:
        spans = pii_spans(t)
        hidden = lambda p, spans=spans: any(a <= p < b for _, a, b in spans)
        df.update(set(word.findall(t.lower())))
        entity_df.update({entity(k, t[a:b]) for k, a, b in spans})
        mine = set()
        for k, a, b in spans:
            around = [*list(word.finditer(t, 0, a))[-8:], *list(itertools.islice(word.finditer(t, b), 8))]
            terms = {m[0].lower() for m in around if not hidden(m.start())}
            mine |= {(w, entity(k, t[a:b]), " ".join(sorted(terms))) for w in terms}
        for w, e, c in mine:
            near.setdefault((w, e), []).append(c)
    flagged = set()
    for (w, e), contexts in near.items():
        both = min(len(contexts), df[w], entity_df[e])
        seen = min(len(set(contexts)), both)
        p = seen / (seen + df[w] - both + 1)
        if p >= 0.5 and math.log2(p * len(texts) / entity_df[e]) >= 6:
            flagged.add(w)
    out = {}
    for r in docs:
        t = r["text"] or ""
        spans = pii_spans(t)
        spans += [("term", *m.span()) for m in word.finditer(t) if m[0].lower() in flagged and not any(a <= m.start() < b for _, a, b in spans)]
        clean, at = "", 0
        for k, a, b in sorted(spans, key=lambda s: (s[1], -s[2], s[0])):
            if a >= at:
                clean += t[at:a] + f"[{k.upper()}]"
            at = max(at, b)
        out[r["doc_id"]] = clean + t[at:]
    return out


def test_pipeline_equals_brute_force(spark, sf):
    """Each stage on what the one before kept, against plain Python over the same rows."""
    import corpus_pipeline

    stages = dict(corpus_pipeline.STAGES)
    held = spark.read.parquet(f"{sf}/documents.parquet")
    items = spark.read.parquet(f"{sf}/benchmark.parquet").collect()
    plain = {
        "language_id": plain_language_stage, "near_duplicates": plain_duplicate_stage, "benchmark_decontamination": lambda d: plain_decontamination_stage(d, items),
        "personal_data": plain_sanitised,
    }
    sizes = []
    for name, want in plain.items():
        docs = held.collect()
        held = staging.staged(stages[name](spark, held, sf), name)
        expected = want(docs)
        got = {r["doc_id"]: r["text"] for r in held.collect()}
        assert got == expected if name == "personal_data" else set(got) == expected, name
        sizes.append(len(got))
    assert sizes[0] > sizes[1] > sizes[2] == sizes[3]
    check_packing(rows(stages["best_fit_packing"](spark, held, sf)), [(r["doc_id"], r["text"]) for r in held.collect()])


def test_operator_queries_agree_with_sql(spark, sf):
    import duckdb

    from spark_er.llm import queries

    con = duckdb.connect()
    for t in ("conversations", "pages", "embeddings"):
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    for name, sql in queries.oracle_sql().items():
        df = queries.queries()[name](spark, sf)
        rel = con.sql(sql)
        order = sorted(df.columns)
        assert order == sorted(rel.columns)
        at = [rel.columns.index(c) for c in order]
        assert sorted((tuple(r[c] for c in order) for r in df.collect()), key=str) == sorted((tuple(r[i] for i in at) for r in rel.fetchall()), key=str), name


def test_kept_languages_are_learned_from_all_labelled_texts(spark, monkeypatch):
    """Profiles and floor, of more than a thousand documents of a language."""
    docs = spark.createDataFrame([(i, f"some words of number {i % 7} and more", "en") for i in range(1400)], "doc_id long, text string, lang string")
    want = docs.where(~language.held_out(F.col("doc_id"))).count()
    seen = []
    for name in ("_profiles", "score_floor"):
        made = getattr(language, name)
        monkeypatch.setattr(language, name, lambda texts, *a, f=made: (seen.append(texts.count()), f(texts, *a))[1])
    assert language.keep_identified(docs).count() > 0
    assert want > 1000 and seen == [want, want]


def test_percentile_equals_spark(spark):
    for n in (1, 2, 7, 500):
        df = spark.createDataFrame([(((i * 37) % 101) / 101,) for i in range(n)] + [(None,)], "v double")
        for share in (0.0, 0.01, 0.5, 0.9, 1.0):
            assert abs(language.percentile(df, "v", share) - df.agg(F.percentile("v", F.lit(share))).first()[0]) < 1e-12
    assert language.percentile(df.where("v > 2"), "v", 0.5) is None

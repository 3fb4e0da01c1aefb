"""Bands of least hashes: keys against Spark's expressions, classes and numbers of links against pairs."""

from collections import Counter

import pytest
from pyspark.sql import functions as F

from spark_er.functions import keys, minhash
from spark_er.functions.similarity import ngram_set
from spark_er.operators import multipass
from spark_er.workloads import matchers, methods  # noqa: F401
from tests.conftest import pairs_of

ODD = ["", None, "a", "ab", "abcd", "abcde", "ÄÖÜß中文 straße", "\U0001f600\U0001f600b\U0001f600c\U0001f600dd", "中文字符中文字符测试文本 x", "İstanbul IĞ", "x" * 40, " \n\t "]


def expression(text, n, bands, rows):
    grams = F.transform(ngram_set(F.coalesce(text, F.lit("")), n), lambda g: F.xxhash64(g))
    least = lambda seed: F.array_min(F.transform(grams, lambda g: F.xxhash64(g, F.lit(seed)))).cast("string")
    made = [F.concat_ws(":", F.lit(str(b)), *(least(b * rows + k) for k in range(rows))) for b in range(bands)]
    return F.when(F.size(grams) > 0, F.array(*made)).otherwise(F.array().cast("array<string>"))


@pytest.mark.parametrize("n,bands,rows", [(4, 4, 2), (1, 2, 1), (9, 3, 2), (12, 1, 1)])
def test_keys_equal_the_expression(spark, sf, n, bands, rows):
    made = spark.createDataFrame([(t,) for t in ODD], "text string").union(spark.read.parquet(f"{sf}/documents.parquet").select("text"))
    both = made.select(expression(F.col("text"), n, bands, rows).alias("want"), keys.minhash_bands("text", n, bands, rows).alias("got"))
    assert both.where("not (want <=> got)").count() == 0


def test_keys_of_parts_of_a_batch(monkeypatch):
    texts = ["deep blue sea", "abc", "deep", "a sea of words", "sea"]
    want = minhash.least_hashes(texts, 4, 3).tolist()
    monkeypatch.setattr(minhash, "CHARS", 5)
    monkeypatch.setattr(minhash, "MOST", 50)
    assert minhash.least_hashes(texts, 4, 3).tolist() == want


def links_of(pairs, eids):
    degree, root = Counter(i for p in pairs for i in p), {i: i for i in eids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b in pairs:
        a, b = sorted((find(a), find(b)))
        root[b] = a
    return [(i, find(i), degree[i]) for i in sorted(eids)]


def test_links_equal_pairs(spark):
    made = [(i, [f"0:{i % 3}", f"1:{i % 4}", f"2:{i // 5}"]) for i in range(40)] + [(90, ["0:x", "1:y", "2:z"]), (91, ["0:x", "1:y", "2:z"]), (92, ["0:p", "1:y", "2:q"]), (93, ["0:r", "1:s", "2:t"]), (94, [])]
    rows = spark.createDataFrame(made, "eid long, ks array<string>")
    want = links_of(pairs_of(multipass.multipass_pairs(rows, multipass.key_array([F.col("ks")], shared_namespace=True, sets=True))), [i for i, _ in made])
    got = multipass.band_links(rows, F.col("ks"), 3).select("eid", "component", "links").collect()
    assert sorted(map(tuple, got)) == want
    with pytest.raises(ValueError, match="bands"):
        multipass.band_links(rows, F.col("ks"), 9)


def test_query_gives_a_row_for_each_document(spark, sf):
    """It gave every pair of documents with a common key, which grow with the square of the input."""
    docs = methods.documents(spark, sf)
    pairs = pairs_of(multipass.multipass_pairs(docs, multipass.key_array([expression(F.col("text"), 4, 4, 2)], shared_namespace=True, sets=True)))
    got = methods.QUERIES["m_minhash_keys"](spark, sf).select("eid", "component", "links").collect()
    assert len(pairs) > 100
    assert sorted(map(tuple, got)) == links_of(pairs, [r[0] for r in docs.select("eid").collect()])

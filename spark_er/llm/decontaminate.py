"""Benchmark decontamination with SimHash over item-sized windows, in DataFrame functions only.

1. Texts and items are lower-cased and cut into words (letters and digits). An item of L
   words has L - ``shingle`` + 1 word shingles with weights: the letters of a shingle, so long rare
   words count for more than strings of short ones.
2. A window that reaches the similarity shares a shingle with its item, so shared
   shingles say where windows start: shingle i of an item at word j of a text asks for the
   window of L words from j - i on. Documents stream past the items' shingles, rows of four numbers, in one broadcast
   join behind a size check; beyond the check it is a shuffle join on ids and positions.
3. Windows and items get 64-bit SimHash fingerprints, indexed by ``blocks`` blocks of bits. Two fingerprints within
   ``radius`` differ in at most radius // blocks bits of some block, so an equi-join of a window's blocks with all
   patterns that near to an item's blocks finds every pair within the radius. With 4 blocks of 16 bits and a radius
   of 15, an unrelated window of an item's length meets it with a probability of 4 %. The Hamming distance is
   tested on what the join finds.
4. The exact weighted Jaccard similarity of the shingles then decides, for each pair of different texts once.

``exact=True`` leaves step 3 out: every window is compared with the items whose shingles asked for it.

Rows are told apart by id and text, so rows that repeat an id, or have none, are judged one by one. Defined results:
null and blank texts, and items of fewer than ``shingle`` words, match nothing; an item without an id counts; a window cut off by the text's end is
compared as it is; the best window of each (document, item) is returned, over all rows of an id; ties go to
the earlier window; an empty table of documents or items gives no rows.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spark_er.llm.staging import small, staged

NOT_WORD = r"[^\p{L}\p{N}]+"
BITS = 64


def words_of(text: Column) -> Column:
    return F.filter(F.split(F.lower(F.coalesce(text.cast("string"), F.lit(""))), NOT_WORD, -1), lambda w: w != "")


def _tuples(words: Column, shingle: int) -> Column:
    """Array of structs of ``shingle`` successive words; the last ones are cut off by nulls."""
    shifted = [F.slice(words, k + 1, F.greatest(F.size(words) - k, F.lit(0))).alias(f"w{k}") for k in range(shingle)]
    return F.arrays_zip(*shifted)


def _weighted(words: Column, shingle: int) -> Column:
    """Array of (hash, weight) of the shingles of a word array."""
    n = F.size(words) - shingle + 1
    at = F.when(n > 0, F.sequence(F.lit(1), n)).otherwise(F.array().cast("array<int>"))
    one = lambda i: F.concat_ws(" ", F.slice(words, i, F.lit(shingle)))
    return F.transform(at, lambda i: F.struct(F.xxhash64(one(i)).alias("h"), (F.char_length(one(i)) - shingle + 1).alias("w")))


def _adder(bit: Column):
    return lambda acc, s: acc + F.when(s["h"].bitwiseAND(bit) != 0, s["w"]).otherwise(-s["w"])


def simhash(weighted: Column) -> Column:
    """Sign bits of the weighted sums of the shingles' hash bits, as one long."""
    signs = []
    for k in range(BITS):
        bit = F.lit(1 << k if k < 63 else -(1 << 63)).cast("long")

        signs.append(F.when(F.aggregate(weighted, F.lit(0).cast("long"), _adder(bit)) > 0, bit).otherwise(F.lit(0).cast("long")))
    out = signs[0]
    for s in signs[1:]:
        out = out.bitwiseOR(s)
    return out


def blocks_of(print_: Column, blocks: int) -> Column:
    """The ``blocks`` parts of 64 / blocks bits each, as an array of numbers."""
    width = BITS // blocks
    return F.array(*(F.shiftrightunsigned(print_, k * width).bitwiseAND(F.lit((1 << width) - 1).cast("long")) for k in range(blocks)))


def near_patterns(width: int, bits: int) -> list[int]:
    """All numbers of ``width`` bits of which at most ``bits`` are set."""
    return [sum(1 << b for b in chosen) for n in range(bits + 1) for chosen in combinations(range(width), n)]


def total_weight(weighted: Column) -> Column:
    return F.aggregate(weighted, F.lit(0).cast("long"), lambda acc, s: acc + s["w"])


def common_weight(a: Column, b: Column) -> Column:
    """Weight that two lists of shingles share: each shingle as often as both have it.

    Both lists are sorted into one, so the time is that of a sort, however long they are.
    """
    tagged = lambda side, n: F.transform(side, lambda s: F.struct(s["h"].alias("h"), F.lit(n).alias("side"), s["w"].alias("w")))
    start = F.struct(F.lit(0).cast("long").alias("h"), F.lit(0).alias("free"), F.lit(0).cast("long").alias("sum"))

    def step(acc: Column, s: Column) -> Column:
        free = F.when(acc["h"] == s["h"], acc["free"]).otherwise(0)  # shingles of the first list not yet met by the second
        first = s["side"] == 0
        met = ~first & (free > 0)
        return F.struct(
            s["h"].alias("h"), (free + F.when(first, 1).when(met, -1).otherwise(0)).alias("free"), (acc["sum"] + F.when(met, s["w"]).otherwise(F.lit(0).cast("long"))).alias("sum")
        )

    return F.aggregate(F.array_sort(F.concat(tagged(a, 0), tagged(b, 1))), start, step, lambda acc: acc["sum"])


def text_key(text: Column) -> Column:
    return F.xxhash64(text.cast("string"))


def _hits(docs: DataFrame, items: DataFrame, *, id_col: str, text_col: str, item_id: str, item_text: str, shingle: int, radius: int, blocks: int, similarity: float, exact: bool, broadcast_rows: int) -> DataFrame:
    """``doc_id, text_key, start_word, n_words, item_id, distance, similarity`` of every window that reaches the similarity."""
    words = words_of(F.col(item_text))
    # an item is told apart by id and words, so one without an id counts as well, and a repeated row counts once
    key = F.xxhash64(F.coalesce(F.col(item_id).cast("string"), F.lit("\0")), words)
    bench = staged(items.select(key.alias("item"), F.col(item_id).alias("item_id"), words.alias("words")).where(F.size("words") >= shingle).dropDuplicates(["item"]), "item-words")
    bench = bench.select("item", "item_id", F.size("words").alias("n_words"), "words", _weighted(F.col("words"), shingle).alias("weighted"))
    bench = staged(bench.select("*", total_weight(F.col("weighted")).alias("item_total"), simhash(F.col("weighted")).alias("item_print")), "items")
    grams = bench.select("item", "n_words", F.posexplode(_tuples(F.col("words"), shingle)).alias("i", "g")).where(F.col(f"g.w{shingle - 1}").isNotNull())
    grams = grams.select(F.xxhash64(*(F.col(f"g.w{k}") for k in range(shingle))).alias("h"), "item", "n_words", "i")
    asking = ["item"] if exact else []
    grams = staged(grams if exact else grams.select("h", "n_words", "i").distinct(), "item-shingles")
    held = small(grams, broadcast_rows)

    words = docs.select(F.col(id_col).alias("doc_id"), text_key(F.col(text_col)).alias("text_key"), words_of(F.col(text_col)).alias("words"))
    each = words.select("doc_id", "text_key", "words", F.posexplode(_tuples(F.col("words"), shingle)).alias("j", "g")).where(F.col(f"g.w{shingle - 1}").isNotNull())
    each = each.select("doc_id", "text_key", "words", "j", F.xxhash64(*(F.col(f"g.w{k}") for k in range(shingle))).alias("h"))
    start = F.greatest(F.col("j") - F.col("i"), F.lit(0)).alias("start_word")
    place = ["doc_id", "text_key", "start_word", "n_words"]
    cut = F.slice("words", F.col("start_word") + 1, F.col("n_words")).alias("window")
    if held is not grams:  # broadcast: the words are at hand where a shingle meets an item
        window = each.join(held, "h").select("doc_id", "text_key", "words", start, "n_words", *asking).select(*place, *asking, cut)
    else:
        at = each.drop("words").join(grams, "h").select("doc_id", "text_key", start, "n_words", *asking).distinct()
        at = at.select(*(F.col(c).alias(f"at_{c}") if c in ("doc_id", "text_key") else F.col(c) for c in at.columns))
        same = F.col("doc_id").eqNullSafe(F.col("at_doc_id")) & (F.col("text_key") == F.col("at_text_key"))
        window = words.join(at, same).select(*place, *asking, cut)
    # windows of one place hold equal words; what a window holds is named by a digest
    window = window.groupBy(*place, *asking).agg(F.first("window").alias("window"))
    window = staged(window.select(*place, *asking, F.md5(F.array_join("window", " ")).alias("holds"), "window"), "windows")

    # equal windows (copies of one passage) are fingerprinted and compared once
    texts = window.groupBy("holds", "n_words").agg(F.first("window").alias("window")).withColumn("weighted", _weighted(F.col("window"), shingle)).where(F.size("weighted") > 0)
    prints = texts.select("holds", "n_words", "weighted", total_weight(F.col("weighted")).alias("total"), simhash(F.col("weighted")).alias("print"))
    prints = staged(prints, "prints")
    distance = F.bit_count(F.col("print").bitwiseXOR(F.col("item_print"))).cast("int")
    if exact:
        pairs = window.select("holds", "n_words", "item").distinct()
    else:
        flips, width = radius // blocks, BITS // blocks
        parts = F.posexplode(blocks_of(F.col("item_print"), blocks)).alias("block", "bits")
        index = bench.select("n_words", "item", "item_print", parts)
        index = index.select("n_words", "item", "item_print", "block", F.explode(F.transform(F.lit(near_patterns(width, flips)).cast("array<long>"), lambda p: p.bitwiseXOR(F.col("bits")))).alias("bits"))
        index = staged(index, "item-index")
        probe = prints.select("holds", "n_words", "print", F.posexplode(blocks_of(F.col("print"), blocks)).alias("block", "bits"))
        # a pair is kept in the first block in which both are that near, so it is compared once
        near = F.transform(blocks_of(F.col("print").bitwiseXOR(F.col("item_print")), blocks), lambda x: F.bit_count(x) <= flips)
        found = probe.join(small(index, broadcast_rows), ["n_words", "block", "bits"])
        pairs = found.where((distance <= radius) & (F.array_position(near, True) - 1 == F.col("block"))).select("holds", "n_words", "item")
    pairs = staged(pairs, "pairs")
    both = pairs.join(prints, ["holds", "n_words"]).join(bench.select("item", "item_id", "n_words", F.col("weighted").alias("item_weighted"), "item_total", "item_print"), ["item", "n_words"])
    both = both.select("holds", "n_words", "item_id", distance.alias("distance"), (F.col("total") + F.col("item_total")).alias("sum"), common_weight(F.col("weighted"), F.col("item_weighted")).alias("both"))
    scored = staged(both, "compared").withColumn("similarity", F.col("both") / (F.col("sum") - F.col("both"))).where(F.col("similarity") >= similarity).drop("sum", "both")
    where = window.select(*place, "holds").distinct() if exact else window.select(*place, "holds")
    return where.join(small(scored, broadcast_rows // 10), ["holds", "n_words"]).drop("holds")


def contaminated_windows(
    docs: DataFrame, items: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text",
    shingle: int = 5, radius: int = 15, blocks: int = 4, similarity: float = 0.8, exact: bool = False, broadcast_rows: int = 1_000_000,
) -> DataFrame:
    """``doc_id, item_id, start_word, n_words, distance, similarity`` of the best window of each pair."""
    hits = _hits(
        docs, items, id_col=id_col, text_col=text_col, item_id=item_id, item_text=item_text, shingle=shingle, radius=radius, blocks=blocks, similarity=similarity, exact=exact,
        broadcast_rows=broadcast_rows,
    )
    best = F.min(F.struct((-F.col("similarity")).alias("s"), F.col("start_word").alias("start"), F.col("n_words").alias("n"), F.col("distance").alias("d"))).alias("best")
    pairs = hits.groupBy("doc_id", "item_id").agg(best)
    return pairs.select("doc_id", "item_id", F.col("best.start").alias("start_word"), F.col("best.n").alias("n_words"), F.col("best.d").alias("distance"), (-F.col("best.s")).alias("similarity"))


def decontaminated(
    docs: DataFrame, items: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text",
    shingle: int = 5, radius: int = 15, blocks: int = 4, similarity: float = 0.8, exact: bool = False, broadcast_rows: int = 1_000_000,
) -> DataFrame:
    """``docs`` without the rows whose text holds a window of an item; all its columns are kept.

    Each row goes or stays by its own text, whether its id is null or repeated.
    """
    hits = _hits(
        docs, items, id_col=id_col, text_col=text_col, item_id=item_id, item_text=item_text, shingle=shingle, radius=radius, blocks=blocks, similarity=similarity, exact=exact,
        broadcast_rows=broadcast_rows,
    )
    hit = staged(hits.select(F.col("doc_id").alias("__hit"), F.col("text_key").alias("__key")).distinct(), "hits")
    same = docs[id_col].eqNullSafe(F.col("__hit")) & (text_key(docs[text_col]) == F.col("__key"))
    return docs.join(small(hit, broadcast_rows), same, "left_anti").select(*(docs[c] for c in docs.columns))

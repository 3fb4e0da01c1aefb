"""Similarity self-join on word-shingle sets with prefix trees.

The join finds every pair of documents whose shingle sets have a Jaccard
similarity of at least ``threshold`` and returns what the pairs connect.

How the work is spread:

1. One Python pass turns each text into its set of 64-bit shingle hashes and keeps
   the set's size, a 128-bit digest of the set and a *routing prefix*: the
   smallest hashes of the set. Equal sets collapse to one representative by a
   partial aggregation on the digest, so copies never meet each other again.
2. Routing. Two sets that match share many elements of their routing prefixes:
   with the prefix lengthened by ``k`` elements beyond the usual bound they share
   at least ``k + 1``. Elements that only one set holds are dropped after a
   count, the ``k`` most frequent elements of each prefix are dropped too, and what is
   left still holds a common element for every match. Very common passages
   fall into those ``k``.
3. Sets joined by left-over elements form candidate groups (connected by min-label
   propagation). A group up to ``block_rows`` sets is one prefix-tree task.
   A larger group is cut into blocks: each set meets a few pivots, then each
   block is joined alone, and only sets outside the group's largest component go
   on, as (block, block) tasks. No task holds more than two blocks, no pairs
   are written, and no match between components is lost.
4. Inside a task, sets are ordered by falling frequency and put in a path-compressed
   trie. A probe walks the trie once, adding up the overlap with each shared
   path; a subtree is left as soon as the overlap so far plus what can still come is
   too small for any set below it. Sets already connected are skipped.

Defined results: null or blank text has an empty set and links with nothing (its
component is its own ``doc_id``); fewer words than ``words`` make one
shingle; repeated rows get equal results; ties go to the smaller id; a similarity equal to the threshold
links; an empty table gives no rows. A null id is kept and takes part, but never names a component unless all
ids of it are null.
"""

from __future__ import annotations

import math
from bisect import bisect_right
from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spark_er.llm.arrow import slices, text_batches, values
from spark_er.llm.staging import hot_keys, skew_join, small, staged
from spark_er.operators.components import connected_components

LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))
CACHE_WORDS = 150_000
MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(32))) * MULTIPLIER
    return h ^ (h >> np.uint64(29))


def shingle_set(text: str | None, words: int, known: dict[bytes, int]) -> np.ndarray:
    """Sorted distinct shingle hashes of ``text``; ``known`` caches word hashes."""
    if not text:
        return np.empty(0, np.uint64)
    ids = []
    for w in text.encode("utf-8", "surrogatepass").translate(LOWER).split():
        v = known.get(w)
        if v is None:
            if len(known) >= CACHE_WORDS:
                known.clear()
            v = known[w] = xxhash.xxh64_intdigest(w)
        ids.append(v)
    n = len(ids)
    if not n:
        return np.empty(0, np.uint64)
    w = np.array(ids, np.uint64)
    take = min(words, n)
    h = np.full(n - take + 1, np.uint64(take))
    for k in range(take):
        h = _mix(h) + w[k : n - take + 1 + k]
    return np.unique(_mix(h))


def routing(n: int, t: Fraction, spare: float) -> tuple[int, int]:
    """Length of the routing prefix of a set of n elements, and how many it may drop.

    ``p`` elements hold a common one for every match; ``extra(n)`` more make that
    ``1 + extra`` of the smaller set. A partner has at least ``t * n`` elements and
    ``extra`` never falls as n grows, so dropping ``extra(t * n)`` is safe for both.
    """

    def extra(m: int) -> int:
        return min(math.ceil(t * m) - 1, max(math.ceil(spare * m), 32))

    return n - math.ceil(t * n) + 1 + extra(n), extra(math.ceil(t * n))


def _encode(words: int, t: Fraction, spare: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[bytes, int] = {}
        for b in slices(batches, 2000):
            sizes, digests, heads, ends, drops = [], [], [], [0], []
            for text in values(b.column(1)):
                u = shingle_set(text, words, known)
                n = len(u)
                sizes.append(n)
                digests.append(xxhash.xxh3_128_digest(u.tobytes()) if n else None)
                length = drop = 0
                if n and math.ceil(t * (n + 1)) <= n:  # else only an equal set can match
                    length, drop = routing(n, t, spare)
                    heads.append(u[:length].view(np.int64))
                ends.append(ends[-1] + length)
                drops.append(drop)
            flat = np.concatenate(heads) if heads else np.empty(0, np.int64)
            yield pa.RecordBatch.from_arrays(
                [
                    b.column(0),
                    pa.array(sizes, pa.int64()),
                    pa.array(digests, pa.binary()),
                    pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat, pa.int64())),
                    pa.array(drops, pa.int64()),
                ],
                names=["doc_id", "n_shingles", "digest", "head", "may_drop"],
            )

    return run


def _sets(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[bytes, int] = {}
        for b in slices(batches, 500):
            out = [shingle_set(x, words, known).tobytes() for x in values(b.column(1))]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.binary())], names=["rep", "elements"])

    return run


class PrefixTree:
    """Sets over one element order, path-compressed, searched with overlap bounds.

    A node is ``[edge, children, rows, longest, shortest]``: the elements on the way into
    it, child nodes by first element, the sets that end here, and the greatest
    and least size of a set at or below it.
    """

    def __init__(self, t: Fraction) -> None:
        self.num, self.den = t.numerator, t.denominator
        self.root: list = [[], {}, [], 0, 1 << 60]

    def needed(self, a: int, b: int) -> int:
        """Least intersection of sets of sizes a and b that match."""
        return -((-self.num * (a + b)) // (self.num + self.den))

    def insert(self, row: int, elements: list[int]) -> None:
        size, node, at = len(elements), self.root, 0
        node[3], node[4] = max(node[3], size), min(node[4], size)
        while at < size:
            child = node[1].get(elements[at])
            if child is None:
                node[1][elements[at]] = [elements[at:], {}, [row], size, size]
                return
            edge = child[0]
            k, most = 1, min(len(edge), size - at)
            while k < most and edge[k] == elements[at + k]:
                k += 1
            if k < len(edge):
                upper = [edge[:k], {edge[k]: child}, [], child[3], child[4]]
                child[0] = edge[k:]
                node[1][elements[at]] = child = upper
            child[3], child[4] = max(child[3], size), min(child[4], size)
            node, at = child, at + k
        node[2].append(row)

    def probe(self, elements: list[int], wanted) -> Iterator[int]:
        """Rows whose set matches; ``wanted(row)`` is asked before a leaf path is read.

        Elements are ranks in the tree's order, ascending.
        """
        own, size = set(elements), len(elements)
        stack = [(c, 0, 0) for c in self.root[1].values()]
        while stack:
            node, overlap, depth = stack.pop()
            if node[3] * self.den < self.num * size or node[4] * self.num > self.den * size:
                continue
            leaf = not node[1]
            if leaf and not any(map(wanted, node[2])):
                continue
            edge = node[0]
            overlap += len(own.intersection(edge))
            depth += len(edge)
            # both what the sets below and what this set still have bound the overlap to come
            ahead = min(node[3] - depth, size - bisect_right(elements, edge[-1]))
            if overlap + ahead < self.needed(size, max(node[4], depth)):
                continue
            if node[2] and overlap >= self.needed(size, depth):
                yield from (r for r in node[2] if wanted(r))
            stack.extend((c, overlap, depth) for c in node[1].values())


class Forest:
    """Union-find whose roots are the least members."""

    def __init__(self, n: int) -> None:
        self.up = list(range(n))

    def root(self, x: int) -> int:
        up = self.up
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def join(self, a: int, b: int) -> bool:
        a, b = self.root(a), self.root(b)
        if a == b:
            return False
        self.up[max(a, b)] = min(a, b)
        return True


def _ranked(sets: list[np.ndarray]) -> list[list[int]]:
    """Sets as ascending ranks in one order of all their elements: frequent first."""
    if not sets:
        return []
    values, inverse, counts = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    rank = np.empty(len(values), np.int64)
    rank[np.lexsort((values, -counts))] = np.arange(len(values))
    cuts = np.cumsum([len(s) for s in sets])[:-1]
    return [np.sort(x).tolist() for x in np.split(rank[inverse], cuts)]


def connect(sets: list[np.ndarray], comp: list[int], left: list[bool], right: list[bool], t: Fraction) -> list[tuple[int, int]]:
    """Links (row, row) that connect components, between ``left`` and ``right`` rows.

    Every match between a left and a right row is implied by the given components
    and the returned links together.
    """
    ranked = _ranked(sets)
    first: dict[int, int] = {}
    forest = Forest(len(sets))
    for i, c in enumerate(comp):
        forest.join(i, first.setdefault(c, i))
    links: list[tuple[int, int]] = []
    order = sorted(range(len(sets)), key=lambda i: (len(ranked[i]), i))
    trees = {"left": PrefixTree(t), "right": PrefixTree(t)}
    same = left == right
    for i in order:
        for side, is_in in (("right", left), ("left", right)):
            if not is_in[i] or same and side == "right":
                continue
            # a yield may join more components; wanted() sees that at once
            for j in trees[side].probe(ranked[i], lambda j, i=i: forest.root(j) != forest.root(i)):
                if forest.join(i, j):
                    links.append((i, j))
        if left[i]:
            trees["left"].insert(i, ranked[i])
        if right[i] and not same:
            trees["right"].insert(i, ranked[i])
    return links


LINKS = "a long, b long"


def _link_task(t: Fraction):
    """One bin of units; a unit is joined alone. role: 0 both sides, 1 left, 2 right."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        found = []
        pdf = pdf.drop_duplicates(["unit", "rep", "role", "elements"]).sort_values(["unit", "rep", "role"], kind="stable")
        for _, part in pdf.groupby("unit", sort=False):
            role, rep = part["role"].tolist(), part["rep"].tolist()
            sets = [np.frombuffer(x, np.uint64) for x in part["elements"]]
            links = connect(sets, part["comp"].tolist(), [r != 2 for r in role], [r != 1 for r in role], t)
            found += [(rep[i], rep[j]) for i, j in links]
        return pd.DataFrame(found, columns=["a", "b"]).astype("int64")

    return run


def _joined(rows: DataFrame, t: Fraction, bin_rows: int) -> DataFrame:
    """Links of all units of ``rows`` (unit, rep, comp, elements, role)."""
    bins = max(1, rows.count() // bin_rows)
    binned = rows.withColumn("bin", F.pmod(F.xxhash64("unit"), F.lit(bins)))
    return binned.groupBy("bin").applyInPandas(_link_task(t), LINKS)


def components(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """``id, label``: the least reachable vertex of each vertex (column id); edges have columns a, b."""
    found = connected_components(edges.select(F.col("a").alias("left_id"), F.col("b").alias("right_id")))
    return vertices.join(found.withColumnRenamed("eid", "id"), "id", "left").select("id", F.coalesce("component", "id").alias("label"))


def jaccard_components(
    docs: DataFrame,
    *,
    id_col: str = "doc_id",
    text_col: str = "text",
    words: int = 4,
    threshold: Fraction | str = "0.85",
    spare: float = 0.07,
    block_rows: int = 256,
    pivots: int = 8,
    broadcast_rows: int = 200_000,
) -> DataFrame:
    """``doc_id, n_shingles, component_id``, one row per row of ``docs``."""
    text_batches(docs.sparkSession)
    t = Fraction(threshold)
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    coded = staged(texts.mapInArrow(_encode(words, t, spare), "doc_id long, n_shingles long, digest binary, head array<long>, may_drop long"), "shingles")
    classes = staged(
        coded.where("digest is not null")
        .groupBy("digest")
        .agg(F.min("doc_id").alias("rep"), F.first("head").alias("head"), F.first("may_drop").alias("may_drop"), F.count("*").alias("n")),
        "classes",
    )
    links = _links(texts, classes.where("rep is not null"), words, t, block_rows, pivots, broadcast_rows)
    ends = links.select(F.col("a").alias("id")).union(links.select(F.col("b").alias("id"))).distinct()
    label = components(ends, links)
    named = staged(classes.join(label, classes["rep"] == label["id"], "left").select("digest", "n", F.coalesce("label", "rep").alias("component_id")), "named")
    texts_of = coded.select("doc_id", "n_shingles", "digest")
    rows = classes.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    # copies of one text may be a third of all rows, and so may rows without a word, which are linked with nothing
    filled = skew_join(texts_of.where("digest is not null"), named.drop("n"), "digest", hot_keys(named, "digest", rows)).select("doc_id", "n_shingles", "component_id")
    return filled.unionByName(texts_of.where("digest is null").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id")))


def _candidates(classes: DataFrame) -> DataFrame:
    """``(rep, group)``: sets that share what is left of their routing prefixes."""
    routed = classes.select("rep", "may_drop", F.explode("head").alias("element"))
    seen = staged(routed.groupBy("element").agg(F.count("*").alias("n")).where("n > 1"), "seen")
    rows = classes.agg(F.coalesce(F.sum(F.size("head")), F.lit(0))).first()[0]
    by_df = Window.partitionBy("rep").orderBy(F.desc("n"), F.desc("element"))
    kept = staged(
        skew_join(routed, seen, "element", hot_keys(seen, "element", rows)).withColumn("at", F.row_number().over(by_df)).where("at > may_drop").select("rep", "element"),
        "kept",
    )
    hubs = staged(kept.groupBy("element").agg(F.min("rep").alias("hub"), F.count("*").alias("n")).where("n > 1"), "hubs")
    stars = skew_join(kept, hubs, "element", hot_keys(hubs, "element", kept.count())).where("rep <> hub").select(F.col("rep").alias("a"), F.col("hub").alias("b")).distinct()
    stars = staged(stars, "stars")
    ends = stars.select(F.col("a").alias("id")).union(stars.select(F.col("b").alias("id"))).distinct()
    return components(ends, stars).select(F.col("id").alias("rep"), F.col("label").alias("grp"))


def _links(texts, classes, words, t, block_rows, pivots, broadcast_rows) -> DataFrame:
    groups = staged(_candidates(classes), "groups")
    sizes = staged(groups.groupBy("grp").agg(F.count("*").alias("n")).withColumn("size", F.col("n")), "sizes")
    groups = skew_join(groups, sizes, "grp", hot_keys(sizes, "grp", groups.count())).drop("n")
    ids = small(groups.select(F.col("rep").alias("doc_id")), broadcast_rows)
    sets = texts.join(ids, "doc_id").mapInArrow(_sets(words), "rep long, elements binary")
    blocks = F.ceil(F.col("size") / block_rows)
    member = staged(
        sets.join(groups, "rep").withColumn("block", F.pmod(F.xxhash64("rep"), blocks)), "members"
    )
    plain = member.select(F.concat_ws(":", "grp", "block").alias("unit"), "rep", F.col("rep").alias("comp"), "elements", F.lit(0).alias("role"))
    large = sizes.where(F.col("size") > block_rows)
    if large.isEmpty():
        return staged(_joined(plain, t, block_rows // 2), "links")

    # pivots: a few sets of a large group sit in each of its blocks
    big = member.where(F.col("size") > block_rows)
    chosen = big.select("grp", "size", "rep", F.xxhash64("rep").alias("h")).withColumn(
        "at", F.row_number().over(Window.partitionBy("grp").orderBy("h", "rep"))
    ).where(F.col("at") <= pivots).select("rep")
    spread = F.explode(F.sequence(F.lit(0).cast("long"), blocks.cast("long") - 1))
    guests = big.join(chosen, "rep").withColumn("to", spread).where("to <> block").select(
        F.concat_ws(":", "grp", "to").alias("unit"), "rep", F.col("rep").alias("comp"), "elements", F.lit(0).alias("role")
    )
    near = staged(_joined(plain.union(guests), t, block_rows // 2), "links")

    # what is outside its group's largest component meets all blocks of the group
    ids = big.select(F.col("rep").alias("id"))
    label = staged(components(ids, near).distinct(), "labels")
    marked = big.join(label.withColumnRenamed("id", "rep"), "rep")
    tally = marked.groupBy("grp", "label").agg(F.count("*").alias("n"))
    main = staged(tally.groupBy("grp").agg(F.max_by("label", F.struct("n", -F.col("label"))).alias("main"), (F.sum("n") - F.max("n")).alias("out")), "main")
    marked = staged(marked.join(main.where("out > 0"), "grp"), "marked")
    outer_blocks = F.ceil(F.col("out") / block_rows)
    outer = marked.where("label <> main").withColumn("ublock", F.pmod(F.xxhash64("rep"), outer_blocks)).withColumn("block", spread)
    inner = marked.withColumn("ublock", F.explode(F.sequence(F.lit(0).cast("long"), outer_blocks.cast("long") - 1)))
    unit = F.concat_ws(":", "grp", "block", "ublock").alias("unit")
    crossed = outer.select(unit, "rep", F.col("label").alias("comp"), "elements", F.lit(1).alias("role")).union(
        inner.select(unit, "rep", F.col("label").alias("comp"), "elements", F.lit(2).alias("role"))
    )
    return near.union(staged(_joined(crossed, t, block_rows // 2), "links"))


def keep_representatives(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", broadcast_rows: int = 2_000_000, **options) -> DataFrame:
    """``docs`` with one document of each component, the one with the least id; all columns stay.

    Rows that repeat an id are one document: the first of them in column order stays. Rows
    without an id stay.
    """
    comp = staged(jaccard_components(docs, id_col=id_col, text_col=text_col, **options), "components")
    gone = comp.where("component_id <> doc_id").select(F.col("doc_id").alias("__gone")).distinct()
    out = docs.join(small(gone, broadcast_rows), F.col(id_col).cast("long") == F.col("__gone"), "left_anti")
    if comp.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").isEmpty():
        return out
    first = F.row_number().over(Window.partitionBy(id_col).orderBy(*docs.columns))
    return out.withColumn("__at", first).where((F.col("__at") == 1) | F.col(id_col).isNull()).drop("__at")

"""Exact top-k by inner product, by no-random-access aggregation of sorted lists.

Vectors are whole numbers. Candidates are packed, partition by partition, into blocks of ``block_rows`` with one
sorted list per dimension; queries into blocks of ``query_rows``. Every query block meets every candidate block in
one cell of a grid of (candidate part, query group) numbers. A cell holds ``chain`` candidate blocks at most, and
the query blocks of its group come to it one after the other.

For a query, list d is read from the end that its sign asks for, all lists to the same depth, an eighth
of the block at a time. A vector seen in a list adds its product there; where it is not seen, the list's frontier
bounds it from above. After the first step the vectors that lead by what is read are resolved: the
k-th best of these and of earlier blocks is a lower bound of the k-th best score, and rises with each step. Reading
goes on while a vector that no list has shown could still qualify, and stops when all but an eighth of the block cannot. The
final scores of what is left are then resolved. Ties stay in play until the end and go to the smaller id.

Defined results: a vector that is null, empty, or holds a null, NaN or infinite component takes no
part; vectors of other lengths than the query's are not compared with it; a query never meets
a row with its own id; repeated rows count once each; an empty table gives no rows.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spark_er.llm.arrow import text_batches
from spark_er.llm.staging import staged

STEPS = 8
FEW = 8  # reading stops when less than one vector in so many is left
CELL_TASKS = 100_000
EXACT = 1 << 52  # whole numbers below this are exact as doubles, which are much faster to multiply


class SortedLists:
    """One block: sorted lists of every dimension over m vectors."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray) -> None:
        by_id = np.argsort(ids, kind="stable")
        self.ids, self.vectors = ids[by_id], vectors[by_id].astype(np.int64)
        self.most = int(np.abs(self.vectors).max())
        self.doubles = self.vectors.astype(np.float64)
        # (end, dims, m): each list as read from its great end, and from its small one
        rising = np.argsort(self.vectors.T, axis=1, kind="stable")
        self.order = np.stack([rising[:, ::-1], rising])
        self.values = np.take_along_axis(self.doubles.T[None], self.order, axis=2)
        self.resolved = 0  # final scores worked out, over all searches

    def _resolve(self, rows: np.ndarray, q: np.ndarray) -> np.ndarray:
        self.resolved += len(rows)
        return self.doubles[rows] @ q

    def search(self, query: np.ndarray, own: int, k: int, floor: int | None) -> tuple[np.ndarray, np.ndarray]:
        """Ids and scores of all vectors that may be among the k best, given a score ``floor`` to reach."""
        _, dims, m = self.order.shape
        query = query.astype(np.int64)
        other = np.flatnonzero(self.ids != own)
        if 2 * dims * self.most * int(np.abs(query).max()) >= EXACT:  # bounds in doubles would round: resolve all
            self.resolved += len(other)
            return self.ids[other], self.vectors[other] @ query
        q, lists = query.astype(np.float64), np.arange(dims)
        end = (query < 0).astype(np.intp)
        left, need = other, -np.inf if floor is None else floor
        for step in range(1, STEPS):
            if len(left) <= max(m // FEW, 2 * k):
                break
            depth = m * step // STEPS
            if not depth:
                continue
            frontier = q * self.values[end, lists, depth - 1]
            unseen = frontier.sum()
            if unseen >= need > -np.inf:
                continue  # a vector that no list has shown could still qualify
            got = self.values[end, lists, :depth]
            got *= q[:, None]
            got -= frontier[:, None]
            upper = unseen + np.bincount(self.order[end, lists, :depth].ravel(), weights=got.ravel(), minlength=m)
            left = left[upper[left] >= need]
            if len(left) > 2 * k:
                leaders = left[np.argpartition(upper[left], len(left) - 2 * k)[-2 * k :]]
                need = max(need, np.partition(self._resolve(leaders, q), k)[k])
                left = left[upper[left] >= need]
        return self.ids[left], np.rint(self._resolve(left, q)).astype(np.int64)


def _narrow(vectors: np.ndarray) -> np.ndarray:
    """The least type that holds the values: what a block weighs on its way."""
    for kind in (np.int16, np.int32):
        if np.abs(vectors).max() <= np.iinfo(kind).max:
            return vectors.astype(kind)
    return vectors


def _blocks(rows_per_block: int):
    """Pack rows (vec_id, v array<long>) into blocks of one length each, partition by partition."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}

        def out(dims: int) -> pa.RecordBatch:
            ids, vectors = zip(*held.pop(dims))
            data = pickle.dumps((np.array(ids, np.int64), _narrow(np.array(vectors, np.int64))))
            return pa.RecordBatch.from_arrays([pa.array([dims], pa.int32()), pa.array([data], pa.binary())], names=["dims", "data"])

        for b in batches:
            for i, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                mine = held.setdefault(len(v), [])
                mine.append((i, v))
                if len(mine) == rows_per_block:
                    yield out(len(v))
        for dims in list(held):
            yield out(dims)

    return run


def best_in_chain(blocks: list[SortedLists], query: np.ndarray, own: int, k: int) -> list[tuple[int, int]]:
    """(-score, id) of the k best of all blocks; the k-th best so far is the floor of the next block."""
    top: list[tuple[int, int]] = []
    for block in blocks:
        ids, scores = block.search(query, own, k, -top[-1][0] if len(top) == k else None)
        if len(ids) > k:  # sorted by id within a block, so a stable sort breaks ties by id
            pick = np.lexsort((ids, -scores))[:k]
            ids, scores = ids[pick], scores[pick]
        top = sorted(top + [(-s, i) for s, i in zip(scores.tolist(), ids.tolist())])[:k]
    return top


def _search(k: int):
    """Rows come cell by cell, the candidate blocks of a cell before its query blocks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cell, lists = None, {}
        for b in batches:
            for part, group, is_query, dims, data in zip(*(b.column(i) for i in range(5))):
                at = (part.as_py(), group.as_py())
                if at != cell:
                    cell, lists = at, {}
                held = pickle.loads(data.as_py())
                if not is_query.as_py():
                    lists.setdefault(dims.as_py(), []).append(SortedLists(*held))
                    continue
                rows = []
                for q, v in zip(*held):
                    rows += [(int(q), i, -s) for s, i in best_in_chain(lists.get(dims.as_py(), []), v, int(q), k)]
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], names=["query_id", "vec_id", "score"])

    return run


def whole_vectors(vectors: DataFrame, *, id_col: str = "vec_id", vector_col: str = "embedding", scale: int = 256) -> DataFrame:
    """``vec_id, v``: floor(scale * x) of each component as double; unusable vectors left out."""
    x = F.col(vector_col).cast("array<double>")
    usable = F.col(vector_col).isNotNull() & (F.size(x) > 0) & F.col(id_col).isNotNull() & F.forall(x, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < F.lit(float("inf"))))
    return vectors.where(usable).select(F.col(id_col).cast("long").alias("vec_id"), F.transform(x, lambda e: F.floor(e * scale).cast("long")).alias("v"))


def exact_top_k(vectors: DataFrame, queries: DataFrame, *, k: int = 5, block_rows: int = 4096, query_rows: int = 512, chain: int = 4, group: int = 8) -> DataFrame:
    """``query_id, rank, vec_id, score`` of each row of ``queries`` against all rows of ``vectors``.

    Both have columns vec_id, v. A cell holds about ``chain`` candidate blocks and is met by ``group`` query blocks; so
    both sides are copied, block by block, to the cells of the grid, and no two blocks are joined by a key.
    """
    text_batches(vectors.sparkSession, 64)  # rows are whole blocks
    queries = queries.groupBy("vec_id").agg(F.min("v").alias("v"))  # a repeated query is asked once
    kinds = "dims int, data binary"
    spread = lambda df, size: df.select("vec_id", "v").repartition(max(1, -(-df.count() // size)))
    c = staged(spread(vectors, block_rows).mapInArrow(_blocks(block_rows), kinds), "lists")
    q = staged(spread(queries, query_rows).mapInArrow(_blocks(query_rows), kinds), "queries")
    parts, groups = max(1, -(-c.count() // chain)), max(1, -(-q.count() // group))
    dealt = lambda n: F.pmod(F.xxhash64("dims", "data"), F.lit(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    here = c.select(dealt(parts).alias("part"), every(groups).alias("group"), F.lit(False).alias("is_query"), "dims", "data")
    moved = q.select(every(parts).alias("part"), dealt(groups).alias("group"), F.lit(True).alias("is_query"), "dims", "data")
    cells = here.unionByName(moved).repartition(min(parts * groups, CELL_TASKS), "part", "group").sortWithinPartitions("part", "group", "is_query")
    found = cells.mapInArrow(_search(k), "query_id long, vec_id long, score long")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")

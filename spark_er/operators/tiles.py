"""Scores of all pairs of a block, worked out in tiles by matrix products.

A block's entities are dealt into tiles of about ``tile_rows`` by a hash of their ids; a task gets one tile or two, and each
entity goes to as many tasks as its block has tiles. Inside a task the entities are rows and their elements columns, and one
product of the two matrices holds the overlaps of all pairs. So no pair carries features, no element makes a pair of rows of
its own, and the largest task is two tiles, whatever the block. Blocks of long texts have more tiles of fewer entities.

Overlaps of sets are whole numbers below 2^24, which single precision holds exactly; weighted ones are summed in double precision.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spark_er.sources.arrow import text_batches, values
from spark_er.sources.shared import small, staged

COLUMNS = 2048
OUT_ROWS = 200_000
TILE_LOAD = 8_000_000

SIMILARITIES: dict[str, Callable[[np.ndarray, np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]] = {
    "jaccard": lambda both, a, b: (both, a + b - both),
    "dice": lambda both, a, b: (2 * both, a + b),
    "overlap": lambda both, a, b: (both, np.minimum(a, b)),
    "cosine": lambda both, a, b: (both, np.sqrt(a * b)),
}


def gram_codes(text: str | None, n: int) -> np.ndarray:
    """Distinct n-grams of a text as numbers: exact up to three characters, 64-bit hashes beyond. A shorter text is one gram."""
    if not text:
        return np.empty(0, np.int64)
    c = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64) + np.uint64(1)
    take = min(n, len(c))
    out = np.zeros(len(c) - take + 1, np.uint64)
    for k in range(take):
        at = c[k : len(c) - take + 1 + k]
        if n <= 3:  # 21 bits for each character, and none is 0
            out = (out << np.uint64(21)) | at
        else:
            out = (out ^ at) * np.uint64(0x9E3779B97F4A7C15)
            out ^= out >> np.uint64(29)
    return np.unique(out.view(np.int64))


def products(codes: list[np.ndarray], weights: list[np.ndarray] | None, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Overlap, or dot product, of each left row with each right one."""
    kind = np.float32 if weights is None else np.float64
    out = np.zeros((len(left), len(right)), kind)
    row = np.repeat(np.arange(len(codes)), [len(x) for x in codes])
    _, inverse, counts = np.unique(np.concatenate(codes), return_inverse=True, return_counts=True)
    kept = np.flatnonzero(counts > 1)  # what one row holds alone makes no pair
    column = np.full(len(counts), -1, np.int64)
    column[kept] = np.arange(len(kept))
    column = column[inverse]
    order = np.argsort(column, kind="stable")
    column, row = column[order], row[order]
    weight = None if weights is None else np.concatenate(weights)[order]
    same = left is right
    place = np.full((2, len(codes)), -1, np.int64)
    place[0, left], place[1, right] = np.arange(len(left)), np.arange(len(right))
    for first in range(0, len(kept), COLUMNS):
        lo, hi = np.searchsorted(column, [first, first + COLUMNS])
        sides = []
        for s, rows in ((0, left), (1, right)):
            at = place[s, row[lo:hi]]
            here = at >= 0
            m = np.zeros((len(rows), min(COLUMNS, len(kept) - first)), kind)
            m[at[here], column[lo:hi][here] - first] = 1 if weight is None else weight[lo:hi][here]
            sides.append(m)
            if same:
                sides.append(m)
                break
        out += sides[0] @ sides[1].T
    return out


class Grams:
    """Sets of character n-grams of the texts in the feature column, which are lower-cased already."""

    load = "length(text)"

    def __init__(self, n: int = 3, sim: str = "jaccard", above: float | None = None) -> None:
        self.n, self.sim, self.above = n, sim, above

    def read(self, batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, None]]:
        return ((gram_codes(t, self.n), None) for t in values(batch.column("text")))

    def scores(self, rows: list, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        codes = [r[0] for r in rows]
        size = np.array([len(c) for c in codes], np.float64)
        both = products(codes, None, left, right).astype(np.float64)
        top, bottom = SIMILARITIES[self.sim](both, size[left][:, None], size[right][None, :])
        sim = np.divide(top, bottom, out=np.zeros_like(both), where=bottom > 0)
        return sim, np.broadcast_to(bottom > 0, sim.shape)


class Vectors:
    """Sparse vectors: distinct element numbers, and their weights."""

    load = "size(elements)"

    def __init__(self, above: float | None = None) -> None:
        self.above = above

    def read(self, batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        elements, weights = batch.column("elements"), batch.column("weights")
        return ((e.values.to_numpy(), w.values.to_numpy()) for e, w in zip(elements, weights))

    def scores(self, rows: list, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        sim = products([r[0] for r in rows], [r[1] for r in rows], left, right)
        return sim, np.ones(sim.shape, bool)


NO_SCORE = -1e300


class Directions:
    """Vectors of numbers, normalised already; one without direction is null."""

    load = "size(vector)"

    def __init__(self, digits: int) -> None:
        self.digits = digits

    def read(self, batch: pa.RecordBatch) -> Iterator[np.ndarray | None]:
        return (v.values.to_numpy() if v.is_valid else None for v in batch.column("vector"))

    def scores(self, rows: list, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rounded products; of vectors of different lengths, or without direction, there is none, and NaN comes before all."""
        width = np.array([-1 if v is None else len(v) for v in rows])
        m = np.zeros((len(rows), max(width.max(), 1)))
        for k, v in enumerate(rows):
            if v is not None:
                m[k, : len(v)] = v
        sim = (m[left] @ m[right].T) * 10.0**self.digits
        sim = np.copysign(np.floor(np.abs(sim) + 0.5), sim) + 0.0
        sim[np.isnan(sim)] = np.inf
        sim[(width[left][:, None] != width[right][None, :]) | (width[left] < 0)[:, None]] = NO_SCORE
        return sim


def _nearest(kernel, x: int, y: int, ids: list[int], tiles: list[int], rows: list) -> Iterator[pa.RecordBatch]:
    """For each row of either tile the best of the other; of equal scores the least id."""
    eid, tile = np.array(ids, np.int64), np.array(tiles)
    order = np.argsort(eid, kind="stable")
    eid, tile, rows = eid[order], tile[order], [rows[k] for k in order]
    left, right = np.flatnonzero(tile == x), np.flatnonzero(tile == y)
    if not len(left) or not len(right):
        return
    sim = kernel.scores(rows, left, right)
    sim[eid[left][:, None] == eid[right][None, :]] = -np.inf
    for mine, other, s in ((left, right, sim),) if x == y else ((left, right, sim), (right, left, sim.T)):
        at = s.argmax(axis=1)
        best = s[np.arange(len(mine)), at]
        there = best > -np.inf
        yield pa.RecordBatch.from_arrays([pa.array(eid[mine][there]), pa.array(best[there]), pa.array(eid[other][at][there])], names=["eid", "score", "other"])


def _unit(kernel, x: int, y: int, ids: list[int], tiles: list[int], rows: list) -> Iterator[pa.RecordBatch]:
    eid, tile, inside = np.array(ids, np.int64), np.array(tiles), x == y
    left = np.flatnonzero(tile == x)
    right = left if inside else np.flatnonzero(tile == y)
    if len(tile) < 2 or not len(left) or not len(right):
        return
    sim, there = kernel.scores(rows, left, right)
    wanted = eid[left][:, None] != eid[right][None, :]
    if inside:
        wanted &= np.tri(len(left), len(left), -1, dtype=bool)
    if kernel.above is not None:
        wanted &= there & (sim > kernel.above)
    i, j = np.nonzero(wanted)
    for at in range(0, len(i), OUT_ROWS):
        x, y = i[at : at + OUT_ROWS], j[at : at + OUT_ROWS]
        a, b = eid[left[x]], eid[right[y]]
        yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b)), pa.array(sim[x, y], mask=~there[x, y])], names=["left_id", "right_id", "sim"])


def _units(kernel, unit=_unit):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, ids, tiles, rows = None, [], [], []
        for b in batches:
            keys = zip(b.column("bkey").to_pylist(), b.column("x").to_pylist(), b.column("y").to_pylist())
            for key, eid, tile, row in zip(keys, b.column("eid").to_pylist(), b.column("tile").to_pylist(), kernel.read(b)):
                if key != now:
                    if rows:
                        yield from unit(kernel, *now[1:], ids, tiles, rows)
                    now, ids, tiles, rows = key, [], [], []
                ids.append(eid)
                tiles.append(tile)
                rows.append(row)
        if rows:
            yield from unit(kernel, *now[1:], ids, tiles, rows)

    return run


def _dealt(rows: DataFrame, load: str, tile_rows: int, broadcast_rows: int) -> DataFrame:
    """Each row once for every unit (bkey, x, y) that its tile belongs to."""
    text_batches(rows.sparkSession)
    sizes = staged(rows.where("bkey is not null").groupBy("bkey").agg(F.count("*").alias("size"), F.sum(F.expr(load)).alias("load")).where("size > 1"), "block-sizes")
    tiles = F.ceil(F.greatest(F.col("size") / tile_rows, F.coalesce("load", F.lit(0)) / TILE_LOAD)).cast("int")
    dealt = rows.join(small(sizes, broadcast_rows), "bkey").withColumn("tiles", tiles).withColumn("tile", F.pmod(F.xxhash64("eid"), F.col("tiles")).cast("int")).drop("size", "load")
    spread = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1))).drop("tiles")
    units = spread.withColumn("x", F.least("tile", "other")).withColumn("y", F.greatest("tile", "other")).drop("other")
    return units.repartition("bkey", "x", "y").sortWithinPartitions("bkey", "x", "y")


def tile_scores(rows: DataFrame, kernel, *, tile_rows: int = 1024, broadcast_rows: int = 1_000_000) -> DataFrame:
    """``left_id, right_id, sim`` of all pairs inside each block of ``rows`` (bkey, eid and the kernel's columns).

    With ``kernel.above`` only of the pairs above it. Rows without a key are in no block.
    """
    return _dealt(rows, kernel.load, tile_rows, broadcast_rows).mapInArrow(_units(kernel), "left_id long, right_id long, sim double")


def tile_nearest(rows: DataFrame, *, digits: int, tile_rows: int = 2048, broadcast_rows: int = 1_000_000) -> DataFrame:
    """``eid, other``: for each row of ``rows`` (bkey, eid, vector) the one of its block with the largest product, rounded to ``digits``; the least id, if several.

    A unit gives one row for each of its vectors, so no pair leaves it.
    """
    best = _dealt(rows, Directions.load, tile_rows, broadcast_rows).mapInArrow(_units(Directions(digits), _nearest), "eid long, score double, other long")
    return best.groupBy("eid").agg(F.max_by("other", F.struct("score", -F.col("other"))).alias("other"))

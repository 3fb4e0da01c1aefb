"""Exact similarity self-join of texts by their n-gram sets: the stand-in for a perfect match result.

Sets are bitmaps over the most frequent grams, with the rest as lists. Entities are sorted into tiles by set size, and a task
gets one tile or two whose sizes allow a match. Inside it a pair passes three tests of rising cost: the differing bits of two
bitmaps, folded by exclusive or to 16 words, then to 64, are at most as many as the differing grams, which Jaccard above t
bounds by (1 - t) / (1 + t) of both sizes; what is left is counted on whole bitmaps. So no gram makes a pair of rows, and a
common one costs no more than a rare one.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spark_er.operators.tiles import OUT_ROWS, gram_codes
from spark_er.sources.arrow import text_batches, values
from spark_er.sources.shared import local_table, staged

COLUMNS = 32_768
FOLD, FINE = 16, 64
CHUNK = 64
VERIFIED = 20_000
CUT = 8192


def _coded(n: int, keep: Sequence[str] = ()):
    """Sets as compressed differences of sorted codes, with the columns to keep."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            codes = [gram_codes(t, n) for t in values(b.column("text"))]
            packed = [zlib.compress(np.diff(c, prepend=0).tobytes(), 1) for c in codes]
            out = [b.column("eid"), pa.array([len(c) for c in codes], pa.int32()), pa.array(packed, pa.binary())]
            yield pa.RecordBatch.from_arrays([*out, *map(b.column, keep)], names=["eid", "size", "codes", *keep])

    return run


def _codes(packed: bytes) -> np.ndarray:
    return np.cumsum(np.frombuffer(zlib.decompress(packed), np.int64))


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """``code, df`` of the sets of a batch."""
    for b in batches:
        every = [_codes(x) for x in values(b.column("codes"))]
        if every:
            code, df = np.unique(np.concatenate(every), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(code), pa.array(df)], names=["code", "df"])


def _mapped(columns: np.ndarray, keep: Sequence[str] = ()):
    """Sets as compressed bitmaps over ``columns``, and the codes of all other grams."""
    order = np.argsort(columns)
    ordered, words = columns[order], -(-len(columns) // (64 * FINE)) * FINE

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            bits, rest = [], []
            for packed in values(b.column("codes")):
                codes = _codes(packed)
                at = np.minimum(np.searchsorted(ordered, codes), len(ordered) - 1)
                held = ordered[at] == codes
                row = np.zeros(words * 64, np.uint8)
                row[order[at[held]]] = 1
                bits.append(zlib.compress(np.packbits(row).tobytes(), 1))
                rest.append(codes[~held].tobytes())
            out = [b.column("eid"), b.column("size"), pa.array(bits, pa.binary()), pa.array(rest, pa.binary())]
            yield pa.RecordBatch.from_arrays([*out, *map(b.column, keep)], names=["eid", "size", "bits", "rest", *keep])

    return run


def plan_tiles(counts: list[tuple[int, int]], threshold: float, tile_rows: int) -> tuple[list[tuple[int, int, int]], list[tuple[int, int]]]:
    """From sorted (size, rows): (size, first tile, tiles) of each size, and all (tile, tile) that can hold a match."""
    placed, bounds, room = [], [], 0
    for size, rows in counts:
        if rows > tile_rows:  # one size in several tiles
            parts, room = -(-rows // tile_rows), 0
            placed.append((size, len(bounds), parts))
            bounds += [[size, size] for _ in range(parts)]
            continue
        if rows > room:
            bounds.append([size, size])
            room = tile_rows
        placed.append((size, len(bounds) - 1, 1))
        bounds[-1][1], room = size, room - rows
    units = [(x, y) for x in range(len(bounds)) for y in range(x, len(bounds)) if bounds[y][0] * threshold <= bounds[x][1] + 1e-9]
    return placed, units


class _Tile:
    """Rows of one unit, by size."""

    def __init__(self, rows: list[tuple]) -> None:
        rows = sorted(rows, key=lambda r: r[1])
        self.eid = np.array([r[0] for r in rows], np.int64)
        self.size = np.array([r[1] for r in rows], np.int64)
        self.bits = np.frombuffer(b"".join(zlib.decompress(r[2]) for r in rows), np.uint64).reshape(len(rows), -1)
        self.fine = np.bitwise_xor.reduce(self.bits.reshape(len(rows), -1, FINE), axis=1)
        self.fold = np.ascontiguousarray(np.bitwise_xor.reduce(self.fine.reshape(len(rows), -1, FOLD), axis=1).T)
        self.rest = [r[3] for r in rows]
        self.few = np.array([len(r) // 8 for r in self.rest], np.int64)
        self.key = np.array([r[4] for r in rows], np.int64)


def _differ(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.bitwise_count(a ^ b).sum(axis=1, dtype=np.int64)


def _verified(a: _Tile, b: _Tile, i: np.ndarray, j: np.ndarray, threshold: float) -> np.ndarray:
    """Whether Jaccard of rows i and j is above the threshold."""
    total = a.size[i] + b.size[j]
    both = np.bitwise_count(a.bits[i] & b.bits[j]).sum(axis=1, dtype=np.int64)
    least = both / (total - both) > threshold
    most = both + np.minimum(a.few[i], b.few[j])
    for k in np.flatnonzero(~least & (most / (total - most) > threshold)):
        x, y = (np.frombuffer(t.rest[r], np.int64) for t, r in ((a, i[k]), (b, j[k])))
        both[k] += len(np.intersect1d(x, y, assume_unique=True))
    return both / (total - both) > threshold


def _matches(a: _Tile, b: _Tile, threshold: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Rows i of a and j of b that match; inside one tile i < j."""
    share = (1 - threshold) / (1 + threshold)
    for at in range(0, len(a.eid), CHUNK):
        rows = slice(at, min(at + CHUNK, len(a.eid)))
        lo = np.searchsorted(b.size, a.size[rows.start] * threshold - 1e-9)
        hi = np.searchsorted(b.size, a.size[rows.stop - 1] / threshold + 1e-9, "right")
        lo = max(lo, at + 1) if a is b else lo
        for first in range(lo, hi, 4096):
            right = slice(first, min(first + 4096, hi))
            bound = np.floor((a.size[rows][:, None] + b.size[right][None, :]) * share + 1e-9).astype(np.uint16 if b.size[hi - 1] < 200_000 else np.int64)
            apart = np.zeros(bound.shape, np.uint16)
            for w in range(FOLD):
                apart += np.bitwise_count(a.fold[w, rows][:, None] ^ b.fold[w, right][None, :])
            i, j = np.nonzero(apart <= bound)
            i, j = i + at, j + first
            if a is b:
                i, j = i[i < j], j[i < j]
            for k in range(0, len(i), VERIFIED):
                x, y = i[k : k + VERIFIED], j[k : k + VERIFIED]
                near = _differ(a.fine[x], b.fine[y]) <= (a.size[x] + b.size[y]) * share + 1e-9
                x, y = x[near], y[near]
                there = _verified(a, b, x, y, threshold)
                yield x[there], y[there]


def _pairs(a: _Tile, b: _Tile, threshold: float) -> Iterator[pa.RecordBatch]:
    for i, j in _matches(a, b, threshold):
        x, y = a.eid[i], b.eid[j]
        for at in range(0, len(x), OUT_ROWS):
            p, q = x[at : at + OUT_ROWS], y[at : at + OUT_ROWS]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(p, q)), pa.array(np.maximum(p, q))], names=["left_id", "right_id"])


def _similarities(a: _Tile, b: _Tile, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    both = np.bitwise_count(a.bits[i] & b.bits[j]).sum(axis=1, dtype=np.int64)
    for k in np.flatnonzero(np.minimum(a.few[i], b.few[j])):
        x, y = (np.frombuffer(t.rest[r], np.int64) for t, r in ((a, i[k]), (b, j[k])))
        both[k] += len(np.intersect1d(x, y, assume_unique=True))
    return both / (a.size[i] + b.size[j] - both)


def _scored(a: _Tile, b: _Tile, threshold: float) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    for i, j in _matches(a, b, threshold):
        for at in range(0, len(i), VERIFIED):
            x, y = i[at : at + VERIFIED], j[at : at + VERIFIED]
            yield np.minimum(a.eid[x], b.eid[y]), np.maximum(a.eid[x], b.eid[y]), _similarities(a, b, x, y)


def _cuts(rows: list[tuple]) -> list[list[tuple]]:
    rows = sorted(rows, key=lambda r: r[1])
    return [rows[at : at + CUT] for at in range(0, len(rows), CUT)]


def _task(rows: list[tuple], i: int, j: int, threshold: float) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Scores of one match task: its sub-blocks are cut by size, and two cuts at a time are bitmaps."""
    inside = i == j
    left = _cuts(rows if inside else [r for r in rows if r[5] == i])
    right = left if inside else _cuts([r for r in rows if r[5] == j])
    for p, mine in enumerate(left):
        a = _Tile(mine)
        for q in range(p if inside else 0, len(right)):
            other = right[q]
            if other[0][1] * threshold > mine[-1][1] + 1e-9 or mine[0][1] * threshold > other[-1][1] + 1e-9:
                continue
            yield from _scored(a, a if inside and p == q else _Tile(other), threshold)


def match_tasks(threshold: float):
    """``reducer, left_id, right_id, sim`` above the threshold from bitmaps sorted by match task (reducer, block_key, i, j)."""

    def made(task: tuple, rows: list[tuple]) -> Iterator[pa.RecordBatch]:
        if len(rows) < 2:
            return
        reducer, _, i, j = task
        for x, y, sim in _task(rows, i, j, threshold):
            if len(x):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), reducer, np.int32)), pa.array(x), pa.array(y), pa.array(sim)], names=["reducer", "left_id", "right_id", "sim"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, rows = None, []
        for b in batches:
            tasks = zip(*(b.column(c).to_pylist() for c in ("reducer", "block_key", "i", "j")))
            for task, eid, size, bits, rest, part in zip(tasks, *(b.column(c).to_pylist() for c in ("eid", "size", "bits", "rest", "part_no"))):
                if task != now:
                    if rows:
                        yield from made(now, rows)
                    now, rows = task, []
                rows.append((eid, size, bits, rest, 0, part))
        if rows:
            yield from made(now, rows)

    return run


def _totals(a: _Tile, b: _Tile, threshold: float) -> Iterator[pa.RecordBatch]:
    pairs = found = 0
    for i, j in _matches(a, b, threshold):
        pairs += len(i)
        found += int(((a.key[i] == b.key[j]) & (a.key[i] != 0)).sum())
    yield pa.RecordBatch.from_arrays([pa.array([pairs], pa.int64()), pa.array([found], pa.int64())], names=["pairs", "found"])


def _units(threshold: float, give):
    def unit(x: int, y: int, rows: list, names: dict) -> Iterator[pa.RecordBatch]:
        left = [r[:4] + (names[r[4]],) for r in rows if r[5] == x]
        right = [r[:4] + (names[r[4]],) for r in rows if r[5] == y]
        if left and right:
            a = _Tile(left)
            yield from give(a, a if x == y else _Tile(right), threshold)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, rows, names = None, [], {None: 0}
        for b in batches:
            key = b.column("bkey").to_pylist() if "bkey" in b.schema.names else [None] * b.num_rows
            columns = [b.column(c).to_pylist() for c in ("x", "y", "eid", "size", "bits", "rest")]
            for x, y, *row, k, tile in zip(*columns, key, b.column("tile").to_pylist()):
                if (x, y) != now:
                    if rows:
                        yield from unit(*now, rows, names)
                    now, rows, names = (x, y), [], {None: 0}
                names.setdefault(k, len(names))
                rows.append((*row, k, tile))
        if rows:
            yield from unit(*now, rows, names)

    return run


def _kept(rows: DataFrame, *, without: Sequence[str]) -> tuple[list[str], str]:
    """Names of all other columns, and their part of a schema."""
    fields = [f for f in rows.schema if f.name not in without]
    return [f.name for f in fields], "".join(f", `{f.name}` {f.dataType.simpleString()}" for f in fields)


def gram_sets(rows: DataFrame, n: int) -> DataFrame:
    """``eid, size, codes`` of the n-gram sets of ``rows`` (eid, and text in lower case), written, with its other columns."""
    text_batches(rows.sparkSession)
    keep, schema = _kept(rows, without=["eid", "text"])
    return staged(rows.mapInArrow(_coded(n, keep), f"eid long, size int, codes binary{schema}"), "gram-sets")


def gram_bitmaps(sets: DataFrame, columns: int = COLUMNS) -> DataFrame:
    """``eid, size, bits, rest`` and other columns of the sets that are not empty: bitmaps over the most frequent grams."""
    frequent = sets.mapInArrow(_counted, "code long, df long").groupBy("code").agg(F.sum("df").alias("df")).orderBy(F.desc("df"), "code").limit(columns)
    order = np.array([r[0] for r in frequent.collect()], np.int64)
    keep, schema = _kept(sets, without=["eid", "size", "codes"])
    return sets.where("size > 0").mapInArrow(_mapped(order, keep), f"eid long, size int, bits binary, rest binary{schema}")


def _spread(ents: DataFrame, n: int, threshold: float, tile_rows: int | None, columns: int) -> DataFrame | None:
    """Bitmaps of the entities, once for each unit (x, y) that needs them."""
    spark = ents.sparkSession
    keep = ["bkey"] if "bkey" in ents.columns else []
    sets = gram_sets(ents.select("eid", "text", *keep).where("text <> ''"), n)
    counts = sorted((r[0], r[1]) for r in sets.groupBy("size").agg(F.count("*")).collect())
    if not counts:
        return None
    total = sum(c for _, c in counts)
    placed, units = plan_tiles(counts, threshold, tile_rows or min(32_768, max(1024, total // 16)))
    bitmaps = gram_bitmaps(sets, columns)
    tiles = local_table(spark, placed, "size int, first int, parts int")
    to = local_table(spark, [(x, x, y) for x, y in units] + [(y, x, y) for x, y in units if x < y], "tile int, x int, y int")
    dealt = bitmaps.join(F.broadcast(tiles), "size").withColumn("tile", (F.col("first") + F.pmod(F.xxhash64("eid"), F.col("parts"))).cast("int")).drop("first", "parts")
    return dealt.join(F.broadcast(to), "tile").repartition(min(3 * len(units), 4000), "x", "y").sortWithinPartitions("x", "y")


def similar_texts(ents: DataFrame, n: int, threshold: float, *, tile_rows: int | None = None, columns: int = COLUMNS) -> DataFrame:
    """``left_id, right_id`` of all pairs of ``ents`` (eid, and text in lower case) whose n-gram sets have Jaccard above the threshold.

    An empty set matches nothing.
    """
    spread = _spread(ents.select("eid", "text"), n, threshold, tile_rows, columns)
    if spread is None:
        return local_table(ents.sparkSession, [], "left_id long, right_id long")
    return spread.mapInArrow(_units(threshold, _pairs), "left_id long, right_id long")


def similar_counts(ents: DataFrame, n: int, threshold: float, *, tile_rows: int | None = None, columns: int = COLUMNS) -> DataFrame:
    """``pairs, found`` in one row: all pairs that ``similar_texts`` would return, and those that also share a ``bkey`` (string)."""
    spread = _spread(ents, n, threshold, tile_rows, columns)
    if spread is None:
        return local_table(ents.sparkSession, [(0, 0)], "pairs long, found long")
    return spread.mapInArrow(_units(threshold, _totals), "pairs long, found long").agg(F.coalesce(F.sum("pairs"), F.lit(0)).alias("pairs"), F.coalesce(F.sum("found"), F.lit(0)).alias("found"))

"""Pairs of classes of entities with equal attributes, in tiles: each as a row, or counted by the bins of their similarities.

A block's classes of either source are dealt into tiles by a hash of their ids; a task gets one tile of each. Inside it every
two values of an attribute are compared once, and a pair of classes looks its similarities up. With bins no pair leaves the
task: a learner that sees a value only by its bin gets from the bins' weights what it would get from all pairs.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spark_er.functions.similarity import Matcher
from spark_er.operators import blocking
from spark_er.sources.shared import small, staged

TILE_ROWS = 2048
OUT_ROWS = 100_000
# similarities are counted by this many steps of [0, 1] to place the bins' edges
STEPS = 100_000
DENSE = 1 << 22


class Unit:
    """A tile of the left source and one of the right: numbers of entities by fold, true pairs, and matrices of similarities."""

    def __init__(self, rows: pa.Table, matchers: Sequence[Matcher]) -> None:
        right = rows.column("right").to_numpy()
        self.sides = [rows.filter(pa.array(~right)), rows.filter(pa.array(right))]
        self.n = [np.array(s.column("n").to_pylist(), np.int64).reshape(s.num_rows, -1) for s in self.sides]
        self.matchers = matchers
        self.codes: dict[str, list[np.ndarray]] = {}
        self.firsts: dict[str, list[np.ndarray]] = {}
        for attr in dict.fromkeys(m.attr for m in matchers):
            codes, firsts = [], []
            for s in self.sides:
                value = pc.dictionary_encode(s.column(attr).combine_chunks(), null_encoding="encode")
                code = value.indices.to_numpy()
                codes.append(code)
                firsts.append(np.unique(code, return_index=True)[1])
            self.codes[attr], self.firsts[attr] = codes, firsts

    def similarity(self, m: Matcher) -> np.ndarray:
        """Of each two values; a missing one is 0, as the learners take it."""
        a, b = (s.column(f"f_{m.name}").take(pa.array(f)).combine_chunks() for s, f in zip(self.sides, self.firsts[m.attr]))
        out = m.build().matrix(a, b)
        out[np.isnan(out)] = 0.0
        return out

    def spread(self, attr: str, values: np.ndarray, rows: np.ndarray, columns: np.ndarray) -> np.ndarray:
        """``values`` of two values of an attribute for each two classes."""
        left, right = self.codes[attr]
        return np.take(values[left[rows]], right[columns], axis=1)

    def true(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Left and right places of true pairs, and their number in each fold."""
        lists = self.sides[0].column("true").combine_chunks()
        length = pc.fill_null(pc.list_value_length(lists), 0).to_numpy()
        flat = lists.flatten()
        ids = pc.struct_field(flat, "right_id").to_numpy()
        n = pc.struct_field(flat, "n").flatten().to_numpy().reshape(len(ids), -1)
        left = np.repeat(np.arange(len(lists)), length)
        eid = self.sides[1].column("eid").to_numpy()
        order = np.argsort(eid)
        at = np.minimum(np.searchsorted(eid[order], ids), len(eid) - 1)
        here = eid[order][at] == ids
        return left[here], order[at[here]], n[here]


def _units(matchers: Sequence[Matcher], each: Callable[[Unit], Iterator[pa.RecordBatch]], end: Callable[[], Iterator[pa.RecordBatch]] = lambda: iter(())):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        now = None

        def done() -> Iterator[pa.RecordBatch]:
            unit = Unit(pa.Table.from_batches(held), matchers)
            if all(s.num_rows for s in unit.sides):
                yield from each(unit)

        for b in batches:
            x, y = b.column("x").to_numpy(), b.column("y").to_numpy()
            key = b.column("bkey")
            changes = pc.not_equal(key.slice(1), key.slice(0, len(key) - 1)).to_numpy(zero_copy_only=False) | (x[1:] != x[:-1]) | (y[1:] != y[:-1])
            ends = [0, *(np.flatnonzero(changes) + 1), b.num_rows]
            for lo, hi in zip(ends, ends[1:]):
                if lo == hi:
                    continue
                this = (key[int(lo)].as_py(), int(x[lo]), int(y[lo]))
                if held and this != now:
                    yield from done()
                    held.clear()
                now = this
                held.append(b.slice(int(lo), int(hi - lo)))
        if held:
            yield from done()
        yield from end()

    return run


def _binning(edges: np.ndarray) -> Callable[[np.ndarray], np.ndarray]:
    """How many edges are below a value of [0, 1]: a table by half steps, which hold one edge at most, and one comparison."""
    cells = 2 * STEPS
    table = np.searchsorted(edges, (np.arange(cells + 2) - 1) / cells, side="left").astype(np.int32)
    last = np.append(edges, np.inf)

    def bins(values: np.ndarray) -> np.ndarray:
        # from a cell before, so that rounding of the product does no harm; two comparisons reach the next cell's edge
        at = table[(np.clip(values, 0, 1) * cells).astype(np.int32)]
        at += values > last[at]
        at += values > last[at]
        return at

    return bins


def _weights(unit: Unit, fold: int) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """Entities of the left and of the right classes outside the fold, and inside."""
    a, b = unit.n
    return {"rest": (a.sum(1) - a[:, fold], b.sum(1) - b[:, fold]), "in": (a[:, fold], b[:, fold])}


def _true_of(n: np.ndarray, fold: int) -> dict[str, np.ndarray]:
    return {"rest": n.sum(1) - n[:, fold], "in": n[:, fold]}


def weight_columns(folds: Sequence[int]) -> list[str]:
    return [f"{part}_{kind}_{fold}" for fold in folds for part in ("rest", "in") for kind in ("all", "true")]


def _as_rows(matchers: Sequence[Matcher], folds: Sequence[int]):
    """Each pair of classes with its similarities and weights."""
    names = [f"sim_{m.name}" for m in matchers] + weight_columns(folds)

    def each(unit: Unit) -> Iterator[pa.RecordBatch]:
        size = [s.num_rows for s in unit.sides]
        sims = [unit.similarity(m) for m in matchers]
        i, j, true = unit.true()
        step = max(1, OUT_ROWS // size[1])
        every = np.arange(size[1])
        for at in range(0, size[0], step):
            rows = np.arange(at, min(at + step, size[0]))
            out = [pa.array(unit.spread(m.attr, s, rows, every).ravel()) for m, s in zip(matchers, sims)]
            here = (i >= at) & (i < at + len(rows))
            place = (i[here] - at) * size[1] + j[here]
            for fold in folds:
                of_true = _true_of(true[here], fold)
                for part, (a, b) in _weights(unit, fold).items():
                    t = np.zeros(len(rows) * size[1], np.int64)
                    t[place] = of_true[part]
                    out += [pa.array(np.outer(a[rows], b).ravel()), pa.array(t)]
            yield pa.RecordBatch.from_arrays(out, names=names)

    return _units(matchers, each)


def _as_steps(matchers: Sequence[Matcher]):
    """For each matcher, how many pairs of entities there are at each step of similarity."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((len(matchers), STEPS + 1))

        def each(unit: Unit) -> Iterator[pa.RecordBatch]:
            for k, m in enumerate(matchers):
                a, b = (np.bincount(c, weights=n.sum(1)) for c, n in zip(unit.codes[m.attr], unit.n))
                step = np.rint(np.clip(unit.similarity(m), 0, 1) * STEPS).astype(np.int64)
                total[k] += np.bincount(step.ravel(), weights=np.outer(a, b).ravel(), minlength=STEPS + 1)
            return iter(())

        yield from _units(matchers, each)(batches)
        feature, step = np.nonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(feature), pa.array(step), pa.array(total[feature, step].astype(np.int64))], names=["feature", "step", "n"])

    return run


def _as_bins(matchers: Sequence[Matcher], folds: Sequence[int], edges: list[np.ndarray]):
    """The pairs in each cell, a bin of every similarity; weights of a task's cells are summed."""
    shape = [len(e) + 1 for e in edges]
    cells = int(np.prod(shape, dtype=np.int64))
    columns = weight_columns(folds)
    binning = [_binning(e) for e in edges]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        dense = {c: np.zeros(cells) for c in columns} if cells <= DENSE else None
        sparse: dict[str, dict[int, float]] = {c: {} for c in columns}

        def add(column: str, code: np.ndarray, weight: np.ndarray) -> None:
            if dense is not None:
                dense[column] += np.bincount(code, weights=weight, minlength=cells)
                return
            found, at = np.unique(code, return_inverse=True)
            mine = sparse[column]
            for c, w in zip(found.tolist(), np.bincount(at, weights=weight).tolist()):
                mine[c] = mine.get(c, 0.0) + w

        def each(unit: Unit) -> Iterator[pa.RecordBatch]:
            at: dict[str, np.ndarray] = {}
            for k, (m, bins) in enumerate(zip(matchers, binning)):
                place = bins(unit.similarity(m)).astype(np.int64) * int(np.prod(shape[k + 1 :], dtype=np.int64))
                at[m.attr] = at[m.attr] + place if m.attr in at else place
            kind = np.int32 if cells < 2**31 else np.int64
            at = {a: p.astype(kind) for a, p in at.items()}

            def code(rows: np.ndarray, others: np.ndarray) -> np.ndarray:
                out = None
                for a, p in at.items():
                    one = unit.spread(a, p, rows, others)
                    out = one if out is None else np.add(out, one, out=out)
                return out

            i, j, true = unit.true()
            true_code = sum(p[unit.codes[a][0][i], unit.codes[a][1][j]] for a, p in at.items())
            for fold in folds:
                of_true = _true_of(true, fold)
                for part, (a, b) in _weights(unit, fold).items():
                    rows, others = np.flatnonzero(a), np.flatnonzero(b)
                    step = max(1, 1_000_000 // max(1, len(others)))
                    for lo in range(0, len(rows) if len(others) else 0, step):
                        mine = rows[lo : lo + step]
                        add(f"{part}_all_{fold}", code(mine, others).ravel(), np.outer(a[mine], b[others]).ravel())
                    add(f"{part}_true_{fold}", true_code, of_true[part])
            return iter(())

        yield from _units(matchers, each)(batches)
        if dense is not None:
            cell = np.flatnonzero(sum(d > 0 for d in dense.values()))
            found = [dense[c][cell] for c in columns]
        else:
            cell = np.array(sorted(set().union(*sparse.values())), np.int64)
            found = [np.array([sparse[c].get(x, 0.0) for x in cell.tolist()], np.float64) for c in columns]
        yield pa.RecordBatch.from_arrays([pa.array(cell), *(pa.array(f.astype(np.int64)) for f in found)], names=["cell", *columns])

    return run


def _dealt(left: DataFrame, right: DataFrame, tile_rows: int) -> DataFrame:
    """Each class once for every unit (bkey, x, y) of its tile: ``left`` and ``right`` are written tables of bkey, eid, n, features, and ``left`` has true."""
    spark = left.sparkSession
    placed, tiles = [], []
    for rows, name in ((left, "x"), (right, "y")):
        sizes = rows.groupBy("bkey").agg(F.ceil(F.count("*") / tile_rows).cast("int").alias("tiles"))
        held = staged(sizes, "tiles")
        placed.append(rows.join(small(held, 100_000), "bkey").withColumn(name, F.pmod(F.xxhash64("eid"), F.col("tiles")).cast("int")).drop("tiles"))
        tiles.append(held.select(F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)).alias("eid"), "bkey"))
    units = blocking.standard_link(*tiles, F.col("bkey"), F.col("bkey"), keep=["bkey"]).select(F.col("left_bkey").alias("bkey"), F.col("left_id").alias("x"), F.col("right_id").alias("y"))
    units = small(staged(units, "units"), 100_000)
    sides = [placed[0].join(units, ["bkey", "x"]).withColumn("right", F.lit(False)), placed[1].join(units, ["bkey", "y"]).withColumn("right", F.lit(True))]
    both = sides[0].unionByName(sides[1], allowMissingColumns=True)
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 2 * spark.sparkContext.defaultParallelism)
    return both.repartition(parts, "bkey", "x", "y").sortWithinPartitions("bkey", "x", "y")


def class_pairs(left: DataFrame, right: DataFrame, matchers: Sequence[Matcher], folds: Sequence[int], *, tile_rows: int = TILE_ROWS) -> DataFrame:
    """A row for each pair of classes of a block: ``sim_<name>``, and for each fold ``weight_columns``."""
    schema = ", ".join([f"sim_{m.name} double" for m in matchers] + [f"{c} long" for c in weight_columns(folds)])
    return _dealt(left, right, tile_rows).mapInArrow(_as_rows(matchers, folds), schema)


def split_points(values: np.ndarray, weights: np.ndarray, bins: int) -> np.ndarray:
    """Midpoints between all values if these are no more than ``bins``, else those that leave about equal weights."""
    middle = (values[1:] + values[:-1]) / 2
    if len(values) <= bins:
        return middle
    done = np.cumsum(weights)
    wanted = done[-1] * np.arange(1, bins) / bins
    after = np.searchsorted(done, wanted)
    before = np.where(after > 0, done[after - 1], 0)
    near = np.where((wanted - before < done[after] - wanted) & (after > 0), after - 1, after)
    return middle[np.unique(near[near < len(middle)])]


def binned_pairs(left: DataFrame, right: DataFrame, matchers: Sequence[Matcher], folds: Sequence[int], *, bins: int = 32, tile_rows: int = TILE_ROWS) -> DataFrame:
    """All pairs of entities of a block counted by the bins of their similarities: a row for each cell, with ``weight_columns``.

    A bin's value lies between its edges. Edges are placed by all pairs; where a similarity takes more than ``bins`` values, in
    steps of 1 / STEPS, at about equal numbers of pairs.
    """
    rows = _dealt(left, right, tile_rows)
    steps = rows.mapInArrow(_as_steps(matchers), "feature long, step long, n long").groupBy("feature", "step").agg(F.sum("n").alias("n")).toPandas().sort_values(["feature", "step"])
    edges, middles = [], []
    for k in range(len(matchers)):
        mine = steps[steps["feature"] == k]
        value = mine["step"].to_numpy() / STEPS
        e = split_points(value, mine["n"].to_numpy(), bins) if len(value) else np.empty(0)
        edges.append(e)
        outer = np.concatenate([[min(0.0, *e[:1])], e, [1.0]])
        middles.append((outer[1:] + outer[:-1]) / 2)
    columns = weight_columns(folds)
    cells = rows.mapInArrow(_as_bins(matchers, folds, edges), ", ".join(["cell long", *(f"{c} long" for c in columns)]))
    summed = cells.groupBy("cell").agg(*(F.sum(c).alias(c) for c in columns))
    sims, place = [], F.col("cell")
    for m, mid in reversed(list(zip(matchers, middles))):
        sims.append(F.get(F.array(*map(F.lit, map(float, mid))), (place % len(mid)).cast("int")).alias(f"sim_{m.name}"))
        place = F.floor(place / len(mid))
    return summed.select(*reversed(sims), *columns)

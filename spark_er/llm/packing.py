"""Packing of token pieces into sequences: best fit on the length histogram, then local search.

Lengths are whole numbers up to ``capacity``, so a packing is decided on the histogram of
lengths alone: at most ``capacity`` counts reach the driver however many pieces there are.
Best fit in falling order works on runs of equal bins. All bins are then improved, in such runs too:
one or two pieces move to a fuller bin, for one piece back or none, until no pair of bins
has a step that raises the sum of squared fills. The plan is a list of rank intervals
for each length; pieces are ranked inside their length in two steps (bucket counts,
then row numbers inside a bucket), so a length that a third of all pieces have is
still spread, and look their place up in the plan.

Defined results: null text is an empty text; an empty text is one piece with the
separator alone; an empty table packs into nothing; repeated rows are packed once each.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache
from heapq import heapify, heappop, heappush

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spark_er.llm.arrow import text_batches, values
from spark_er.llm.staging import small, staged
from spark_er.llm.tokens import byte_bpe

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def _pieces(capacity: int, separator: int, path: str | None, keep_ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = byte_bpe(path)
        for b in batches:
            doc, piece, start, length, crc, kept = [], [], [], [], [], []
            for i, text in zip(b.column(0).to_pylist(), values(b.column(1))):
                ids = np.append(bpe.ids(text or ""), np.uint32(separator)).astype("<u4")
                at, n = 0, len(ids)
                end = n % capacity or capacity
                k = 0
                while at < n:
                    cut = ids[at:end]
                    doc.append(i)
                    piece.append(k)
                    start.append(at)
                    length.append(end - at)
                    crc.append(zlib.crc32(cut.tobytes()))
                    if keep_ids:
                        kept.append(cut)
                    at, end, k = end, end + capacity, k + 1
            out = [pa.array(doc, pa.int64()), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())]
            names = ["doc_id", "piece", "start", "length", "ids_crc32"]
            if keep_ids:
                ends = np.concatenate([[0], np.cumsum([len(x) for x in kept])]).astype(np.int32)
                flat = np.concatenate(kept).astype(np.int32) if kept else np.empty(0, np.int32)
                out.append(pa.ListArray.from_arrays(pa.array(ends), pa.array(flat)))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(out, names=names)

    return run


def token_pieces(
    docs: DataFrame, *, capacity: int = 2048, separator: int = 0, tokenizer: str | None = None, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = False
) -> DataFrame:
    """Pieces of at most ``capacity`` ids of each document, its separator id at its end.

    Only longer documents are cut; all pieces but the first are then full. With
    ``keep_ids`` the ids come along as an array.
    """
    text_batches(docs.sparkSession)
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return texts.mapInArrow(_pieces(capacity, separator, tokenizer, keep_ids), PIECES + (", ids array<int>" if keep_ids else ""))


Kind = tuple[tuple[int, int], ...]  # ((length, times), ...) of one bin
Run = tuple[Kind, int]  # a kind of bin; number of such bins


def best_fit(histogram: dict[int, int], capacity: int) -> list[Run]:
    """Best fit in falling order of length, on counts."""
    open_bins: dict[int, list[list]] = {}  # room left -> runs of equal bins
    rooms: list[int] = []
    done: list[Run] = []

    def put(room: int, content: tuple, n: int) -> None:
        if room == 0:
            done.append((content, n))
            return
        if room not in open_bins:
            open_bins[room] = []
            insort(rooms, room)
        open_bins[room].append([content, n])

    for size in sorted(histogram, reverse=True):
        left = histogram[size]
        while left:
            i = bisect_left(rooms, size)
            if i == len(rooms):
                room, content, n = capacity, (), left
            else:
                room = rooms[i]
                runs = open_bins[room]
                content, n = runs.pop()
                if not runs:
                    del open_bins[room], rooms[i]
            times = min(room // size, left)
            used = min(n, left // times)
            if content and used < n:
                put(room, content, n - used)
            put(room - times * size, (*content, (size, times)), used)
            left -= times * used
    for room, runs in open_bins.items():
        done += [(tuple(c), n) for c, n in runs]
    return done


class _Targets:
    """Kinds of bins that may take pieces, by the room left in those that can give a sum of lengths back."""

    def __init__(self, capacity: int) -> None:
        self.capacity, self.live = capacity, set()
        # for none or one piece back, and for two: sum -> (-room, kind), emptied lazily, and the most room beside each sum
        self.heaps: tuple[dict[int, list], ...] = ({}, {})
        self.most = np.full((2, capacity + 1), -1, np.int64)

    def add(self, kind: Kind) -> None:
        self.live.add(kind)
        room = self.capacity - _fill(kind)
        for heaps, most, sums in zip(self.heaps, self.most, _backs(kind)):
            for size in sums:
                heappush(heaps.setdefault(size, []), (-room, kind))
                if room > most[size]:
                    most[size] = room

    def remove(self, kind: Kind) -> None:
        self.live.discard(kind)
        for heaps, most, sums in zip(self.heaps, self.most, _backs(kind)):
            for size in sums:
                heap = heaps.get(size)
                while heap and heap[0][1] not in self.live:
                    heappop(heap)
                most[size] = -heap[0][0] if heap else -1

    def step(self, source: Kind) -> tuple[Kind, list[int], list[int]] | None:
        """The step that moves most: the bin that takes, the pieces it is given and those it gives back."""
        if not self.live:
            return None
        sizes = [s for s, _ in source]
        one = {s: [s] for s in sizes}
        two: dict[int, list[int]] = {}
        for k, (a, n) in enumerate(source):
            for b in sizes[k if n > 1 else k + 1 :]:
                two.setdefault(a + b, [a, b])
        best = None
        for given, most, pairs in ((one | {s: g for s, g in two.items() if s not in one}, self.most[0], False), (one, self.most[1], True)):
            found = _best_gain(np.array(sorted(given, reverse=True), np.int64), most, best[0] if best else 0)
            if found:
                best = (found[0], given[found[1]], found[2], pairs)
        if best is None:
            return None
        _, given, back, pairs = best
        taker = self.heaps[pairs][back][0][1]
        return taker, given, _pair_of(taker, back) if pairs else [back] if back else []


def _best_gain(sums: np.ndarray, most: np.ndarray, floor: int) -> tuple[int, int, int] | None:
    """(gain, given, back) of the greatest gain above ``floor``: given less back, where the room beside back takes it."""
    held = np.flatnonzero(most >= 0)
    reach = held + most[held]
    best = None
    for at in range(0, len(sums), 256):
        some = sums[at : at + 256, None]
        if not len(held) or some[0, 0] - held[0] <= floor:
            break
        fits = (held < some) & (reach >= some)
        first = fits.argmax(axis=1)  # the least back
        gains = np.where(fits.any(axis=1), some[:, 0] - held[first], 0)
        i = int(gains.argmax())
        if gains[i] > floor:
            floor = int(gains[i])
            best = floor, int(some[i, 0]), int(held[first[i]])
    return best


@lru_cache(2_000)
def _backs(kind: Kind) -> tuple[list[int], list[int]]:
    """What a bin can give back: nothing or a piece, and sums of two pieces."""
    sizes = [s for s, _ in kind]
    pairs = {a + b for k, (a, n) in enumerate(kind) for b in sizes[k if n > 1 else k + 1 :]}
    return [0, *sizes], list(pairs)


def _pair_of(kind: Kind, total: int) -> list[int]:
    held = dict(kind)
    return next([a, total - a] for a, n in kind if total - a in held and (total != 2 * a or n > 1))


def _fill(kind: Kind) -> int:
    return sum(s * t for s, t in kind)


def _changed(kind: Kind, less: list[int], more: list[int]) -> Kind:
    held = dict(kind)
    for s in less:
        held[s] -= 1
    for s in more:
        held[s] = held.get(s, 0) + 1
    return tuple((s, held[s]) for s in sorted(held, reverse=True) if held[s])


def improve_runs(runs: list[Run], capacity: int) -> list[Run]:
    """Local search on runs of equal bins, until no pair of bins has a step or the bins are as few as can be.

    Of two bins the emptier gives one or two pieces and takes back none or one, or gives one and takes back two, so
    that it loses in sum and the other is not overfilled. Every step raises the sum of squared fills, so the search ends.
    A round takes each bin as the giver, emptiest first; a round without a step ends the search.
    """
    count: dict[Kind, int] = {}
    for content, n in runs:
        kind = _changed(content, [], [])
        count[kind] = count.get(kind, 0) + n
    least = -(-sum(_fill(k) * n for k, n in count.items()) // capacity)
    bins, moved = sum(count.values()), True
    while moved and bins > least:
        moved = False
        targets = _Targets(capacity)
        queue = []
        for kind in count:
            if _fill(kind) < capacity:
                targets.add(kind)
                queue.append((_fill(kind), kind))
        heapify(queue)
        passed: list[Kind] = []  # had no step; takers still for bins of equal fill
        while queue and bins > least:
            fill, kind = heappop(queue)
            n = count.get(kind, 0)
            if not n:
                continue
            while passed and _fill(passed[-1]) < fill:
                targets.remove(passed.pop())
            alone = n == 1 and kind in targets.live
            if alone:  # no taker of its own pieces
                targets.remove(kind)
            found = targets.step(kind)
            if found is None:
                if alone:
                    targets.add(kind)
                passed.append(kind)
                continue
            moved = True
            taker, given, back = found
            times = n // 2 if taker == kind else min(n, count[taker])
            for old in (kind, taker):
                count[old] -= times
                if not count[old]:
                    del count[old]
                    targets.remove(old)
            for new in (_changed(kind, given, back), _changed(taker, back, given)):
                if not new:
                    bins -= times
                    continue
                count[new] = count.get(new, 0) + times
                if _fill(new) < capacity:
                    heappush(queue, (_fill(new), new))
                    if _fill(new) >= fill and new not in targets.live:
                        targets.add(new)
            if kind in count:
                if kind not in targets.live:
                    targets.add(kind)
                heappush(queue, (fill, kind))
    return list(count.items())


def improve(bins: list[list[int]], capacity: int) -> list[list[int]]:
    """``improve_runs`` on single bins."""
    runs = improve_runs([(tuple(sorted(Counter(b).items())), 1) for b in bins if b], capacity)
    return [[s for s, t in content for _ in range(t)] for content, n in runs for _ in range(n)]


def plan_packing(histogram: dict[int, int], capacity: int) -> list[Run]:
    """Runs of equal bins that hold every piece of the histogram."""
    return improve_runs(best_fit(histogram, capacity), capacity)


def _plan_arrays(runs: list[Run]) -> tuple[np.ndarray, ...]:
    """Sorted interval starts (length, rank) with each interval's first sequence and offset."""
    rows, base, used = [], 0, {}
    for content, n in runs:
        offset = 0
        for size, times in content:
            for _ in range(times):
                at = used.get(size, 0)
                rows.append(((size << 44) + at, base, offset))
                used[size] = at + n
                offset += size
        base += n
    rows.sort()
    return tuple(np.array(x, np.int64) for x in (zip(*rows) if rows else ([], [], [])))


def _place(plan: tuple[np.ndarray, ...]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        starts, bases, offsets = plan
        for b in batches:
            at = {n: i for i, n in enumerate(b.schema.names)}
            key = (b.column(at["length"]).to_numpy().astype(np.int64) << 44) + b.column(at["__rank"]).to_numpy()
            i = np.searchsorted(starts, key, side="right") - 1
            keep = [n for n in b.schema.names if n != "__rank"]
            cols = [b.column(at[n]) for n in keep] + [pa.array(bases[i] + key - starts[i]), pa.array(offsets[i])]
            yield pa.RecordBatch.from_arrays(cols, names=[*keep, "sequence_id", "offset"])

    return run


def pack(pieces: DataFrame, *, capacity: int = 2048, bucket_rows: int = 100_000, broadcast_rows: int = 500_000) -> DataFrame:
    """``pieces`` (with column length, each 1 to ``capacity``) plus ``sequence_id, offset``.

    ``pieces`` must be a written table (see ``staged``): it is read twice.
    """
    counted = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most capacity rows
    plan = _plan_arrays(plan_packing(counted, capacity))
    buckets = min(4096, max(16, sum(counted.values()) // bucket_rows))
    keyed = pieces.withColumn("__bucket", F.pmod(F.xxhash64(*pieces.columns), F.lit(buckets)))
    tally = keyed.groupBy("length", "__bucket").agg(F.count("*").alias("n"))
    before = F.sum("n").over(Window.partitionBy("length").orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1))
    tally = staged(tally.select("length", "__bucket", F.coalesce(before, F.lit(0)).alias("__before")), "tally")
    inside = F.row_number().over(Window.partitionBy("length", "__bucket").orderBy(*pieces.columns))
    ranked = keyed.withColumn("__inside", inside).join(small(tally, broadcast_rows), ["length", "__bucket"])
    ranked = ranked.select(*pieces.columns, (F.col("__before") + F.col("__inside") - 1).alias("__rank"))
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pieces.schema.fields)
    return ranked.mapInArrow(_place(plan), f"{kinds}, sequence_id long, offset long")


def pack_documents(docs: DataFrame, *, capacity: int = 2048, tokenizer: str | None = None) -> DataFrame:
    """All documents as pieces placed in sequences: ``doc_id, piece, start, length, ids_crc32, sequence_id, offset``."""
    return pack(staged(token_pieces(docs, capacity=capacity, tokenizer=tokenizer), "pieces"), capacity=capacity)

"""Packing token sequences: best fit over the histogram of lengths, then swap-based local search.

Lengths lie between 1 and the capacity, so all pieces are described by at most `capacity` counts whatever
their number. The driver packs these counts: a bin pattern is a list of lengths with a multiplicity, and one step moves
as many equal bins as it can. The pieces, which stay on the executors, then look up their places by
(length, rank among equal lengths), by bisection in the broadcast patterns. The rank is made of a number within the task that cut the piece and
the count in the tasks before.

Local search: bins with room are improved by moving a piece, exchanging one for one, or two for one, from an
emptier bin to a fuller one; each step raises the sum of squared fills. Bins that become empty are dropped. Every pattern is tried against
every other, until no exchange helps or the bins are as few as all tokens need; `steps` alone bounds the search, and a search that it
breaks off leaves a valid packing.

Defined results: a null or empty text is the end id alone; repeated rows and equal or null doc_ids are packed as separate
documents; an empty table gives no pieces.
"""

from __future__ import annotations

from bisect import bisect_left, insort
from collections import Counter, defaultdict
from heapq import heapify, heappop, heappush

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ident, stored
from .tokens import default_vocabulary, encoded, with_text

#: Rows of the table of rank offsets up to which it is broadcast; beyond, it is joined by shuffle.
BROADCAST_ROWS = 250_000


def best_fit(counts: dict[int, int], capacity: int) -> Counter:
    """Patterns (lengths in falling order) with multiplicities: each length, longest first, to the fullest bins that hold it."""
    open_: dict[int, Counter] = defaultdict(Counter)  # by room
    rooms: list[int] = []
    done: Counter = Counter()

    def put(pattern: tuple, room: int, n: int) -> None:
        if room == 0:
            done[pattern] += n
            return
        if not open_[room]:
            insort(rooms, room)
        open_[room][pattern] += n

    for length in sorted(counts, reverse=True):
        left = counts[length]
        while left > 0:
            at = bisect_left(rooms, length)
            if at == len(rooms):
                pattern, room, n = (), capacity, -(-left // (capacity // length))
            else:
                room = rooms[at]
                pattern, n = open_[room].popitem()
                if not open_[room]:
                    rooms.pop(at)
            each = room // length
            full = min(n, left // each)
            put(pattern + (length,) * each, room - each * length, full) if full else None
            left, n = left - full * each, n - full
            if n and left:
                put(pattern + (length,) * left, room - left * length, 1)
                left, n = 0, n - 1
            if n and pattern:
                put(pattern, room, n)
    for group in open_.values():
        done.update(group)
    return done


class Open:
    """Patterns with room, by room, each room with the lengths that its patterns hold as a bit set."""

    def __init__(self, bins: Counter, capacity: int):
        self.bins, self.capacity = bins, capacity
        self.by_room: dict[int, dict[tuple, int]] = defaultdict(dict)
        self.lengths: dict[int, int] = {}
        for p in bins:
            self.note(p)

    def note(self, p: tuple) -> None:
        room = self.capacity - sum(p)
        if p and room and p not in self.by_room[room]:
            self.by_room[room][p] = mask = sum(1 << x for x in set(p))
            self.lengths[room] = self.lengths.get(room, 0) | mask

    def change(self, p: tuple, n: int) -> None:
        self.bins[p] += n
        if self.bins[p]:
            self.note(p)
            return
        del self.bins[p]
        room = self.capacity - sum(p)
        if self.by_room[room].pop(p, None) is not None:
            self.lengths[room] = 0
            for mask in self.by_room[room].values():
                self.lengths[room] |= mask

    def exchange(self, source: tuple) -> tuple | None:
        """(target, lengths out, length back or 0) that moves tokens from source to a fuller pattern; None if there is none."""
        used = sum(source)
        out = sorted({(x,) for x in source} | {(x, y) for i, x in enumerate(source) for y in source[i + 1 :]}, key=lambda g: (-sum(g), len(g)))
        for room in sorted(r for r, held in self.by_room.items() if held and self.capacity - r >= used):
            for gone in out:
                gain = sum(gone)
                # a length back from gain - room to gain - 1, or none where all fits
                span = lambda mask: gain <= room or mask >> max(gain - room, 1) << max(gain - room, 1) & ((1 << gain) - 1)  # noqa: B023, E731
                if not span(self.lengths[room]):
                    continue
                for target, mask in self.by_room[room].items():
                    if (target == source and self.bins[source] < 2) or not span(mask):
                        continue
                    fits = [0] if gain <= room else [x for x in target if gain - room <= x < gain]
                    if fits:
                        return target, gone, min(fits)
        return None


def improve(bins: Counter, capacity: int, steps: int = 100_000) -> Counter:
    """Local search on patterns: from the emptiest one that has an exchange, as many equal bins at once as there are of both."""
    bins = Counter({p: n for p, n in bins.items() if n})
    least = -(-sum(sum(p) * n for p, n in bins.items()) // capacity)
    open_, stuck = Open(bins, capacity), set()
    queue = [(sum(p), p) for held in open_.by_room.values() for p in held]
    heapify(queue)
    for _ in range(steps):
        if sum(bins.values()) <= least:
            break
        found = None
        while queue and not found:
            source = heappop(queue)[1]
            if source in bins and source not in stuck:
                found = open_.exchange(source)
                if not found:
                    stuck.add(source)
        if not found:
            break
        target, gone, back = found
        n = bins[source] // 2 if target == source else min(bins[source], bins[target])
        a, b = list(source), list(target)
        for x in gone:
            a.remove(x)
        if back:
            b.remove(back)
            a.append(back)
        open_.change(source, -n)
        open_.change(target, -n)
        made = [tuple(sorted(x, reverse=True)) for x in (a, [*b, *gone]) if x]
        fresh = any(p not in bins and sum(p) < capacity for p in made)
        for p in made:
            open_.change(p, n)
        # a new pattern may help those that were stuck
        again = stuck if fresh else set()
        for p in {source, target, *made, *again}:
            if p in bins and sum(p) < capacity:
                heappush(queue, (sum(p), p))
        stuck = set() if fresh else stuck
    return bins


def plan(counts: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int]]:
    """Places (length, first rank, end rank, first sequence, offset): rank r of a length is in sequence first + r - first rank."""
    places, seq, rank = [], 0, Counter()
    for pattern, n in sorted(improve(best_fit(counts, capacity), capacity).items()):
        offset = 0
        for length in pattern:
            places.append((length, rank[length], rank[length] + n, seq, offset))
            rank[length] += n
            offset += length
        seq += n
    return places


def cut(docs: DataFrame, capacity: int, end_id: int, keep: list[str], vocabulary: str | None = None) -> DataFrame:
    """Pieces: row, piece, start, length, ids, and (part, number): its task and its number among the task's pieces of that length.

    Only documents over the capacity are cut, and their first piece takes what the others, all full, leave. Task numbers are unique
    within one table that has been written; a task that runs again writes all its rows anew."""
    path, df = vocabulary or default_vocabulary(), with_text(docs, keep)
    names = ["row", "piece", "start", "length", "ids", "part", "number"]
    kind = df.selectExpr("row", "0 as piece", "0L as start", "0L as length", "cast('' as binary) as ids", "0 as part", "0L as number").schema

    def run(batches):
        from pyspark import TaskContext

        part, seen = TaskContext.get().partitionId(), np.zeros(capacity + 1, dtype=np.int64)
        for b, texts, dtype in encoded(batches, 1, end_id, path):
            out: list[list] = [[], [], [], [], [], []]
            for i, raw in enumerate(texts):
                ids = np.frombuffer(raw, dtype).astype("<u4").tobytes()
                n, at, piece = len(ids) // 4, 0, 0
                end = n % capacity or min(n, capacity)
                while at < n:
                    size = end - at
                    for col, x in zip(out, (i, piece, at, size, ids[4 * at : 4 * end], seen[size])):
                        col.append(x)
                    seen[size] += 1
                    at, end, piece = end, end + capacity, piece + 1
            rows = b.column(0).take(pa.array(out[0], pa.int64()))
            cols = [pa.array(out[1], pa.int32()), pa.array(out[2], pa.int64()), pa.array(out[3], pa.int64()), pa.array(out[4], pa.binary()), pa.array([part] * len(rows), pa.int32()), pa.array(out[5], pa.int64())]
            yield pa.RecordBatch.from_arrays([rows, *cols], names=names)

    return df.mapInArrow(run, kind)


def pack(docs: DataFrame, capacity: int = 1024, end_id: int = 2, keep: list[str] | None = None, vocabulary: str | None = None) -> DataFrame:
    """Pieces of all documents with their places: row (columns to keep), piece, start, length, ids, sequence_id, offset."""
    spark = docs.sparkSession
    pieces = stored(cut(docs, capacity, end_id, docs.columns if keep is None else keep, vocabulary), "pieces", compression="zstd")
    parts = pieces.groupBy("part", "length").count()
    counts = {r["length"]: r["n"] for r in parts.groupBy("length").agg(F.sum("count").alias("n")).collect()}  # at most `capacity` rows
    places = np.array(sorted(plan(counts, capacity)), dtype=np.int64).reshape(-1, 5)
    shared = spark.sparkContext.broadcast(places)  # bounded by the patterns, which number some thousands
    before = parts.selectExpr("part", "length", "coalesce(sum(count) over (partition by length order by part rows between unbounded preceding and 1 preceding), 0) as before")
    before = stored(before, "ranks")
    if before.count() <= BROADCAST_ROWS:
        before = F.broadcast(before)
    ranked = pieces.join(before, ["part", "length"]).withColumn("rank", F.col("before") + F.col("number"))

    @F.arrow_udf("sequence_id long, offset long")
    def place(length: pa.Array, rank: pa.Array) -> pa.Array:
        at, length, rank = shared.value, length.to_numpy(zero_copy_only=False), rank.to_numpy(zero_copy_only=False)
        # ranks of a length are dealt from 0 on without a gap
        base = np.cumsum(at[:, 2] - at[:, 1]) - (at[:, 2] - at[:, 1]) - at[:, 1]
        flat = base[np.searchsorted(at[:, 0], length)] + rank
        k = np.searchsorted(base + at[:, 1], flat, "right") - 1
        return pa.StructArray.from_arrays([pa.array(at[k, 3] + rank - at[k, 1]), pa.array(at[k, 4])], names=["sequence_id", "offset"])

    placed = ranked.withColumn("place", place("length", "rank"))
    return placed.select("row", "piece", "start", "length", "ids", "place.sequence_id", "place.offset")


def packed_columns(docs: DataFrame, keep: list[str] | None = None, **how) -> DataFrame:
    """pack() with docs' own columns beside the pieces'; a name that would clash gets `doc_` before it, as often as it takes."""
    new = ["piece", "start", "length", "ids", "sequence_id", "offset"]
    out, taken, own = pack(docs, keep=keep, **how), {x.lower() for x in new}, []
    columns = docs.columns if keep is None else keep
    fixed = {c.lower() for c in columns} - taken
    for c in columns:
        name = c
        while name.lower() in taken or (name != c and name.lower() in fixed):
            name = f"doc_{name}"
        taken.add(name.lower())
        own.append(F.col("row." + ident(c)).alias(name))
    return out.select(*own, *new)

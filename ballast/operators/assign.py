"""Bucket to node: decisions over the directory, which has a row a bucket and lives on the driver.

Ties go by (size falling, bucket rising) for order and (load rising, node rising) for target.
"""

from __future__ import annotations

import heapq
from collections import defaultdict

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

Sizes = dict[int, float]


def by_size(sizes: Sizes) -> list[tuple[int, float]]:
    return sorted(sizes.items(), key=lambda x: (-x[1], x[0]))


def largest_first(sizes: Sizes, nodes: int, start: list[float] | None = None) -> dict[int, int]:
    """Each bucket, largest first, to the node with the least load so far."""
    heap = [(load, node) for node, load in enumerate(start or [0.0] * nodes)]
    heapq.heapify(heap)
    out = {}
    for bucket, size in by_size(sizes):
        load, node = heapq.heappop(heap)
        out[bucket] = node
        heapq.heappush(heap, (load + size, node))
    return out


def sorted_deal(sizes: Sizes, nodes: int, snake: bool = False) -> dict[int, int]:
    """Buckets in order of size dealt over the nodes in turn; snake: back and forth."""
    out = {}
    for i, (bucket, _) in enumerate(by_size(sizes)):
        turn, at = divmod(i, nodes)
        out[bucket] = nodes - 1 - at if snake and turn % 2 else at
    return out


def sorted_deal_frame(directory: DataFrame, nodes: int, snake: bool = False) -> DataFrame:
    """The same without a driver loop: bucket, weight, dest."""
    i = F.row_number().over(Window.orderBy(F.desc("weight"), "bucket")) - 1
    at = F.pmod(i, F.lit(nodes))
    if snake:
        at = F.when(F.pmod(F.floor(i / nodes), F.lit(2)) == 1, nodes - 1 - at).otherwise(at)
    return directory.select("bucket", "weight", at.cast("int").alias("dest"))


class Loads:
    """Loads of nodes against the mean: of both relations together, or of each relation by itself."""

    def __init__(self, sizes: Sizes, nodes: int, by_side: dict[int, tuple[float, float]] | None = None):
        self.of = by_side or {b: (s,) for b, s in sizes.items()}
        width = len(next(iter(self.of.values()), (0.0,)))
        self.mean = [sum(v[i] for v in self.of.values()) / nodes for i in range(width)]
        self.now = [[0.0] * width for _ in range(nodes)]

    def fits(self, node: int, bucket: int) -> bool:
        return all(x + y <= m for x, y, m in zip(self.now[node], self.of[bucket], self.mean))

    def add(self, node: int, bucket: int) -> None:
        self.now[node] = [x + y for x, y in zip(self.now[node], self.of[bucket])]

    def full(self, node: int) -> bool:
        return any(x >= m for x, m in zip(self.now[node], self.mean))

    def total(self, node: int) -> float:
        return sum(self.now[node])


def prefer_local(sizes: Sizes, held: dict[int, dict[int, float]], nodes: int, close_rule: str = "refuse", topk: int | None = None, by_side: dict[int, tuple[float, float]] | None = None) -> tuple[dict[int, int], set[int]]:
    """Each bucket, largest first, to the open node that holds most of it. Returns the map and the buckets that no such node could take.

    A node closes at the mean load: `refuse` passes over a bucket that would exceed it and closes the node, `accept_then_close`
    takes it and closes. What is left goes, largest first, to the least load. held: of each bucket, what each node has.
    by_side: the bucket's size in each relation; a node then closes at the mean of either."""
    loads, closed = Loads(sizes, nodes, by_side), [False] * nodes
    out, left = {}, []
    for bucket, size in by_size(sizes):
        holders = sorted(held.get(bucket, {}).items(), key=lambda x: (-x[1], loads.total(x[0]), x[0]))[:topk]
        for node, has in holders:
            if closed[node] or not has:
                continue
            if close_rule == "refuse" and not loads.fits(node, bucket):
                continue
            out[bucket] = node
            loads.add(node, bucket)
            closed[node] = loads.full(node)
            break
        else:
            left.append(bucket)
    heap = [(loads.total(n), n) for n in range(nodes)]
    heapq.heapify(heap)
    for bucket in left:
        least, tied = heap[0][0], []
        while heap and heap[0][0] == least:
            tied.append(heapq.heappop(heap)[1])
        node = min(tied, key=lambda n: (-held.get(bucket, {}).get(n, 0), n))
        out[bucket] = node
        loads.add(node, bucket)
        for n in tied:
            heapq.heappush(heap, (loads.total(n), n))
    return out, set(left)


def retain(sizes: Sizes, home: dict[int, int], nodes: int, rule: str = "largest_first_skip", by_side: dict[int, tuple[float, float]] | None = None) -> tuple[set[int], set[int]]:
    """Buckets that stay at home and those in excess: a node over the mean keeps its larger buckets up to it.

    largest_first_stop keeps a prefix of its buckets by size; largest_first_skip goes on to smaller ones that still fit. by_side: the
    bucket's size in each relation; what a node keeps is then held to the mean of each relation by itself."""
    loads = Loads(sizes, nodes, by_side)
    of: dict[int, list] = defaultdict(list)
    for bucket, size in by_size(sizes):
        of[home[bucket]].append((bucket, size))
    kept, excess = set(), set()
    for node, mine in of.items():
        stopped = False
        for bucket, _ in mine:
            if not stopped and loads.fits(node, bucket):
                loads.add(node, bucket)
                kept.add(bucket)
            else:
                excess.add(bucket)
                stopped = rule == "largest_first_stop"
    return kept, excess


def relocate(sizes: Sizes, home: dict[int, int], nodes: int, rule: str = "largest_first_skip", by_side: dict[int, tuple[float, float]] | None = None) -> tuple[dict[int, int], set[int]]:
    """Homes, but excess buckets moved largest first to the least load. Returns the map and the buckets in excess."""
    kept, excess = retain(sizes, home, nodes, rule, by_side)
    loads = [0.0] * nodes
    for b in kept:
        loads[home[b]] += sizes[b]
    moved = largest_first({b: sizes[b] for b in excess}, nodes, loads)
    return {b: moved.get(b, home[b]) for b in sizes}, excess


def candidates(subs: DataFrame, k: int, weight: str = "rows") -> DataFrame:
    """The k nodes that hold most of each bucket."""
    total = subs.groupBy("bucket", "src").agg(F.sum(weight).alias(weight))
    return total.withColumn("place", F.row_number().over(Window.partitionBy("bucket").orderBy(F.desc(weight), "src"))).filter(F.col("place") <= k)


def best_holder(subs: DataFrame) -> DataFrame:
    total = subs.groupBy("bucket", "src").agg(F.sum("rows").alias("rows"))
    return total.groupBy("bucket").agg(F.max_by("src", F.struct("rows", -F.col("src"))).alias("node"), F.max("rows").alias("rows"))

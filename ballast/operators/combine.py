"""Small buckets to units that fit memory."""

from __future__ import annotations

from collections import defaultdict

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def first_fit_decreasing(sizes: dict[int, float], memory: float) -> list[list[int]]:
    """Units of buckets; one over memory is a unit of its own."""
    units: list[list[int]] = []
    room: list[float] = []
    for bucket, size in sorted(sizes.items(), key=lambda x: (-x[1], x[0])):
        at = next((i for i, r in enumerate(room) if size <= r), None)
        if at is None:
            units.append([bucket])
            room.append(memory - size)
        else:
            units[at].append(bucket)
            room[at] -= size
    return units


def lists(sized: DataFrame) -> DataFrame:
    """sized (node, bucket, weight) -> node and its buckets, largest first; a row a bucket comes in."""
    order = F.sort_array(F.collect_list(F.struct((-F.col("weight")).alias("w"), "bucket")))
    return sized.groupBy("node").agg(F.transform(order, lambda x: x["bucket"]).alias("buckets"))


def sequential(sizes: dict[int, float], memory: float, order: list[int] | None = None) -> list[list[int]]:
    """Next fit: a bucket that does not fit begins a new unit."""
    units: list[list[int]] = []
    load = 0.0
    for bucket in order if order is not None else sorted(sizes):
        if units and load + sizes[bucket] <= memory:
            units[-1].append(bucket)
            load += sizes[bucket]
        else:
            units.append([bucket])
            load = sizes[bucket]
    return units


def pack(sizes: dict[int, float], dest: dict[int, int] | None, memory: float, rule: str = "ffd") -> dict[int, tuple[int, int]]:
    """(node, unit) of each bucket; units are numbered within a node. dest None: before assignment, all on node 0."""
    of: dict[int, dict[int, float]] = defaultdict(dict)
    for bucket, size in sizes.items():
        of[dest[bucket] if dest else 0][bucket] = size
    out = {}
    for node, mine in of.items():
        units = first_fit_decreasing(mine, memory) if rule == "ffd" else sequential(mine, memory)
        out |= {b: (node, u) for u, unit in enumerate(units) for b in unit}
    return out

"""The methods for SQL users: scalar functions that Catalyst inlines, and table functions over a directory."""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import hashing


@F.udtf(returnType="bucket int, weight bigint, node int")
class AssignBuckets:
    """SELECT * FROM assign_buckets(TABLE(directory) WITH SINGLE PARTITION ORDER BY (weight DESC, bucket), nodes): largest first to the least load."""

    def __init__(self):
        self.heap = None

    def eval(self, row, nodes: int):
        if self.heap is None:
            self.heap = [(0, n) for n in range(nodes)]
        load, node = heapq.heappop(self.heap)
        heapq.heappush(self.heap, (load + row["weight"], node))
        yield row["bucket"], row["weight"], node


@F.udtf(returnType="round int, from_node int, to_node int")
class ShiftRounds:
    def eval(self, nodes: int):
        for r in range(nodes):
            for i in range(nodes):
                yield r, i, (i + r) % nodes


@F.udtf(returnType="part int, round int, from_node int, to_node int")
class SplitPorts:
    def eval(self, nodes: int, sizes: list):
        first = 0
        for part, size in enumerate(sizes):
            for r in range(size):
                for i in range(size):
                    yield part, r, first + i, first + (i + r) % size
            first += size


def register(spark: SparkSession) -> None:
    hashing.register(spark)
    spark.udtf.register("assign_buckets", AssignBuckets)
    spark.udtf.register("shift_rounds", ShiftRounds)
    spark.udtf.register("split_ports", SplitPorts)


def load_summary(load: Column) -> Column:
    """An aggregate over nodes' loads: struct of hot, cold, mean, sigma and ratio, from built-in aggregates."""
    hot, total, n = F.max(load).cast("double"), F.sum(load).cast("double"), F.count(load)
    cold = F.when(n > 1, (total - hot) / (n - 1)).otherwise(hot)
    mean = total / n
    return F.struct(hot.alias("hot"), cold.alias("cold"), mean.alias("mean"), F.when(hot > 0, 1 - cold / hot).otherwise(F.lit(0.0)).alias("sigma"), F.when(mean > 0, hot / mean).otherwise(F.lit(0.0)).alias("ratio"))


def balanced_join(left: DataFrame, right: DataFrame, on: list[str], how: str = "inner", method: str = "auto", nodes: int = 8, buckets: int = 128, extra: Column | None = None, nullsafe: bool = False, hint: str = "shuffle_hash", weight: str = "rows", weight_mode: str = "sum", **rules):
    """One entry to all methods: auto, interleave, relocate, local_first, split_hot, static. Returns the run (result, plan)."""
    from .config import Params
    from .plans import baselines, methods

    p = Params(nodes=nodes, buckets=buckets, hint=hint, weight=weight, weight_mode=weight_mode)
    sides = methods.Sides(left, right, on, how, extra=extra, nullsafe=nullsafe)
    if method == "static":
        return baselines.static_buckets(sides, p, **rules)
    return {"auto": methods.auto, "interleave": methods.interleave, "relocate": methods.relocate, "local_first": methods.local_first, "split_hot": methods.split_hot}[method](sides, p, **rules)

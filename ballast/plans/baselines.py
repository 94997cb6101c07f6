"""What the methods are held against."""

from __future__ import annotations

import math
from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import Params
from ..functions import spread
from ..operators import assign, directory, joins, place, placement
from ..sources import relations
from .methods import Plan, Run, Sides, Tagged


def static_buckets(sides: Sides, p: Params, static: str = "mod", hot_sigma: float = 0.0) -> Run:
    """Buckets at fixed homes, never moved."""
    t = Tagged(sides, p)
    home = placement.static_homes(p.buckets, p.nodes, static, hot_sigma)
    return t.run(Plan("static", "none", t.subs, home, home, sizes=t.sizes()))


def plain(sides: Sides, p: Params) -> Run:
    """One bucket a node."""
    return static_buckets(sides, replace(p, buckets=p.nodes))


def overflow(sides: Sides, p: Params) -> tuple[Run, DataFrame]:
    """Static buckets where a second hash cuts the load of a node that memory does not hold into passes, each a partition of its own that
    is joined when its turn comes. Returns the run and, per node, the passes and the bytes put down and read again.

    The second hash takes the keys as the join compares them, and a key is in one pass, so every type of join gives the same rows."""
    t = Tagged(sides, p)
    home = placement.static_homes(p.buckets, p.nodes)
    plan = Plan("overflow", "none", t.subs, home, home, sizes=t.sizes(), units={b: (n, 0) for b, n in home.items()})
    loads: dict[int, float] = dict.fromkeys(range(p.nodes), 0.0)
    for b, s in t.bytes_of().items():
        loads[home[b]] += s
    rows = [(n, max(1, math.ceil(x / p.memory)), max(0.0, x - p.memory)) for n, x in loads.items()]
    spilled = t.left.sparkSession.createDataFrame(rows, "node int, passes int, spilled double")
    placed = t.joined(plan.units, {n: k for n, k, _ in rows})
    return Run(placed.drop(place.NODE), plan, placed), spilled


def global_spread(sides: Sides, p: Params) -> Run:
    """Every bucket spread evenly by one counter for all senders, as a counting network would; sizes are then exact."""
    t = Tagged(sides, p)
    sizes = t.sizes()
    t.subs = spread.shares(t.subs, p.nodes, "global")
    return t.run(Plan("global_spread", "avoidance", t.subs, assign.largest_first(sizes, p.nodes), sizes=sizes))


def feedback_spread(sides: Sides, p: Params) -> tuple[Run, DataFrame]:
    """Each row to the node whose part of the row's bucket is the smallest just then, by the rows' own bytes. Returns the run and the messages:
    a row that is sent changes a size that all other senders should know."""
    t = Tagged(sides, p)
    sizes, out = t.sizes(), []
    for df, side in ((t.left, "l"), (t.right, "r")):
        keyed = df.filter(F.col("bucket").isNotNull()).select("bucket", relations.row_bytes(df.drop("bucket", "src")).alias("bytes"))
        out.append(directory.subbuckets(spread.to_smallest(keyed, p.nodes, "bytes").withColumnRenamed("spread", "src"), side, F.col("bytes")))
    t.subs = out[0].unionAll(out[1])
    messages = t.subs.agg((F.coalesce(F.sum("rows"), F.lit(0)) * (p.nodes - 1)).alias("messages"))
    return t.run(Plan("feedback_spread", "avoidance", t.subs, assign.largest_first(sizes, p.nodes), sizes=sizes)), messages


def spark_native(sides: Sides, mode: str = "merge") -> DataFrame:
    """Spark's own joins: merge, shuffle_hash, broadcast (in passes where the right side is large), aqe (no hint; skewed partitions are split at run time)."""
    if mode == "broadcast":
        return joins.broadcast(sides.left, sides.right, sides.on, sides.how)
    right = sides.right if mode == "aqe" else sides.right.hint(mode)
    return sides.left.join(right, sides.on, sides.how)


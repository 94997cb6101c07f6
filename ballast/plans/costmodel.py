"""Elapsed time of the methods in closed form, as one projection over a grid of settings.

A phase takes as long as the slowest of its disk, processor and network parts; phases follow one another. One set of formulas serves
columns and numbers.
"""

from __future__ import annotations

import math
from types import SimpleNamespace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import Machine

METHODS = ("static", "relocate", "interleave", "local_first", "relocate_gated")
_COLUMNS = SimpleNamespace(most=F.greatest, least=F.least, ceil=lambda x: F.ceil(x).cast("double"))
_NUMBERS = SimpleNamespace(most=max, least=min, ceil=math.ceil)


def hot_share(sigma, nodes: int):
    """The hot node's share of a relation at skew degree sigma, the others being equal."""
    return 1 / (1 + (nodes - 1) * (1 - sigma))


def phases(method: str, sigma, disk, network, m: Machine, ops, relocate_relations: int = 1, smooth: bool = False, fragment_share=None) -> dict:
    """io (disk part of the split), comm (its network part), split, tune, join, total. fragment_share: of a relation on the fullest
    node at the start (None: even)."""
    n, size = m.nodes, float(m.rows * m.tuple_bytes)
    even = size / n
    hot = hot_share(sigma, n) * size
    start = even if fragment_share is None else fragment_share * size
    remote = 1 - 1 / n
    fill = ops.most(m.memory / disk, m.memory / m.tuple_bytes * m.path / m.mips + 0 * disk)
    fills = (lambda x: x / m.memory) if smooth else (lambda x: ops.ceil(x / m.memory))
    cpu = 2 * m.rows / n * m.path / m.mips + 0 * disk
    join_even, join_hot = 2 * fills(even + 0 * sigma) * fill, 2 * fills(hot) * fill
    if method in ("static", "relocate", "relocate_gated"):
        io, comm = 2 * (even + hot) / disk, (2 * hot + 2 * even * (1 - 2 / n)) / network
    elif method == "interleave":
        io, comm = 2 * (start + even) / disk, 2 * (start + even) * remote / network
    elif method == "local_first":
        io, comm = 4 * start / disk, 0 * network
    else:
        raise ValueError(f"unknown method {method!r}")
    split = ops.most(io, cpu, comm)
    if method == "static":
        tune, join = 0 * disk, join_hot
    elif method == "relocate":
        moved = relocate_relations * (hot - even)
        tune, join = ops.most(moved / disk, moved / network), join_even
    elif method == "relocate_gated":
        moved = relocate_relations * (hot - even)
        move = ops.most(moved / disk, moved / network)
        pays = ops.least(move + join_even, join_hot)
        tune, join = pays - ops.least(join_even, pays), ops.least(join_even, pays)
    else:
        base = (start + even) if method == "local_first" else 2 * even
        moved = 2 * base * remote
        tune, join = ops.most(moved / disk, moved / network), join_even
    return {"io": io, "comm": comm, "split": split, "tune": tune, "join": join, "total": split + tune + join}


def evaluate(grid: DataFrame, m: Machine = Machine(), **variant) -> DataFrame:
    """grid (method, sigma, disk, network) -> with io, comm, split, tune, join, total, in seconds."""
    made = {name: phases(name, F.col("sigma"), F.col("disk"), F.col("network"), m, _COLUMNS, **variant) for name in METHODS}
    pick = lambda part: F.coalesce(*[F.when(F.col("method") == name, made[name][part]) for name in METHODS])
    return grid.select("method", "sigma", "disk", "network", *[pick(part).alias(part) for part in ("io", "comm", "split", "tune", "join", "total")])


def total(method: str, sigma: float, m: Machine = Machine(), **variant) -> float:
    return phases(method, sigma, m.disk, m.network, m, _NUMBERS, **variant)["total"]


def grid(spark: SparkSession, methods=METHODS, sigmas: list[float] | int = 10, disks=(4e6,), networks=(4e6,)) -> DataFrame:
    """All combinations. sigmas: a list, or steps from 0 to 1."""
    n = spark.range(sigmas + 1).select((F.col("id") / F.lit(float(sigmas))).alias("sigma")) if isinstance(sigmas, int) else spark.createDataFrame([(float(s),) for s in sigmas], "sigma double")
    each = lambda values: F.explode(F.array(*[F.lit(v) for v in values]))
    return n.select("sigma", each(methods).alias("method")).select("method", "sigma", each([float(x) for x in disks]).alias("disk")).select("method", "sigma", "disk", each([float(x) for x in networks]).alias("network"))


def bounds(evaluated: DataFrame) -> DataFrame:
    """Between full overlap of the phases and none."""
    return evaluated.select("method", "sigma", "disk", "network", F.greatest("split", "tune", "join").alias("least"), (F.col("split") + F.col("tune") + F.col("join")).alias("most"))


def cpu_rate_to_match_disk(m: Machine = Machine()) -> float:
    """Instructions a second at which the processor keeps up with the disk."""
    return m.path * m.disk / m.tuple_bytes


def crossover(a: str, b: str, m: Machine = Machine(), low: float = 0.0, high: float = 1.0, steps: int = 1000, **variant) -> float | None:
    """The least sigma from which a stays under b for one step of the grid at least, by a scan and then bisection. Ceilings make steps."""
    under = lambda s: total(a, s, m, **variant) < total(b, s, m, **variant)
    last = low
    for i in range(1, steps + 1):
        s = low + (high - low) * i / steps
        if under(s):
            lo, hi = last, s
            for _ in range(40):
                mid = (lo + hi) / 2
                lo, hi = (lo, mid) if under(mid) else (mid, hi)
            return hi
        last = s
    return None


def crossings(evaluated: DataFrame, a: str, b: str) -> DataFrame:
    """sigma of each grid point from which the sign of total(a) - total(b) is another than at the point before."""
    from pyspark.sql import Window

    pair = evaluated.filter(F.col("method").isin(a, b)).groupBy("sigma").agg(F.max(F.when(F.col("method") == a, F.col("total"))).alias("a"), F.max(F.when(F.col("method") == b, F.col("total"))).alias("b"))
    sign = F.signum(F.round(F.col("a") - F.col("b"), 9))
    # a grid of settings, not data: one window over it
    before = F.lag("sign").over(Window.orderBy("sigma"))
    return pair.withColumn("sign", sign).withColumn("was", before).filter("was is not null and sign <> was").select("sigma", "was", "sign")


def savings(evaluated: DataFrame, reference: str = "static") -> DataFrame:
    ref = evaluated.filter(F.col("method") == reference).select("sigma", "disk", "network", F.col("total").alias("ref"))
    return evaluated.join(ref, ["sigma", "disk", "network"]).select("method", "sigma", "disk", "network", ((F.col("ref") - F.col("total")) / F.col("ref")).alias("saving"))


def worth_moving(sizes: dict[int, float], home: dict[int, int], dest: dict[int, int], m: Machine) -> bool:
    """Whether moving buckets from home to dest saves more time than it takes, by the measured loads in bytes."""
    before, after = [0.0] * m.nodes, [0.0] * m.nodes
    for b, size in sizes.items():
        before[home[b]] += size
        after[dest[b]] += size
    return on_measured(before, after, busiest(sizes, home, dest, m.nodes), "relocate", m)["total"] < on_measured(before, before, 0.0, "static", m)["total"]


def busiest(sizes: dict[int, float], home: dict[int, int], dest: dict[int, int], nodes: int) -> float:
    """What the node that sends or takes most moves when buckets go from home to dest."""
    sent, got = [0.0] * nodes, [0.0] * nodes
    for b, size in sizes.items():
        if home[b] != dest[b]:
            sent[home[b]] += size
            got[dest[b]] += size
    return max(*sent, *got)


def on_measured(loads_before: list[float], loads_after: list[float], busiest: float, method: str, m: Machine = Machine()) -> dict:
    """The same structure from measured loads in bytes by node: the fullest node before and after, and the bytes that the busiest node sends
    or takes in tuning."""
    n = max(len(loads_before), 1)
    even = sum(loads_before) / 2 / n  # of one relation
    hot = max(loads_before) / 2
    after = max(loads_after) / 2
    fill = max(m.memory / m.disk, m.memory / m.tuple_bytes * m.path / m.mips)
    cpu = 2 * even / m.tuple_bytes * m.path / m.mips
    io = {"static": 2 * (even + hot), "relocate": 2 * (even + hot)}.get(method, 4 * even) / m.disk
    comm = {"static": 2 * hot + 2 * even * (1 - 2 / n), "relocate": 2 * hot + 2 * even * (1 - 2 / n), "interleave": 4 * even * (1 - 1 / n)}.get(method, 0.0) / m.network
    tune = 0.0 if method == "static" else max(busiest / m.disk, busiest / m.network)
    out = {"split": max(io, cpu, comm), "tune": tune, "join": 2 * math.ceil(after / m.memory) * fill}
    return out | {"total": sum(out.values())}


"""Placements: bucket to node, as driver maps and as frames."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.fragments import share_of


def home_of(bucket: Column, buckets: int, nodes: int, kind: str = "mod", sigma: float = 0.0) -> Column:
    """The node that a bucket is bound to beforehand: mod, range, or hot (node 0 gets the share of buckets that skew degree sigma asks for)."""
    if kind == "mod":
        return F.pmod(bucket, F.lit(nodes)).cast("int")
    if kind == "range":
        return F.floor(bucket * nodes / F.lit(buckets)).cast("int")
    if kind == "hot":
        k = hot_buckets(buckets, nodes, sigma)
        return F.when(bucket < k, F.lit(0)).otherwise(1 + F.pmod(bucket - k, F.lit(max(nodes - 1, 1)))).cast("int")
    raise ValueError(f"unknown kind {kind!r}")


def hot_buckets(buckets: int, nodes: int, sigma: float) -> int:
    return int(buckets * share_of(sigma, nodes) + 0.5)


def static_homes(buckets: int, nodes: int, kind: str = "mod", sigma: float = 0.0) -> dict[int, int]:
    if kind == "mod":
        return {b: b % nodes for b in range(buckets)}
    if kind == "range":
        return {b: b * nodes // buckets for b in range(buckets)}
    k = hot_buckets(buckets, nodes, sigma)
    return {b: 0 if b < k else 1 + (b - k) % max(nodes - 1, 1) for b in range(buckets)}


def static_map(spark: SparkSession, buckets: int, nodes: int, kind: str = "mod", sigma: float = 0.0) -> DataFrame:
    b = F.col("id").cast("int")
    return spark.range(buckets).select(b.alias("bucket"), home_of(b, buckets, nodes, kind, sigma).alias("dest"))


def frame(spark: SparkSession, dest: dict[int, int]) -> DataFrame:
    return spark.createDataFrame(sorted(dest.items()), "bucket int, dest int")


def literal(dest: dict[int, int], bucket: Column) -> Column:
    """A small placement as one map in the plan."""
    return F.element_at(F.map_from_entries(F.array(*[F.struct(F.lit(b), F.lit(n)) for b, n in sorted(dest.items())])), bucket)


def save(df: DataFrame, path: str) -> None:
    """A placement (bucket, dest) as a small table, for later runs over the same buckets."""
    df.select("bucket", "dest").coalesce(1).write.mode("overwrite").parquet(path)


def stored(spark: SparkSession, path: str) -> dict[int, int]:
    return {r["bucket"]: r["dest"] for r in spark.read.schema("bucket int, dest int").parquet(path).collect()}  # a row a bucket

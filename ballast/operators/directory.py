"""Sizes: of sub-buckets (a bucket's rows on one node) and of buckets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def subbuckets(df: DataFrame, side: str, nbytes: Column | None = None) -> DataFrame:
    """df (bucket, src) -> side, bucket, src, rows, bytes; one scan of the key, partial sums before the shuffle. Rows without a bucket (null keys) are left out."""
    counted = df.filter(F.col("bucket").isNotNull()).groupBy("bucket", "src")
    size = F.sum(nbytes) if nbytes is not None else F.count("*") * 200
    return counted.agg(F.count("*").alias("rows"), size.cast("long").alias("bytes")).select(F.lit(side).alias("side"), "bucket", "src", "rows", "bytes")


def build(subs: DataFrame) -> DataFrame:
    """bucket, rows_l, rows_r, bytes_l, bytes_r, weight (rows of both sides)."""
    of = lambda side, c: F.coalesce(F.sum(F.when(F.col("side") == side, F.col(c))), F.lit(0)).alias(f"{c}_{side}")
    return subs.groupBy("bucket").agg(of("l", "rows"), of("r", "rows"), of("l", "bytes"), of("r", "bytes"), F.sum("rows").alias("weight"))


def rollup(subs: DataFrame) -> DataFrame:
    """Bucket, node and grand totals by side in one pass."""
    return subs.groupBy("side", "bucket", "src").agg(F.sum("rows").alias("rows")).cube("side", "bucket", "src").agg(F.sum("rows").alias("rows"), F.grouping_id().alias("gid"))


def estimate_from_node(subs: DataFrame, nodes: int, node: int = 0) -> DataFrame:
    """Bucket sizes as one node guesses them: its own counts times the nodes."""
    return subs.filter(F.col("src") == node).groupBy("bucket").agg((F.sum("rows") * nodes).alias("estimate"))


def key_cardinality(df: DataFrame, keys: list[str], exact: bool = False) -> DataFrame:
    k = F.struct(*keys)
    return df.agg((F.count_distinct(k) if exact else F.approx_count_distinct(k)).alias("keys"))


def hot_keys(df: DataFrame, keys: list[str], share: float) -> DataFrame:
    """Keys with more than a share of the rows: 1 / share of them at most."""
    total = df.select(F.count("*")).scalar() if hasattr(df, "scalar") else F.lit(df.count())
    return df.groupBy(*keys).agg(F.count("*").alias("rows")).filter(F.col("rows") > total * share)


def sorted_directory(directory: DataFrame) -> DataFrame:
    return directory.orderBy(F.desc("weight"), "bucket")


def save(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").parquet(path)


def stored(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)

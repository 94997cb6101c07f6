"""Keys to buckets, as column expressions, and the same as SQL functions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def bucket_of(keys: list[Column], buckets: int, family: str = "xx64", seed: int = 0) -> Column:
    """Bucket 0 to buckets - 1. Families: xx64 (any types), mod and mult (one integer key), md5 (any engine can repeat it).

    Columns of different integer types must be cast to one type first: the hash depends on it."""
    if family == "xx64":
        return F.pmod(F.xxhash64(*keys, F.lit(seed)), F.lit(buckets)).cast("int")
    if family == "md5":
        text = F.concat_ws("\x1f", *[k.cast("string") for k in keys])
        return F.pmod(F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long"), F.lit(buckets)).cast("int")
    if len(keys) != 1:
        raise ValueError(f"family {family!r} takes one integer key")
    key = keys[0].cast("long")
    if family == "mod":
        return F.pmod(key, F.lit(buckets)).cast("int")
    if family == "mult":
        # the high bits of a product with an odd constant, within 31 bits so that nothing overflows
        return F.pmod(F.shiftright(F.pmod(key, F.lit(1 << 31)) * F.lit(0x9E3779B1), 16), F.lit(buckets)).cast("int")
    raise ValueError(f"unknown family {family!r}")


def normal_key(df: DataFrame, name: str) -> Column:
    """A key as joins compare it: -0.0 as 0.0, one NaN."""
    col = F.col(f"`{name}`")
    return F.when(col == 0, F.lit(0.0)).otherwise(col) if dict(df.dtypes)[name] in ("double", "float") else col


def register(spark: SparkSession) -> None:
    """SQL functions that Catalyst inlines: no Python on the way of rows."""
    made = {
        "bucket_of(k BIGINT, p INT)": ("INT", "CAST(pmod(xxhash64(k, 0), p) AS INT)"),
        "interleave_node(i BIGINT, n INT)": ("INT", "CAST(pmod(i, n) AS INT)"),
        "skew_degree(hot DOUBLE, cold DOUBLE)": ("DOUBLE", "CASE WHEN hot > 0 THEN 1 - cold / hot ELSE 0 END"),
        "hot_share(sigma DOUBLE, n INT)": ("DOUBLE", "1 / (1 + (n - 1) * (1 - sigma))"),
    }
    for head, (kind, body) in made.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS {kind} RETURN {body}")

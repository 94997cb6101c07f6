"""Rows to exact nodes."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

NODE = "__node"


def to_node(df: DataFrame, nodes: int, column: str = NODE, sort: list[str] | None = None) -> DataFrame:
    """Partition i holds the rows of place i, a node or a unit of a node; later joins and groupings on (node, ...) add no exchange."""
    df = df.repartitionById(nodes, F.col(column))
    return df.sortWithinPartitions(*sort) if sort else df


def with_dest(df: DataFrame, placement: DataFrame, parts: int, small: bool = True, second: Column | None = None) -> DataFrame:
    """df (bucket, null for null keys) with the partition of its bucket; null keys, which join with nothing, are dealt by a hash of the row.

    placement: bucket, dest, and where `second` (another hash of the key) is given, passes: over how many partitions from dest it cuts
    the bucket. It has a row a bucket, and is broadcast while that is a checked number."""
    named = placement.withColumnsRenamed({"bucket": "__pb", "dest": "__dest", "passes": "__passes"})
    named = F.broadcast(named) if small else named
    kinds = dict(df.dtypes)
    dealt = F.pmod(F.xxhash64(*[F.col(f"`{c}`") for c in df.columns if not c.startswith("__") and "map<" not in kinds[c]]), F.lit(parts)).cast("int")
    joined = df.join(named, df["bucket"] == named["__pb"], "left")
    dest = F.col("__dest") if second is None else F.col("__dest") + F.pmod(second, F.col("__passes")).cast("int")
    return joined.withColumn(NODE, F.coalesce(dest, dealt)).drop("__pb", "__dest", "__passes")


def node_subset(total_bytes: float, target_bytes: float, nodes: int) -> int:
    """Nodes that a small relation needs, so that each gets about target_bytes."""
    return max(1, min(nodes, -(-int(total_bytes) // max(1, int(target_bytes)))))


def materialize(df: DataFrame, how: str = "none", folder: str | None = None) -> DataFrame:
    """Sub-buckets put down before they travel: none (the shuffle's own files), checkpoint (the session's shared folder), files."""
    if how == "none":
        return df
    if how == "checkpoint":
        return df.checkpoint()
    path = f"{folder}/{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def literal_dest(bucket: Column, nodes: int) -> Column:
    """The node of a bucket under the mod map. Never a plain literal: the planner would fold it away and shuffle on the key alone."""
    return F.pmod(bucket, F.lit(nodes)).cast("int")

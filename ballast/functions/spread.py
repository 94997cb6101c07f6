"""Dealing the rows of each bucket cyclically over the nodes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def cyclic(df: DataFrame, nodes: int, order: list[str], start: str = "zero", mode: str = "exact", hashed: Column | None = None) -> DataFrame:
    """df (src, bucket and more) with spread: each sender deals the rows of each bucket in turn, from node 0 or from its own number.

    exact numbers the rows of (src, bucket) in a given order; hashed sends a row by a hash (of the order's columns, or the one given), without a sort and the same
    at every run; counter keeps the counters in the task that reads the rows (a task that runs again may deal otherwise
    unless its input comes in the same order)."""
    first = F.col("src") if start == "sender" else F.lit(0)
    if mode == "exact":
        i = F.row_number().over(Window.partitionBy("src", "bucket").orderBy(*order)) - 1
    elif mode == "hashed":
        i = hashed if hashed is not None else F.xxhash64(*order)
    elif mode == "counter":
        return _counters(df, nodes, start)
    else:
        raise ValueError(f"unknown mode {mode!r}")
    return df.withColumn("spread", F.pmod(first + i, F.lit(nodes)).cast("int"))


def _counters(df: DataFrame, nodes: int, start: str) -> DataFrame:
    import numpy as np
    import pyarrow as pa
    from pyspark.sql.types import IntegerType, StructField, StructType

    def run(batches):
        seen: dict[tuple[int, int], int] = {}
        for b in batches:
            out = np.empty(b.num_rows, dtype=np.int32)
            for k, key in enumerate(zip(b.column("src").to_pylist(), b.column("bucket").to_pylist())):
                i = seen.get(key, key[0] if start == "sender" else 0)
                out[k], seen[key] = i % nodes, i + 1
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(out)], names=[*b.schema.names, "spread"])

    return df.mapInArrow(run, StructType([*df.schema.fields, StructField("spread", IntegerType())]))


def share(rows: Column, node: Column, nodes: int, first: Column) -> Column:
    """How many of a sender's rows a node gets when they are dealt in turn from node `first` on."""
    return F.floor((rows + (nodes - 1) - F.pmod(node - first, F.lit(nodes))) / F.lit(nodes))


def shares(subs: DataFrame, nodes: int, start: str = "zero") -> DataFrame:
    """Sub-bucket sizes after cyclic dealing, from those before it (side, bucket, src, rows, bytes): how many of a sender's n rows a
    node gets follows from n alone, so no row is numbered. start: zero, sender, or global (one counter a bucket for all senders).
    Bytes are taken in proportion."""
    if start == "global":
        subs = subs.groupBy("side", "bucket").agg(F.sum("rows").alias("rows"), F.sum("bytes").alias("bytes")).withColumn("src", F.lit(0))
    first = F.col("src") if start == "sender" else F.lit(0)
    dealt = subs.withColumn("to", F.explode(F.sequence(F.lit(0), F.lit(nodes - 1))))
    dealt = dealt.withColumn("n", share(F.col("rows"), F.col("to"), nodes, first)).filter("n > 0").groupBy("side", "bucket", F.col("to").alias("src"))
    return dealt.agg(F.sum("n").alias("rows"), F.sum(F.round(F.col("bytes") * F.col("n") / F.col("rows"))).cast("long").alias("bytes")).select("side", "bucket", "src", "rows", "bytes")


def to_smallest(df: DataFrame, nodes: int, size: str) -> DataFrame:
    """df (bucket, a size column and more) with spread: each row goes to the node whose part of its bucket is the smallest just then, by bytes.

    The task that reads the rows keeps the parts' sizes, nodes numbers a bucket. Tasks do not tell one another their sizes, which would
    take a message a row; so parts differ by the largest row for each task at most."""
    import heapq

    import numpy as np
    import pyarrow as pa
    from pyspark.sql.types import IntegerType, StructField, StructType

    def run(batches):
        parts: dict[int, list] = {}
        for b in batches:
            out = np.empty(b.num_rows, dtype=np.int32)
            for k, (bucket, n) in enumerate(zip(b.column("bucket").to_pylist(), b.column(size).to_pylist())):
                heap = parts.setdefault(bucket, [(0, node) for node in range(nodes)])
                load, node = heap[0]
                heapq.heapreplace(heap, (load + (n or 0), node))
                out[k] = node
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(out)], names=[*b.schema.names, "spread"])

    return df.mapInArrow(run, StructType([*df.schema.fields, StructField("spread", IntegerType())]))


def global_cyclic(df: DataFrame, nodes: int, order: list[str]) -> DataFrame:
    """One counter a bucket for all senders, as a network that counts would keep it; also what a sender that knows all sub-bucket sizes does."""
    i = F.row_number().over(Window.partitionBy("bucket").orderBy("src", *order)) - 1
    return df.withColumn("spread", F.pmod(i, F.lit(nodes)).cast("int"))

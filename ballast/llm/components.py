"""Connected components of links between ids, on DataFrames.

Alternates two steps that keep components and shrink the graph: every node links its larger neighbours to its smallest one
(large star), then its smaller ones (small star), until nothing changes, which takes some rounds more than the logarithm of the longest
chain and is never broken off. A node's links are never gathered in one place:
both steps are a minimum by node and a join back, so a node with very many links is dealt like any skewed join key.
Each round is written to the shared folder, which ends its lineage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored


def components(links: DataFrame) -> DataFrame:
    """links (a, b), any order, repeats allowed -> (id, component_id) of every id in a link with another; component_id is the smallest id."""
    pairs = links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).filter("u <> v").distinct()
    edges = stored(pairs, "links")
    mark = None
    while True:
        # large star: over all neighbours of u; larger ones go to the smallest of all (u itself included)
        both = edges.unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("m", "u"))
        large = both.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        # small star: smaller neighbours and the node itself go to the smallest
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").unionAll(low.select("u", F.col("m").alias("v"))).distinct()
        edges = stored(small, "links")
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if tuple(now) == mark:
            break
        mark = tuple(now)
    return edges.groupBy("u").agg(F.min("v").alias("component_id")).select(F.col("u").alias("id"), "component_id").unionAll(
        edges.select(F.col("v").alias("id"), F.col("v").alias("component_id")).distinct()
    )

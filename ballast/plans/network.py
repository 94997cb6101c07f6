"""Transfer schedules: rounds in which every node sends to one other, and switches split into subnetworks. Reports only: Spark orders its own fetches."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shift_rounds(spark: SparkSession, nodes: int) -> DataFrame:
    """round, from_node, to_node: in round r node i sends to (i + r) mod nodes."""
    df = spark.range(nodes).select(F.col("id").cast("int").alias("round"), F.explode(F.sequence(F.lit(0), F.lit(nodes - 1))).alias("from_node"))
    return df.select("round", "from_node", F.pmod(F.col("from_node") + F.col("round"), F.lit(nodes)).alias("to_node"))


def check_rounds(rounds: DataFrame) -> DataFrame:
    """Per round: senders and distinct receivers, equal if no two collide."""
    return rounds.groupBy("round").agg(F.count("*").alias("senders"), F.count_distinct("to_node").alias("receivers"))


def split_ports(spark: SparkSession, nodes: int, sizes: list[int]) -> DataFrame:
    """part, round, from_node, to_node: shifts that stay inside each part of the switch."""
    if sum(sizes) > nodes:
        raise ValueError("the parts have more ports than there are")
    rows, first = [], 0
    for part, size in enumerate(sizes):
        rows += [(part, first, size)]
        first += size
    df = spark.createDataFrame(rows, "part int, first int, size int")
    df = df.withColumn("round", F.explode(F.sequence(F.lit(0), F.col("size") - 1))).withColumn("i", F.explode(F.sequence(F.lit(0), F.col("size") - 1)))
    return df.select("part", "round", (F.col("first") + F.col("i")).alias("from_node"), (F.col("first") + F.pmod(F.col("i") + F.col("round"), F.col("size"))).alias("to_node"))

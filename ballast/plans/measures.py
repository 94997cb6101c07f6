"""Loads, movement and memory pressure, from sub-bucket sizes and placements. All frames of at most buckets * nodes rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def loads(subs: DataFrame, placement: DataFrame, nodes: int) -> DataFrame:
    """node, rows, bytes for every node, those without rows too."""
    per = subs.join(placement.select("bucket", "dest"), "bucket").groupBy(F.col("dest").alias("node")).agg(F.sum("rows").alias("rows"), F.sum("bytes").alias("bytes"))
    every = subs.sparkSession.range(nodes).select(F.col("id").cast("int").alias("node"))
    return every.join(per, "node", "left").select("node", F.coalesce("rows", F.lit(0)).alias("rows"), F.coalesce("bytes", F.lit(0)).alias("bytes"))


def balance(loads_: DataFrame, value: str = "rows") -> DataFrame:
    """hot, cold (mean of the others), total, sigma = 1 - cold / hot, hot share, ratio to the mean, deviation, Gini."""
    w = loads_.select(F.col(value).cast("double").alias("x")).withColumn("i", F.row_number().over(Window.orderBy("x")))
    a = w.agg(F.max("x").alias("hot"), F.sum("x").alias("total"), F.count("*").alias("n"), F.stddev_pop("x").alias("deviation"), F.sum(F.col("i") * F.col("x")).alias("ix"))
    cold = F.when(F.col("n") > 1, (F.col("total") - F.col("hot")) / (F.col("n") - 1)).otherwise(F.col("hot"))
    a = a.withColumn("cold", cold)
    over = lambda x, y: F.when(y > 0, x / y).otherwise(F.lit(0.0))
    return a.select(
        "hot", "cold", "total",
        F.when(F.col("hot") > 0, 1 - F.col("cold") / F.col("hot")).otherwise(F.lit(0.0)).alias("sigma"),
        over(F.col("hot"), F.col("total")).alias("hot_share"),
        over(F.col("hot") * F.col("n"), F.col("total")).alias("ratio"),
        "deviation",
        over(2 * F.col("ix") - (F.col("n") + 1) * F.col("total"), F.col("n") * F.col("total")).alias("gini"),
    )


def sigma(loads_: DataFrame, value: str = "rows") -> DataFrame:
    return balance(loads_, value).select("sigma")


def hot_share(loads_: DataFrame, value: str = "rows") -> DataFrame:
    return balance(loads_, value).select("hot_share")


def load_quantiles(loads_: DataFrame, value: str = "rows") -> DataFrame:
    q = F.percentile(value, F.array(F.lit(0.0), F.lit(0.5), F.lit(0.9), F.lit(1.0)))
    return loads_.agg(q.alias("q")).select(*[F.element_at("q", i + 1).alias(n) for i, n in enumerate(("least", "median", "p90", "most"))])


def flows(subs: DataFrame, placement: DataFrame, phase: str = "move") -> DataFrame:
    """phase, from_node, to_node, rows, bytes; rows that stay have equal nodes."""
    j = subs.join(placement.select("bucket", "dest"), "bucket")
    return j.groupBy(F.col("src").alias("from_node"), F.col("dest").alias("to_node")).agg(F.sum("rows").alias("rows"), F.sum("bytes").alias("bytes")).select(F.lit(phase).alias("phase"), "from_node", "to_node", "rows", "bytes")


def crossing(flows_: DataFrame) -> DataFrame:
    return flows_.filter("from_node <> to_node").agg(F.coalesce(F.sum("rows"), F.lit(0)).alias("rows"), F.coalesce(F.sum("bytes"), F.lit(0)).alias("bytes"))


def hot_receiver(flows_: DataFrame) -> DataFrame:
    """Most bytes that one node takes from others."""
    return flows_.filter("from_node <> to_node").groupBy("to_node").agg(F.sum("bytes").alias("bytes")).agg(F.coalesce(F.max("bytes"), F.lit(0)).alias("bytes"))


def memory_loads(loads_: DataFrame, memory: float) -> DataFrame:
    """Times that each node fills its memory with its load."""
    return loads_.select("node", "bytes", F.ceil(F.col("bytes") / F.lit(float(memory))).cast("long").alias("memory_loads"))


def overflowed_buckets(directory: DataFrame, memory: float) -> DataFrame:
    return directory.filter(F.col("bytes_l") + F.col("bytes_r") > memory)


def split_overflow(loads_: DataFrame) -> DataFrame:
    """Bytes that land on each node over an even share."""
    even = F.sum("bytes").over(Window.partitionBy()) / F.count("*").over(Window.partitionBy())
    return loads_.select("node", F.greatest(F.lit(0.0), F.col("bytes") - even).alias("over"))


def control_volume(subs: DataFrame, buckets: int, nodes: int) -> DataFrame:
    """Entries reported to the coordinator, and entries that it broadcasts."""
    return subs.groupBy("bucket", "src").count().agg(F.count("*").alias("reported")).withColumn("broadcast", F.lit(buckets * nodes).cast("long"))


def counter_cost(spark, nodes: int, buckets: int) -> DataFrame:
    """Counters of cyclic spreading: of one sender, of all, and of elements in a network that counts."""
    import math

    switch = nodes * max(1, math.ceil(math.log2(max(2, nodes)))) * buckets
    return spark.createDataFrame([("per_sender", buckets), ("all_senders", nodes * buckets), ("switch", switch)], "design string, counters long")


def buffer_sends(flows_: DataFrame, buffer_bytes: int) -> DataFrame:
    """Sends where rows for a destination wait in a buffer until it is full."""
    return flows_.filter("from_node <> to_node").agg(F.coalesce(F.sum(F.ceil(F.col("bytes") / F.lit(buffer_bytes))), F.lit(0)).cast("long").alias("sends"))


def estimate_error(estimate: DataFrame, directory: DataFrame) -> DataFrame:
    """bucket, weight, estimate, error, relative."""
    j = directory.select("bucket", "weight").join(estimate, "bucket", "left").withColumn("estimate", F.coalesce("estimate", F.lit(0)))
    error = F.abs(F.col("estimate") - F.col("weight"))
    return j.select("bucket", "weight", "estimate", error.alias("error"), (error / F.greatest(F.col("weight"), F.lit(1))).alias("relative"))


def packing(units: DataFrame, memory: float) -> DataFrame:
    """units (node, unit, bytes) -> how many, and how full."""
    return units.agg(F.count("*").alias("units"), F.avg(F.col("bytes") / F.lit(float(memory))).alias("fill"))


def limits(directory: DataFrame, nodes: int) -> DataFrame:
    """The largest bucket over the mean load: no placement of whole buckets gets under it."""
    return directory.agg(F.max("weight").alias("largest"), (F.sum("weight") / F.lit(nodes)).alias("mean")).withColumn("floor", F.col("largest") / F.col("mean"))


def matrix(subs: DataFrame, nodes: int) -> DataFrame:
    """Rows of each bucket by node, for few nodes."""
    return subs.groupBy("bucket").pivot("src", list(range(nodes))).agg(F.sum("rows")).na.fill(0)


def moved_and_kept(subs: DataFrame, home: Column) -> DataFrame:
    """Of each bucket, rows that lie at its home, rows that lie elsewhere, and how many sub-buckets these are."""
    away = F.col("src") != home
    return subs.groupBy("bucket").agg(F.sum(F.when(~away, F.col("rows"))).alias("kept"), F.sum(F.when(away, F.col("rows"))).alias("moved"), F.count_if(away).alias("senders"))


def ranks(sizes: DataFrame) -> DataFrame:
    """Where each bucket's size stands among all: quarter, share below, share up to it. One window over a row a bucket."""
    by = Window.orderBy("weight")
    return sizes.select("bucket", "weight", F.ntile(4).over(Window.orderBy("weight", "bucket")).cast("long").alias("quarter"), F.percent_rank().over(by).alias("below"), F.cume_dist().over(by).alias("upto"))


def same_rows(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: whether both hold the same rows as often."""
    differ = a.exceptAll(b).unionAll(b.exceptAll(a)).limit(1)
    return differ.agg((F.count("*") == 0).alias("same"))


def hottest(df: DataFrame, k: int, value: str = "rows") -> DataFrame:
    return df.orderBy(F.desc(value), *[c for c in df.columns if c != value][:1]).limit(k)


def fingerprint(df: DataFrame) -> DataFrame:
    """A hash of the rows whatever their order."""
    h = F.xxhash64(*[F.col(f"`{c}`") for c in sorted(df.columns)])
    return df.agg(F.count("*").alias("rows"), F.bit_xor(h).alias("xor"), F.sum(h.cast("decimal(38,0)")).alias("sum"))


def drain(df: DataFrame) -> None:
    """Runs a frame and keeps nothing."""
    df.write.format("noop").mode("overwrite").save()

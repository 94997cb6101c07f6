"""Skew of a stream's keys over time, and joins of streams around it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import Params
from ..functions import hashing

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def events(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """A stream over the Parquet files of a folder."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def with_time(df: DataFrame, delay: str = "10 minutes", column: str = "ts") -> DataFrame:
    """Event time as a timestamp (watermarks refuse one without a zone) with a watermark; later rows are dropped and counted by Spark."""
    return df.withColumn(column, F.col(column).cast("timestamp")).withWatermark(column, delay)


def load_monitor(df: DataFrame, size: str, slide: str | None = None, buckets: int = 64, nodes: int = 8, column: str = "ts", key: str = "user_id") -> DataFrame:
    """Rows by time window and node of the static map: the loads from which each window's skew follows."""
    bucket = hashing.bucket_of([F.col(key)], buckets, "mod")
    w = F.window(column, size, slide) if slide else F.window(column, size)
    return df.groupBy(w.alias("w"), F.pmod(bucket, F.lit(nodes)).alias("node")).agg(F.count("*").alias("rows"))


def window_skew(loads: DataFrame, nodes: int = 8) -> DataFrame:
    """hot, total and sigma of each window (a batch frame)."""
    a = loads.groupBy("w").agg(F.max("rows").alias("hot"), F.sum("rows").alias("total"))
    cold = (F.col("total") - F.col("hot")) / F.lit(nodes - 1)
    return a.select(F.col("w.start").alias("start"), "hot", "total", (1 - cold / F.col("hot")).alias("sigma"))


def late_rows(query) -> int:
    """Rows that a query has dropped so far because they came later than its watermark allows."""
    return sum(int(op.numRowsDroppedByWatermark) for p in query.recentProgress for op in p.stateOperators)


def sessions(df: DataFrame, gap: str, column: str = "ts", key: str = "user_id") -> DataFrame:
    return df.groupBy(F.session_window(column, gap).alias("w"), key).agg(F.count("*").alias("rows"))


def dedupe(df: DataFrame, keys: list[str]) -> DataFrame:
    """First of each key within the watermark."""
    return df.dropDuplicatesWithinWatermark(keys)


def interval_join(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, within: str) -> DataFrame:
    """Two watermarked streams; state is placed by Spark's hash of the key, so no other placement can apply. Time columns differ in name."""
    r = right.withColumnRenamed(key, "__k")
    met = (F.col(key) == F.col("__k")) & (F.col(right_time) >= F.col(left_time)) & (F.col(right_time) <= F.col(left_time) + F.expr(f"interval {within}"))
    return left.join(r, met).drop("__k")


class Retuned:
    """Joins each batch of a stream with a static relation by relocation; the placement is kept until the skew of a batch passes a gate."""

    def __init__(self, static: DataFrame, on: list[str], p: Params, gate: float, sink: Callable[[DataFrame, int], None]):
        self.static, self.on, self.p, self.gate, self.sink = static, on, p, gate, sink
        self.dest: dict[int, int] | None = None
        self.tuned = 0

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        from ..operators import assign, placement
        from ..plans import advisor
        from ..plans.methods import Plan, Sides, Tagged

        t = Tagged(Sides(batch, self.static, self.on), self.p)
        sizes = t.sizes()
        dest = self.dest or placement.static_homes(self.p.buckets, self.p.nodes)
        loads = [0.0] * self.p.nodes
        for b, s in sizes.items():
            loads[dest[b]] += s
        if advisor.degree(loads) > self.gate:
            dest, _ = assign.relocate(sizes, dest, self.p.nodes)
            self.tuned += 1
        self.dest = dest
        self.sink(t.run(Plan("retuned", "resolution", t.subs, dest, sizes=sizes)).result, batch_id)


def retuned(stream: DataFrame, joiner: Retuned, checkpoint: str):
    return stream.writeStream.foreachBatch(joiner).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def write(df: DataFrame, fmt: str, mode: str, checkpoint: str, name: str | None = None, path: str | None = None):
    """memory, parquet and other sinks; append, update or complete; all that is there, then stop."""
    w = df.writeStream.format(fmt).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    w = w.queryName(name) if name else w
    return w.start(path) if path else w.start()


def decayed(df: DataFrame, half_life_s: float, column: str = "ts", key: str = "user_id", buckets: int = 64) -> DataFrame:
    """Bucket sizes in which a row counts half after each half life, at the bucket's last row (batch form)."""
    at = F.unix_micros(F.col(column).cast("timestamp")) / 1e6
    rows = df.select(hashing.bucket_of([F.col(key)], buckets, "mod").alias("bucket"), at.alias("at"))
    last = rows.groupBy("bucket").agg(F.max("at").alias("last"))
    return rows.join(F.broadcast(last), "bucket").groupBy("bucket").agg(F.sum(F.pow(F.lit(0.5), (F.col("last") - F.col("at")) / half_life_s)).alias("size"))  # a row a bucket


def decayed_sizes(df: DataFrame, half_life_s: float = 3600.0, column: str = "ts", key: str = "user_id", buckets: int = 64) -> DataFrame:
    """Bucket sizes in which a row counts half after each half life: state of one number a bucket, by applyInPandasWithState.

    df must be a stream with event time; output mode update."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(k, frames, state):
        size, at = state.get if state.exists else (0.0, 0.0)
        for f in frames:
            for t in sorted(f["at"]):
                size = size * 0.5 ** (max(0.0, t - at) / half_life_s) + 1 if at else 1.0 + size
                at = max(at, t)
        state.update((size, at))
        yield pd.DataFrame({"bucket": [k[0]], "size": [size], "at": [at]})

    rows = df.select(hashing.bucket_of([F.col(key)], buckets, "mod").alias("bucket"), F.unix_seconds(column).cast("double").alias("at"))
    return rows.groupBy("bucket").applyInPandasWithState(step, "bucket int, size double, at double", "size double, at double", "update", GroupStateTimeout.NoTimeout)

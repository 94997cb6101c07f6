from __future__ import annotations

from pyspark.sql import functions as F

from ballast.config import Params
from ballast.streaming import monitor


def _folder(spark, sf, tmp_path):
    path = str(tmp_path / "events")
    spark.read.parquet(f"{sf}/events.parquet").repartition(3).write.parquet(path)
    return path


def test_load_monitor(spark, sf, tmp_path):
    stream = monitor.with_time(monitor.events(spark, _folder(spark, sf, tmp_path)), "40 days")
    q = monitor.write(monitor.load_monitor(stream, "1 day"), "memory", "complete", str(tmp_path / "c"), "loads")
    q.awaitTermination(120)
    got = spark.table("loads")
    assert got.agg(F.sum("rows")).first()[0] == 1000
    assert monitor.window_skew(got).filter("sigma < 0 or sigma > 1").count() == 0


def test_retuned_join_and_dedupe(spark, sf, tmp_path):
    folder = _folder(spark, sf, tmp_path)
    users = spark.range(200).select(F.col("id").alias("user_id"), (F.col("id") * 2).alias("twice"))
    out = str(tmp_path / "out")
    joiner = monitor.Retuned(users, ["user_id"], Params(nodes=4, buckets=32), 0.05, lambda df, i: df.write.mode("append").parquet(out))
    q = monitor.retuned(monitor.events(spark, folder), joiner, str(tmp_path / "j"))
    q.awaitTermination(120)
    assert spark.read.parquet(out).count() == 1000
    stream = monitor.dedupe(monitor.with_time(monitor.events(spark, folder), "40 days"), ["event_id"])
    q = monitor.write(stream.select("event_id"), "memory", "append", str(tmp_path / "d"), "unique_events")
    q.awaitTermination(120)
    assert spark.table("unique_events").count() == 1000


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    folder = str(tmp_path / "late")
    rows = lambda *ts: spark.createDataFrame([(i, t, 1) for i, t in enumerate(ts)], "event_id bigint, at string, user_id bigint").selectExpr("event_id", "cast(at as timestamp_ntz) ts", "user_id", "'x' event_type", "0.0D value", "'{}' props")
    out = str(tmp_path / "out")
    for k, times in enumerate((("2024-01-10 00:00:00",), ("2024-01-10 01:00:00",), ("2024-01-01 00:00:00", "2024-01-12 00:00:00"))):
        rows(*times).coalesce(1).write.mode("append").parquet(folder)
        stream = monitor.with_time(monitor.events(spark, folder), "1 hour")
        q = monitor.write(monitor.load_monitor(stream, "1 day"), "parquet", "append", str(tmp_path / "c"), path=out)
        q.awaitTermination(120)
        dropped = monitor.late_rows(q)
    assert dropped == 1


def test_streams_join_and_decay(spark, sf, tmp_path):
    folder = _folder(spark, sf, tmp_path)
    stream = lambda kind, name: monitor.with_time(monitor.events(spark, folder), "40 days").filter(F.col("event_type") == kind).select("user_id", F.col("event_id").alias(f"{name}_id"), F.col("ts").alias(f"{name}_ts"))
    joined = monitor.interval_join(stream("error", "error"), stream("click", "click"), "user_id", "error_ts", "click_ts", "1 day")
    q = monitor.write(joined.select("error_id", "click_id"), "memory", "append", str(tmp_path / "i"), "met")
    q.awaitTermination(120)
    e = spark.read.parquet(f"{sf}/events.parquet")
    a = e.filter("event_type = 'error'").select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("at"))
    b = e.filter("event_type = 'click'").select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("bt"))
    assert spark.table("met").count() == a.join(b, "user_id").filter("bt >= at and bt <= at + interval 1 day").count()
    q = monitor.write(monitor.decayed_sizes(monitor.with_time(monitor.events(spark, folder, 10), "40 days"), 86400.0), "memory", "update", str(tmp_path / "z"), "decayed")
    q.awaitTermination(120)
    got = {r["bucket"]: r["size"] for r in spark.table("decayed").collect()}
    want = {r["bucket"]: r["size"] for r in monitor.decayed(e, 86400.0).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-3 for k in want)

"""Sources and sinks around the methods, and cells on disk that later joins use without an exchange."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from ballast.operators import directory, place
from ballast.plans import workloads
from ballast.sources import relations


@pytest.mark.parametrize("fmt", ["parquet", "csv", "json", "orc"])
def test_formats(spark, tmp_path, fmt):
    df = spark.createDataFrame([(1, "a"), (2, None)], "k long, x string")
    relations.save(df, str(tmp_path / fmt), fmt)
    back = relations.read(spark, fmt, str(tmp_path / fmt), "k long, x string")
    assert sorted(back.collect(), key=str) == sorted(df.collect(), key=str)


def test_cells_join_without_exchange(spark, sf):
    spark.sql("DROP TABLE IF EXISTS cells_l")
    spark.sql("DROP TABLE IF EXISTS cells_r")
    s = workloads.canon(spark, sf)
    relations.save_cells(s.left, "cells_l", 4, ["k"])
    relations.save_cells(s.right, "cells_r", 4, ["k"])
    joined = spark.table("cells_l").hint("merge").join(spark.table("cells_r"), "k")
    assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString()
    assert joined.count() == 6000
    spark.sql("DROP TABLE cells_l")
    spark.sql("DROP TABLE cells_r")


def test_reduce_filter_and_store(spark, sf, tmp_path):
    lines = workloads.lineitem(spark, sf)
    few = relations.reduce(lines, ["k"], F.col("l_quantity") > 49)
    assert few.columns == ["k"] and relations.semi_filter(workloads.orders(spark, sf), few, ["k"]).count() == few.distinct().count()
    assert 0 < relations.sample(lines, 0.1).count() < 6000
    subs = workloads.tagged(spark, sf).subs
    directory.save(subs, str(tmp_path / "subs"))
    assert directory.stored(spark, str(tmp_path / "subs")).count() == subs.count()
    assert place.materialize(few, "files", str(tmp_path)).count() == few.count()
    assert place.node_subset(1e6, 3e5, 8) == 4 and place.node_subset(1, 1e9, 8) == 1


def test_bloom_filter(spark):
    big, small = spark.range(2000), spark.range(0, 2000, 10)
    kept = {r["id"] for r in relations.bloom_filter(big, small, ["id"], 1 << 16).collect()}
    assert kept >= set(range(0, 2000, 10)) and len(kept) < 260


def test_row_bytes(spark):
    df = spark.createDataFrame([(1, "ab", [1.0, 2.0], True)], "a int, b string, c array<double>, d boolean")
    assert df.select(relations.row_bytes(df)).first()[0] == 4 + 2 + 16 + 1

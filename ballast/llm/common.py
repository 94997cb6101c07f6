"""Pieces shared by the training-data operators: words, row packing, the shared work folder."""

from __future__ import annotations

import gc
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.shared import made, release, work_dir  # noqa: F401

#: White space between words is the space and the control characters 9 to 13.
SPACES = r"[\x20\x09-\x0D]+"
SPACE_CHARS = " \t\n\x0b\x0c\r"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def words(text: Column) -> Column:
    """The words of a text in order; no words for null."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), SPACES), "")


def lower_ascii(text: Column) -> Column:
    return F.translate(text, UPPER, UPPER.lower())


def ident(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"


def packed(df: DataFrame, **columns: Column) -> DataFrame:
    """All columns of df in one struct `row`, beside computed ones, so that no name of df can clash."""
    row = F.struct(*[F.col(ident(c)) for c in df.columns]).alias("row")
    return df.select(row, *[c.alias(n) for n, c in columns.items()])


def freed(spark: SparkSession) -> None:
    """Lets Spark delete the shuffle files and broadcasts of frames that nobody holds any more, which else waits until the driver happens to
    collect its garbage: a job of many writes, one after the other, fills its heap and its store of broadcasts up to their limits first."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def stored(df: DataFrame, label: str, compression: str = "snappy") -> DataFrame:
    """df written as a Parquet table in the shared folder and read again: lineage ends there, and losing an executor loses nothing."""
    spark = df.sparkSession
    path = made(f"{work_dir(spark)}/{label}-{uuid.uuid4().hex}")
    df.write.option("compression", compression).parquet(path)
    freed(spark)
    return spark.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")

"""Reading, reducing and writing relations."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, folder: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    return df.select(*columns) if columns else df


def read(spark: SparkSession, fmt: str, path: str, schema: str | None = None, **options) -> DataFrame:
    """csv, json, orc, text, parquet or table; a schema spares the scan that would guess it."""
    if fmt == "table":
        return spark.read.table(path)
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def save(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "error", partition_by: list[str] | None = None) -> None:
    writer = df.write.format(fmt).mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def save_cells(df: DataFrame, name: str, buckets: int, keys: list[str]) -> None:
    """A bucketed, sorted table: later joins on the keys of tables with as many buckets need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)


def reduce(df: DataFrame, columns: list[str] | None = None, predicate: Column | str | None = None) -> DataFrame:
    """Selections and projections come before sizes are measured: a later filter would be pushed below the exchange and change the loads."""
    df = df.filter(predicate) if predicate is not None else df
    return df.select(*columns) if columns else df


def semi_filter(big: DataFrame, small: DataFrame, on: list[str]) -> DataFrame:
    """big's rows that have a partner."""
    return big.join(small.select(*on).distinct(), on, "left_semi")


def bloom_filter(big: DataFrame, small: DataFrame, on: list[str], bits: int = 1 << 24) -> DataFrame:
    """big's rows that may have a partner: small's keys are marked in a bit map of fixed size, which is broadcast whatever small's size.
    Some rows without a partner pass, none with one is lost. bits: a multiple of 32,768, some ten times the keys for one in ten to pass."""
    spot = F.pmod(F.xxhash64(*on), F.lit(bits))
    marks = small.select(spot.alias("h")).groupBy(F.expr("bitmap_bucket_number(h)").alias("__b")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(h))").alias("__map"))
    at = big.withColumn("__h", spot).withColumn("__b", F.expr("bitmap_bucket_number(__h)")).withColumn("__p", F.expr("bitmap_bit_position(__h)"))
    met = at.join(F.broadcast(marks), "__b")  # bits / 32,768 rows of 4 KB at most
    byte = F.conv(F.hex(F.substring("__map", F.floor(F.col("__p") / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    return met.filter(F.getbit(byte, F.pmod("__p", F.lit(8)).cast("int")) == 1).select(*big.columns)


def sample(df: DataFrame, fraction: float, seed: int = 1) -> DataFrame:
    """For estimates of skew only."""
    return df.sample(fraction=fraction, seed=seed)


_WIDTH = {"tinyint": 1, "smallint": 2, "int": 4, "bigint": 8, "float": 4, "double": 8, "boolean": 1, "date": 4, "timestamp": 8, "timestamp_ntz": 8}


def row_bytes(df: DataFrame) -> Column:
    """Bytes of a row: fixed widths and the lengths of what varies."""
    total = F.lit(0).cast("long")
    for name, kind in df.dtypes:
        col = F.col(f"`{name}`")
        if kind in _WIDTH:
            total = total + _WIDTH[kind]
        elif kind in ("string", "binary"):
            total = total + F.coalesce(F.octet_length(col), F.lit(0))
        elif kind.startswith("array<"):
            total = total + F.greatest(F.size(col), F.lit(0)) * _WIDTH.get(kind[6:-1], 8)
        elif kind.startswith("decimal"):
            total = total + 16
        else:
            total = total + F.coalesce(F.octet_length(F.to_json(F.struct(col))), F.lit(0))
    return total


def common_type(left: DataFrame, right: DataFrame, on: list[str]) -> tuple[DataFrame, DataFrame]:
    """Both sides with keys of one type, so that equal keys hash alike."""
    order = ["tinyint", "smallint", "int", "bigint", "float", "double"]
    lt, rt = dict(left.dtypes), dict(right.dtypes)
    for k in on:
        if lt[k] == rt[k]:
            continue
        if lt[k] in order and rt[k] in order:
            kind = max(lt[k], rt[k], key=order.index)
            kind = "double" if "float" in (lt[k], rt[k]) else kind
        elif lt[k].startswith("decimal") or rt[k].startswith("decimal"):
            kind = "decimal(38,10)"
        else:
            kind = "string"
        left, right = left.withColumn(k, F.col(k).cast(kind)), right.withColumn(k, F.col(k).cast(kind))
    return left, right

"""Mixing sources to target weights by systematic sampling, native expressions only.

Every document of a source expects the same number of copies, target / source size. Within a source the
documents are ordered by size (in classes that grow with its square root), then by a hash; the expected
copies are summed along that order from one offset, and a document is emitted once for each whole number
passed. As neighbours have near sizes, the words taken follow the target closely.

The running sum is a rank times a constant, so ranks are made in three steps: numbers within (source, size
class, hash bucket), the counts of the buckets before in the class, and the counts of the classes before in the source. No window holds a
whole source or its buckets, and a group of equal copies is dealt over all hash buckets (rows without an id by their text).
A window over sources, a row each, gives weights and targets.

Defined results: null and empty texts have size 0; a source whose documents are all empty has target 0 and
takes each once; null is a source of its own, last; equal rows are emitted independently and any of them
may take a copy; an empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import ident, packed, stored, words


@dataclass(frozen=True)
class Mix:
    """weights: of the sources in code point order, repeating, null last. most: largest multiple of a source's size.
    buckets: hash buckets of each (source, size class). seed: of offsets and order."""

    weights: tuple[int, ...] = (5, 2, 1)
    most: int = 3
    buckets: int = 256
    seed: str = "mix"


def _unit(text: Column) -> Column:
    """A number from 0 to 2**32 - 1 that any SQL engine can repeat."""
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def targets(sizes: DataFrame, mix: Mix) -> DataFrame:
    """sizes (source, source_size), a row per source, with target: min(most * size, level * weight), where the level uses up all sizes.

    Sources that stop at their cap are those with the smallest cap by weight, so one running sum finds the level."""
    everything = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))
    weight = F.get(F.array(*[F.lit(float(w)) for w in mix.weights]), F.pmod(rank - 1, F.lit(len(mix.weights))))
    df = sizes.withColumn("weight", weight).withColumn("cap", F.col("source_size") * float(mix.most))
    df = df.withColumn("ratio", F.col("cap") / F.col("weight"))
    upto = Window.orderBy("ratio", F.col("source").asc_nulls_last())
    before = upto.rowsBetween(Window.unboundedPreceding, -1)
    left = F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))
    heavy = F.sum("weight").over(upto.rowsBetween(Window.currentRow, Window.unboundedFollowing))
    df = df.withColumn("level", left / heavy).withColumn("free", F.col("ratio") >= F.col("level"))
    level = F.min(F.when(F.col("free"), F.struct("ratio", "level"))).over(everything)["level"]
    return df.withColumn("target", F.least(F.col("cap"), level * F.col("weight"))).select("source", "source_size", "target")


def mix_copies(docs: DataFrame, mix: Mix = Mix()) -> DataFrame:
    """`row` (all columns of docs) beside doc_id, source, size, source_size, target and copies, 0 to `most`; copies = 0 is kept too."""
    key = F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("null/"), F.coalesce("text", F.lit(""))))
    df = packed(docs, doc_id=F.col("doc_id"), source=F.col("source"), size=F.size(words(F.col("text"))).cast("long"), hash=_unit(F.concat(F.lit(mix.seed + "/"), key)))
    # a null source and any text get different keys, so that plain equality serves the joins
    df = df.withColumns({"skey": F.coalesce(F.concat(F.lit("s"), "source"), F.lit("")), "class": F.floor(4 * F.sqrt(F.col("size").cast("double"))).cast("long"), "bucket": F.pmod("hash", F.lit(mix.buckets))})
    place = ["skey", "class", "bucket"]
    # stored, as it is read three times: a row a source, class and bucket
    counts = stored(df.groupBy(*place).agg(F.count("*").alias("n"), F.sum("size").alias("words"), F.first("source").alias("source")), "mix-counts")
    by_source = counts.groupBy("skey").agg(F.sum("words").alias("source_size"), F.first("source").alias("source"))
    goal = targets(by_source, mix).withColumn("skey", F.coalesce(F.concat(F.lit("s"), "source"), F.lit(""))).drop("source")
    upto = lambda by, along: F.coalesce(F.sum("n").over(Window.partitionBy(*by).orderBy(along).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    classes = counts.groupBy("skey", "class").agg(F.sum("n").alias("n")).select("skey", "class", upto(["skey"], "class").alias("in_source"))
    offsets = counts.select(*place, upto(["skey", "class"], "bucket").alias("in_class")).join(classes, ["skey", "class"])
    offsets = offsets.select(*place, (F.col("in_class") + F.col("in_source")).alias("before")).join(goal, "skey")
    order = Window.partitionBy(*place).orderBy("size", "hash", "doc_id")
    ranked = df.withColumn("i", F.row_number().over(order).cast("long")).join(offsets, place)
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(1.0))
    start = _unit(F.concat(F.lit(mix.seed + "@"), "skey")) / F.lit(4294967296.0)
    ranked = ranked.withColumns({"rate": rate, "start": start, "rank": F.col("before") + F.col("i")})
    passed = lambda r: F.floor(r.cast("double") * F.col("rate") + F.col("start"))
    copies = (passed(F.col("rank")) - passed(F.col("rank") - 1)).cast("long")
    return ranked.select("row", "doc_id", "source", "size", "source_size", "target", copies.alias("copies"))


def mixed(docs: DataFrame, mix: Mix = Mix()) -> DataFrame:
    """The mix itself: docs' columns, each document as often as the mix takes it (never more than `most` times)."""
    df = mix_copies(docs, mix).filter(F.col("copies") > 0)
    return df.select("row", F.explode(F.sequence(F.lit(1), F.col("copies")))).select(*[F.col("row." + ident(c)) for c in docs.columns])

"""Joins on rows that lie at their nodes, and joins beside equality."""

from __future__ import annotations

import math
import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import hashing
from ..sources import relations
from .place import NODE
from .shared import made, work_dir

SEMI = {"semi": "left_semi", "leftsemi": "left_semi", "anti": "left_anti", "leftanti": "left_anti"}


def local(left: DataFrame, right: DataFrame, on: list[str], how: str = "inner", hint: str | None = "shuffle_hash", nullsafe: bool = False, extra: Column | None = None) -> DataFrame:
    """Joins two placed sides on (place, keys) without a further exchange. Key columns come once, as with join(on=...); the place stays
    as a column, for groupings that follow (then_group).

    extra: a residual condition over columns of both sides (their names must differ). Semi and anti joins are written as an outer join
    with the other side's distinct keys, as the optimizer would push them below the placement."""
    how = SEMI.get(how, how)
    if how in ("left_semi", "left_anti"):
        if extra is not None:
            raise ValueError("a residual condition needs an inner join")
        keys = right.dropDuplicates([NODE, *on]).select(NODE, *on, F.lit(True).alias("__hit"))
        joined = local_equi(left, keys, on, "left", hint, nullsafe)
        hit = F.coalesce("__hit", F.lit(False))
        return joined.filter(hit if how == "left_semi" else ~hit).select(*left.columns)
    joined = local_equi(left, right, on, how, hint, nullsafe)
    if extra is not None:
        if how != "inner":
            raise ValueError("a residual condition needs an inner join")
        joined = joined.filter(extra)
    return joined


def local_equi(left: DataFrame, right: DataFrame, on: list[str], how: str, hint: str | None, nullsafe: bool) -> DataFrame:
    right = right.hint(hint) if hint else right
    if not nullsafe:
        return left.join(right, [NODE, *on], how)
    renamed = right.withColumnsRenamed({NODE: "__rn", **{k: f"__r_{k}" for k in on}})
    met = F.col(NODE) == F.col("__rn")
    for k in on:
        met = met & left[k].eqNullSafe(renamed[f"__r_{k}"])
    joined = left.join(renamed, met, how)
    if how in ("right", "full", "right_outer", "full_outer"):
        side = F.col("__rn").isNotNull()
        joined = joined.withColumns({k: F.when(F.col(NODE).isNull() & side, F.col(f"__r_{k}")).otherwise(F.col(k)) for k in on})
    return joined.drop("__rn", *[f"__r_{k}" for k in on])


#: Bytes of a broadcast at most: the driver holds its rows about three times over while it makes the table. ROW: what the table adds to a row.
BROADCAST, ROW = 64 << 20, 48
WHOLE = {"tinyint", "smallint", "int", "bigint"}


def broadcast(left: DataFrame, right: DataFrame, on: list[str], how: str = "inner", most: float = BROADCAST) -> DataFrame:
    """The join that sends right to every task. Where right is over `most`, it is sent in passes: both sides are cut by a hash of the keys
    and stored, a pass sends one cut of right to the tasks that read left's cut, and its rows are stored before the next pass begins, so the
    driver holds a cut at a time. A cut that one key keeps over `most` is sent in several pieces.

    Spark builds no broadcast of right for right and full joins, and plans those otherwise. Keys whose types differ beyond whole numbers are
    compared by Spark's casts, which no hash follows: their side is sent at once."""
    how = SEMI.get(how, how)
    plain = left.join(right.hint("broadcast"), on, how)
    lt, rt = dict(left.dtypes), dict(right.dtypes)
    if how not in ("inner", "left", "leftouter", "left_outer", "left_semi", "left_anti") or any(lt[k] != rt[k] and not {lt[k], rt[k]} <= WHOLE for k in on):
        return plain
    exists = how in ("left_semi", "left_anti")
    sent = right.select(*on).distinct() if exists else right
    total = sent.agg(F.coalesce(F.sum(relations.row_bytes(sent) + ROW), F.lit(0))).first()[0]
    if total <= most:
        return left.join(sent.hint("broadcast"), on, how)
    spark, cuts = left.sparkSession, math.ceil(total / (0.8 * most))
    folder = made(f"{work_dir(spark)}/passes-{uuid.uuid4().hex}")

    def tagged(df: DataFrame, letter: str) -> DataFrame:
        """Columns by position, as names may clash, and the cut."""
        keys = [hashing.normal_key(df, k) for k in on]
        keys = [k.cast("bigint") if lt[n] != rt[n] else k for k, n in zip(keys, on)]
        rest = [c for c in df.columns if c not in on]
        named = [F.col(f"`{c}`").alias(f"__k{i}") for i, c in enumerate(on)] + [F.col(f"`{c}`").alias(f"__{letter}{i}") for i, c in enumerate(rest)]
        return df.select(*named, hashing.bucket_of(keys, cuts).alias("__cut"))

    def put(df: DataFrame, name: str) -> tuple[DataFrame, set[tuple[int, int]]]:
        """Stored by cut and piece; a cut is written by at most eight tasks, so that files grow with the cuts alone."""
        at = f"{folder}/{name}"
        dealt = df.withColumn("__deal", F.pmod(F.monotonically_increasing_id(), F.lit(8)))
        dealt.repartition("__cut", "__piece", "__deal").drop("__deal").write.partitionBy("__cut", "__piece").parquet(at)
        read = spark.read.schema(df.schema).parquet(at)
        return read, {(r[0], r[1]) for r in read.select("__cut", "__piece").distinct().collect()}

    r = tagged(sent, "r")
    sizes = {x["__cut"]: x["n"] for x in r.groupBy("__cut").agg(F.sum(relations.row_bytes(r) + ROW).alias("n")).collect()}
    over = [(c, math.ceil(n / most)) for c, n in sizes.items() if n > most and not exists]
    pieces = F.lit(1)
    if over:
        r = r.join(F.broadcast(spark.createDataFrame(over, "__cut int, __pieces int")), "__cut", "left")
        pieces = F.coalesce("__pieces", F.lit(1))
    right_cuts, there = put(r.withColumn("__piece", F.pmod(F.monotonically_increasing_id(), pieces).cast("int")).drop("__pieces"), "right")
    left_cuts, _ = put(tagged(left, "l").withColumn("__piece", F.lit(0)), "left")
    keys, out, schema = [f"__k{i}" for i in range(len(on))], f"{folder}/joined", None
    for cut in range(cuts):
        mine = left_cuts.filter(F.col("__cut") == cut).drop("__cut", "__piece")
        parts = sorted(p for c, p in there if c == cut)
        passes = []
        for p in parts or [0]:
            part = right_cuts.filter((F.col("__cut") == cut) & (F.col("__piece") == p)).drop("__cut", "__piece")
            passes.append(mine.join(part.hint("broadcast"), keys, "inner" if len(parts) > 1 else how))
        if len(parts) > 1 and how != "inner":
            alone = mine.join(right_cuts.filter(F.col("__cut") == cut).select(*keys).distinct().hint("broadcast"), keys, "left_anti")
            passes.append(alone.select(*[F.col(f.name) if f.name in alone.columns else F.lit(None).cast(f.dataType).alias(f.name) for f in passes[0].schema]))
        for joined in passes:
            schema = joined.schema
            joined.write.mode("append").parquet(out)
    return spark.read.schema(schema).parquet(out).toDF(*plain.columns)


def then_group(placed: DataFrame, on: list[str], keys: list[str], aggs: list[Column]) -> DataFrame:
    """Aggregates that follow an inner join whose place is still a column (Run.placed): where the keys of the grouping hold the keys of
    the join, all rows of a group lie at one place and no exchange is added."""
    if NODE in placed.columns and set(on) <= set(keys):
        return placed.groupBy(NODE, *keys).agg(*aggs).drop(NODE)
    return placed.groupBy(*keys).agg(*aggs)


def pass_through(left: DataFrame, right: DataFrame, condition: Column, how: str = "inner") -> DataFrame:
    """Theta joins: the methods need equality, so Spark plans these (a nested loop; for small sides)."""
    return left.join(right, condition, how)


def range_join(left: DataFrame, right: DataFrame, point: str, low: str, high: str, width: float) -> DataFrame:
    """left's points within right's [low, high): both are cut into cells of a width, so that equality finds the candidates.

    An interval is sent to each cell it touches, a point to its own, so every pair is met once."""
    p = left.withColumn("__cell", F.floor(F.col(point) / width))
    r = right.filter(F.col(low) < F.col(high)).withColumn("__cell", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return p.join(r, "__cell").filter((F.col(point) >= F.col(low)) & (F.col(point) < F.col(high))).drop("__cell")


def interval_join(left: DataFrame, right: DataFrame, on: list[str], left_time: str, right_time: str, within_seconds: int) -> DataFrame:
    """Equal keys, and right's time from left's up to so many seconds later. Names but the keys must differ."""
    later = F.col(right_time).cast("timestamp_ntz") - F.expr(f"make_dt_interval(0, 0, 0, {within_seconds})")
    return left.join(right, on).filter((F.col(right_time) >= F.col(left_time)) & (later <= F.col(left_time)))


def asof_join(left: DataFrame, right: DataFrame, on: list[str], left_time: str, right_time: str, values: list[str], cut: Callable[[Column], Column] | None = None) -> DataFrame:
    """Each left row with the values of the last right row of its key at or before its time.

    One union, sorted by time within the key: no pairs are made. cut: of a time, the number of its interval (never falling as time rises);
    a hot key's rows are then dealt by interval, and what an interval starts with comes from the intervals' last right rows."""
    keys = [F.col(k) for k in on]
    a = left.select(F.struct(*left.columns).alias("__l"), *keys, F.col(left_time).alias("__t"), F.lit(None).alias("__r"), F.lit(1).alias("__side"))
    r = F.struct(F.lit(True).alias("__any"), *[F.col(v) for v in values])
    b = right.select(F.lit(None).alias("__l"), *keys, F.col(right_time).alias("__t"), r.alias("__r"), F.lit(0).alias("__side"))
    by = F.lit(0) if cut is None else cut(F.col("__t"))
    both = a.unionByName(b).withColumn("__cut", by)
    order = Window.partitionBy(*on, "__cut").orderBy("__t", "__side", F.col("__r").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    met = both.withColumn("__m", F.last("__r", ignorenulls=True).over(order)).filter("__side = 1")
    if cut is not None:
        last = both.groupBy(*on, "__cut").agg(F.max(F.when(F.col("__side") == 0, F.struct("__t", "__r"))).alias("__last"))
        before = Window.partitionBy(*on).orderBy("__cut").rowsBetween(Window.unboundedPreceding, -1)
        carried = last.select(*on, "__cut", F.last("__last", ignorenulls=True).over(before)["__r"].alias("__carried")).filter("__carried is not null")
        met = met.join(carried, [*on, "__cut"], "left").withColumn("__m", F.coalesce("__m", "__carried"))
    return met.select("__l.*", *[F.col(f"__m.{v}").alias(v) for v in values])

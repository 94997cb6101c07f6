"""Every method gives what a plain join gives, in place, for all join types and awkward keys."""

from __future__ import annotations

import re
from collections import Counter
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from ballast import sqlapi
from ballast.config import Params
from ballast.functions import fragments, spread
from ballast.operators import assign, directory, joins, place, placement
from ballast.plans import baselines, measures, methods, workloads
from ballast.plans.methods import Sides, Tagged

P = Params(nodes=4, buckets=32)
METHODS = {
    "static": baselines.static_buckets,
    "plain": baselines.plain,
    "interleave": methods.interleave,
    "relocate": lambda s, p: methods.relocate(s, p, "hot", 0.8, gate=None),
    "local_first": methods.local_first,
    "auto": methods.auto,
    "two_step": lambda s, p: methods.relocate(s, p, "hot", 0.9, gate=None, faithful=True),
    "interleave_faithful": lambda s, p: methods.interleave(s, p, faithful=True),
    "overflow": lambda s, p: baselines.overflow(s, replace(p, memory=1000))[0],
    "split_hot": lambda s, p: methods.split_hot(s, p, 0.1),
    "feedback": lambda s, p: baselines.feedback_spread(s, p)[0],
    "both_caps": lambda s, p: methods.local_first(s, replace(p, weight_mode="both_caps")),
    "units": lambda s, p: methods.local_first(s, replace(p, memory=1500)),
}


def rows(df):
    return Counter(tuple(r) for r in df.select(*sorted(df.columns)).collect())


@pytest.fixture(scope="module")
def pair(spark):
    left = spark.createDataFrame([(k % 7 if k % 5 else None, k) for k in range(60)] + [(3, 100)] * 3, "k long, a long")
    right = spark.createDataFrame([(k % 11 if k % 4 else None, k) for k in range(40)], "k int, b long")
    return left, right


@pytest.mark.parametrize("how", ["inner", "left", "right", "full", "left_semi", "left_anti"])
@pytest.mark.parametrize("name", sorted(METHODS))
def test_types(pair, how, name):
    left, right = pair
    got = METHODS[name](Sides(left, right, ["k"], how), P).result
    assert rows(got) == rows(left.join(right, "k", how))


def test_nullsafe_and_residual(pair):
    left, right = pair
    got = methods.local_first(Sides(left, right, ["k"], nullsafe=True), P).result
    r = right.withColumnRenamed("k", "rk")
    assert rows(got) == rows(left.join(r, left["k"].eqNullSafe(F.col("rk"))).drop("rk"))
    got = methods.local_first(Sides(left, right, ["k"], extra=F.col("a") < F.col("b")), P).result
    assert rows(got) == rows(left.join(right, "k").filter("a < b"))


def test_awkward_keys(spark):
    values = [0.0, -0.0, float("nan"), 1.5, None]
    left = spark.createDataFrame([(v, i) for i, v in enumerate(values * 3)], "k double, a int")
    right = spark.createDataFrame([(v, i) for i, v in enumerate(values)], "k double, b int")
    key = F.format_number("k", 3)
    got = methods.local_first(Sides(left, right, ["k"]), P).result.withColumn("k", key)
    assert rows(got) == rows(left.join(right, "k").withColumn("k", key))
    text = spark.createDataFrame([("ü" * (i % 3), "x", i) for i in range(9)], "k string, j string, a int")
    assert rows(methods.local_first(Sides(text, text.withColumnRenamed("a", "b"), ["k", "j"]), P).result) == rows(text.join(text.withColumnRenamed("a", "b"), ["k", "j"]))


def test_empty_one_key_and_few_buckets(pair, spark):
    left, right = pair
    none = right.filter("false")
    assert methods.local_first(Sides(left, none, ["k"]), P).result.count() == 0
    assert rows(methods.relocate(Sides(left, none, ["k"], "left"), P).result) == rows(left.join(none, "k", "left"))
    one = left.withColumn("k", F.lit(1).cast("long"))
    for p in (P, replace(P, nodes=1), replace(P, buckets=2), replace(P, weight="bytes", weight_mode="both_caps", hint="merge")):
        assert rows(methods.local_first(Sides(one, right, ["k"]), p).result) == rows(one.join(right, "k"))
    run = methods.split_hot(Sides(one, right, ["k"]), P)
    assert rows(run.result) == rows(one.join(right, "k"))
    assert max(loads_of(run.plan)) < len(one.collect()) * 0.6  # the hot key is no longer in one place


def loads_of(plan):
    out = Counter()
    for r in plan.subs.collect():
        out[plan.dest[r["bucket"]]] += r["rows"]
    return list(out.values())


def test_two_step_relocation(pair):
    left, right = pair
    got = methods.relocate(Sides(left, right, ["k"]), P, "hot", 0.9, gate=None, faithful=True)
    assert got.plan.excess and rows(got.result) == rows(left.join(right, "k"))


def test_gate(pair):
    left, right = pair
    assert methods.relocate(Sides(left, right, ["k"]), P, sigma_min=1.1).plan.gated
    assert not methods.relocate(Sides(left, right, ["k"]), P, "hot", 0.9, sigma_min=0.2).plan.gated


def test_balance_improves(spark, sf):
    s = workloads.canon(spark, sf)
    p = Params(nodes=8, buckets=256)
    before = max(loads_of(baselines.static_buckets(s, p, "hot", 0.8).plan))
    peaks = {n: max(loads_of(f.plan)) for n, f in (("relocate", methods.relocate(s, p, "hot", 0.8, gate=None)), ("local_first", methods.local_first(s, p)), ("interleave", methods.interleave(s, p, sizes="exact")))}
    mean = (1500 + 6000) / 8
    assert all(x < before / 2 and x < 1.2 * mean for x in peaks.values())


def exchanges(df):
    plan = df._jdf.queryExecution().executedPlan().toString()
    return re.findall(r"Exchange (\w+)", plan)


@pytest.mark.parametrize("how", ["inner", "left_semi", "left_anti", "full"])
def test_plan_keeps_placement(spark, sf, how):
    got = methods.local_first(workloads.canon(spark, sf, how, nodes=4), P).result
    moves = [x for x in exchanges(got) if not x.startswith("Single")]
    assert moves.count("shufflepartitionidpassthrough") == 2 and "hashpartitioning" not in moves
    text = got._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in text and "Arrow" not in text


def test_units_are_partitions(spark, sf):
    """Places by units of memory: more partitions than nodes, none over memory but for single buckets, and one bucket's rows in one of them."""
    p = replace(P, buckets=64, memory=60_000)
    run = methods.local_first(workloads.canon(spark, sf, nodes=4), p)
    units = set(run.plan.units.values())
    assert len(units) > 4 * p.nodes and run.placed.rdd.getNumPartitions() == len(units)
    load = Counter()
    for b, u in run.plan.units.items():
        load[u] += run.plan.sizes[b] * p.tuple_bytes
    alone = Counter(run.plan.units.values())
    assert all(x <= p.memory or alone[u] == 1 for u, x in load.items())
    places = run.placed.select("k", place.NODE).distinct().groupBy("k").count().filter("count > 1")
    assert places.count() == 0 and run.result.count() == 6000


def test_driver_sees_buckets_not_cells(spark, sf, monkeypatch):
    """What is collected is bounded by buckets times holders, whatever the nodes."""
    from pyspark.sql.classic.dataframe import DataFrame

    seen, real = [], DataFrame.collect
    monkeypatch.setattr(DataFrame, "collect", lambda df: (seen.append(out := real(df)), out)[1])
    p = Params(nodes=200, buckets=32, holders=4)
    for method in (methods.local_first, methods.interleave, methods.relocate, baselines.static_buckets):
        method(workloads.canon(spark, sf, nodes=200), p)
    assert seen and max(map(len, seen)) <= p.buckets * p.holders


def test_split_hot_keys_of_either_side(spark):
    """Keys hot on the left, on the right and on both, with unmatched rows on each side."""
    left = spark.createDataFrame([("a", i) for i in range(60)] + [("b", 100 + i) for i in range(2)] + [("c", 200 + i) for i in range(50)] + [("x", 300), (None, 301)], "k string, a int")
    right = spark.createDataFrame([("a", 1), ("a", 2)] + [("b", 100 + i) for i in range(40)] + [("c", 300 + i) for i in range(30)] + [("y", 400), (None, 401)], "k string, b int")
    for how in ("inner", "left", "right", "full", "left_semi", "left_anti"):
        got = methods.split_hot(Sides(left, right, ["k"], how), P, 0.2)
        assert rows(got.result) == rows(left.join(right, "k", how)), how


def test_key_types_of_the_second_hash(spark):
    left = spark.createDataFrame([(float(k % 10) * (-1 if k == 0 else 1), k) for k in range(40)], "k double, a int")
    right = spark.createDataFrame([(k, k) for k in range(10)], "k int, b int")
    run, spilled = baselines.overflow(Sides(left, right, ["k"]), replace(P, memory=500))
    assert rows(run.result) == rows(left.join(right, "k")) and spilled.filter("passes > 1").count()


def test_sampled_gate_and_replay(spark, sf, tmp_path):
    s = workloads.canon(spark, sf)
    run = methods.relocate(s, P, sample=0.2)
    assert run.plan.gated and run.result.count() == 6000
    first = methods.local_first(s, P)
    placement.save(first.plan.placement(), str(tmp_path / "placement"))
    again = methods.replay(s, P, placement.stored(spark, str(tmp_path / "placement")))
    assert again.plan.dest == first.plan.dest and again.result.count() == 6000


def test_group_after_join_stays_in_place(spark, sf):
    run = methods.local_first(workloads.canon(spark, sf, nodes=4), P)
    grouped = joins.then_group(run.placed, ["k"], ["k"], [F.count("*").alias("n")])
    moves = exchanges(grouped)
    assert moves.count("shufflepartitionidpassthrough") == 2 and "hashpartitioning" not in moves
    assert grouped.agg(F.sum("n")).first()[0] == 6000


def test_retention_by_relation():
    """What a node keeps stays within the mean of each relation; a bucket that only one relation fills may go."""
    sides = {0: (8.0, 0.0), 1: (0.0, 8.0), 2: (4.0, 0.0), 3: (0.0, 0.0)}
    sizes = {b: sum(v) for b, v in sides.items()}
    kept, excess = assign.retain(sizes, dict.fromkeys(sizes, 0), 2, by_side=sides)
    assert excess == {0, 1} and kept == {2, 3}
    dest, _ = assign.prefer_local(sizes, {b: {0: s, 1: 0.0} for b, s in sizes.items()}, 2, by_side=sides)
    assert set(dest) == set(sizes)


def test_feedback_spread_is_even_in_bytes(spark, sf):
    df = workloads.tagged(spark, sf).right.withColumn("w", (F.col("k") % 90 + 10)).coalesce(1)
    sizes = spread.to_smallest(df, 4, "w").groupBy("bucket", "spread").agg(F.sum("w").alias("w")).groupBy("bucket").agg((F.max("w") - F.min("w")).alias("gap"))
    assert sizes.agg(F.max("gap")).first()[0] <= 99


def test_shares_follow_from_counts(spark, sf):
    t = workloads.tagged(spark, sf)
    for start in ("zero", "sender", "global"):
        dealt = spread.global_cyclic(t.right, 8, ["k", "l_linenumber"]) if start == "global" else spread.cyclic(t.right, 8, ["k", "l_linenumber"], start)
        want = directory.subbuckets(dealt.drop("src").withColumnRenamed("spread", "src"), "r").select("bucket", "src", "rows")
        got = spread.shares(t.subs.filter("side = 'r'"), 8, start).select("bucket", "src", "rows")
        assert rows(got) == rows(want)


def test_asof_by_intervals(spark):
    left = spark.createDataFrame([(k % 3, t) for k, t in enumerate(range(0, 300, 7))], "k int, t int")
    right = spark.createDataFrame([(k % 3, u, u * 10) for k, u in enumerate(range(5, 300, 13))], "k int, u int, v int")
    want = joins.asof_join(left, right, ["k"], "t", "u", ["v"])
    assert rows(joins.asof_join(left, right, ["k"], "t", "u", ["v"], lambda t: F.floor(t / 20))) == rows(want)


def test_model_gate_uses_the_join(spark, sf):
    """The cost model sees this join's nodes, memory and rows, and moves where that pays."""
    s = workloads.canon(spark, sf, nodes=8)
    p = Params(nodes=8, buckets=256, memory=1e5)
    m = Tagged(s, p).machine()
    assert (m.nodes, m.rows, m.tuple_bytes, m.memory) == (8, 3750, 200, 1e5)
    assert not methods.relocate(s, p, "hot", 0.9, gate="model").plan.gated
    # where every node's load fits memory at once, the model has nothing to gain
    assert methods.relocate(s, replace(p, memory=1e7), "mod", gate="model").plan.gated


def test_sizes_come_from_the_keys_alone(spark, sf):
    from ballast.sources import relations

    left, right = relations.load(spark, sf, "orders").withColumnRenamed("o_orderkey", "k"), relations.load(spark, sf, "lineitem").withColumnRenamed("l_orderkey", "k")
    text = Tagged(Sides(left, right, ["k"]), P).subs._jdf.queryExecution().executedPlan().toString()
    assert re.findall(r"ReadSchema: struct<([^>]*)>", text) == ["o_orderkey:bigint", "l_orderkey:bigint"]


def test_spread(spark):
    # three senders hold 5, 4 and 2 rows of one bucket
    df = spark.createDataFrame([(s, 0, i) for s, n in enumerate((5, 4, 2)) for i in range(n)], "src int, bucket int, i int")
    sizes = lambda d: sorted(Counter(r["spread"] for r in d.collect()).items())
    assert sizes(spread.cyclic(df, 3, ["i"])) == [(0, 5), (1, 4), (2, 2)]
    assert sizes(spread.cyclic(df, 3, ["i"], "sender")) == [(0, 4), (1, 4), (2, 3)]
    assert sizes(spread.global_cyclic(df, 3, ["i"])) == [(0, 4), (1, 4), (2, 3)]
    assert sizes(spread.cyclic(df.coalesce(1), 3, ["i"], mode="counter")) == [(0, 5), (1, 4), (2, 2)]


def test_measures(spark):
    loads = spark.createDataFrame([(0, 8, 8), (1, 4, 4), (2, 4, 4)], "node int, rows long, bytes long")
    b = measures.balance(loads).first()
    assert (b["sigma"], b["hot_share"], b["ratio"]) == (0.5, 0.5, 1.5)
    assert [r["memory_loads"] for r in measures.memory_loads(loads, 3).orderBy("node").collect()] == [3, 2, 2]
    s = loads.agg(sqlapi.load_summary(F.col("rows")).alias("s")).first()["s"]
    assert s["sigma"] == 0.5 and s["hot"] == 8


def test_local_first_moves_least(spark, sf):
    t = Tagged(workloads.canon(spark, sf, nodes=4), P)
    run = methods.local_first(workloads.canon(spark, sf, nodes=4), P)
    flows = measures.flows(t.subs, run.plan.placement())
    total = flows.agg(F.sum("rows")).first()[0]
    assert total == 7500 and measures.crossing(flows).first()["rows"] <= total


def test_other_joins(spark):
    left = spark.createDataFrame([(1, 10, "a"), (1, 20, "b"), (2, 5, "c")], "k int, t int, x string")
    right = spark.createDataFrame([(1, 9, 100), (1, 15, 200), (2, 6, 300)], "k int, u int, v int")
    got = {(r["x"], r["v"]) for r in joins.asof_join(left, right, ["k"], "t", "u", ["v"]).collect()}
    assert got == {("a", 100), ("b", 200), ("c", None)}
    r = spark.createDataFrame([(0.0, 10.0), (9.0, 30.0)], "low double, high double")
    pts = spark.createDataFrame([(9.5,), (10.0,), (31.0,)], "p double")
    assert rows(joins.range_join(pts, r, "p", "low", "high", 5.0)) == rows(pts.join(r, (F.col("p") >= F.col("low")) & (F.col("p") < F.col("high"))))


def test_sql_surface(spark):
    sqlapi.register(spark)
    spark.createDataFrame([(b, s) for b, s in enumerate([7, 5, 4, 3, 3, 2])], "bucket int, weight bigint").createOrReplaceTempView("t_directory")
    got = spark.sql("SELECT bucket, node FROM assign_buckets(TABLE(t_directory) WITH SINGLE PARTITION ORDER BY (weight DESC, bucket), 3)").collect()
    assert dict(map(tuple, got)) == {0: 0, 1: 1, 2: 2, 3: 2, 4: 1, 5: 0}
    assert spark.sql("SELECT skew_degree(8.0D, 4.0D) AS s, interleave_node(9, 4) AS n").first() == (0.5, 1)
    assert spark.sql("SELECT count(*) AS n FROM shift_rounds(4)").first()["n"] == 16


def test_overflow_and_estimates(spark, sf):
    run, spilled = baselines.overflow(workloads.canon(spark, sf), replace(P, memory=2e5))
    assert run.result.count() == 6000 and spilled.agg(F.max("passes")).first()[0] >= 2
    t = workloads.tagged(spark, sf)
    even = fragments.even(F.col("k"), 8)
    assert t.left.select(even.alias("n")).distinct().count() == 8
    assert placement.static_map(spark, 64, 8, "range").groupBy("dest").count().filter("count <> 8").count() == 0
    assert directory.hot_keys(t.right, ["bucket"], 0.5).count() == 0


@pytest.mark.parametrize("how", ["inner", "left", "semi", "anti", "right", "full"])
def test_broadcast_in_passes(spark, how, monkeypatch):
    """A right side over the bound is sent a cut at a time, a hot key's rows in pieces; names that both sides have, null keys and -0.0 included."""
    left = spark.range(60).selectExpr("cast(if(id % 7 = 0, null, id % 11) as int) as k", "if(id % 2 = 0, -0.0D, 0.0D) as z", "id as v")
    right = spark.range(400).selectExpr("if(id % 9 = 0, null, if(id < 300, 3, id % 23)) as k", "if(id % 3 = 0, -0.0D, 0.0D) as z", "concat('r', id) as v")
    sent = []
    hint = type(right).hint
    monkeypatch.setattr(type(right), "hint", lambda self, name, *a: (sent.append(self), hint(self, name, *a))[1])
    got = joins.broadcast(left, right, ["k", "z"], how, most=6000)
    want = left.join(right, ["k", "z"], {"semi": "left_semi", "anti": "left_anti"}.get(how, how))
    assert got.columns == want.columns and [f.dataType for f in got.schema] == [f.dataType for f in want.schema]
    assert Counter(map(tuple, got.collect())) == Counter(map(tuple, want.collect()))
    monkeypatch.undo()
    if how in ("inner", "left"):
        most = [f.selectExpr("count(*)").first()[0] for f in sent[1:]]
        assert len(most) > 6 and max(most) * (8 + 8 + joins.ROW) < 12000
    assert "BroadcastHashJoin" in baselines.spark_native(Sides(left, right, ["k", "z"]), "broadcast")._jdf.queryExecution().toString()

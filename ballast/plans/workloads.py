"""The experiments on the given tables: every method, variant, baseline and measure as a query (spark, folder) -> DataFrame."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import Machine, Params
from ..functions import fragments, spread
from ..operators import assign, combine, directory, joins, place, placement
from ..sources import relations
from ..streaming import monitor
from . import advisor, baselines, costmodel, measures, methods, network
from .methods import Sides

NODES, BUCKETS = 8, 64
P = Params(nodes=NODES, buckets=128)
FIXED = Params(nodes=NODES, buckets=BUCKETS, family="mod")
CANON = ["k", "o_custkey", "o_orderpriority", "l_linenumber", "l_quantity", "l_extendedprice"]
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


def named(name: str, f) -> None:
    QUERIES[name] = f


def orders(spark, d) -> DataFrame:
    return relations.load(spark, d, "orders").select(F.col("o_orderkey").alias("k"), "o_custkey", "o_orderpriority")


def lineitem(spark, d) -> DataFrame:
    return relations.load(spark, d, "lineitem").select(F.col("l_orderkey").alias("k"), "l_linenumber", "l_quantity", "l_extendedprice")


def canon(spark, d, how: str = "inner", nodes: int = NODES, sigma0: float | None = None, **more) -> Sides:
    """orders and lineitem by order key, fragments by row identity; sigma0: share of lineitem that starts on node 0."""
    k = F.col("k")
    own = k * 7 + F.col("l_linenumber")
    src_r = fragments.even(own, nodes) if sigma0 is None else fragments.skewed(own, nodes, sigma0)
    return Sides(orders(spark, d), lineitem(spark, d), ["k"], how, fragments.even(k, nodes), src_r, **more)


def entry(spark: SparkSession, d: str) -> DataFrame:
    """Revenue by order priority over the local-first join."""
    lines = relations.load(spark, d, "lineitem").select(F.col("l_orderkey").alias("k"), (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("revenue"))
    run = methods.local_first(Sides(orders(spark, d).select("k", "o_orderpriority"), lines, ["k"]), P)
    return run.result.groupBy("o_orderpriority").agg(F.round(F.sum("revenue"), 2).alias("revenue"), F.count("*").alias("n"))


# ---- methods, variants and baselines on one join -------------------------------------------------------------------------------

JOINS = {
    "join_static": lambda s, p: baselines.static_buckets(s, p).result,
    "join_plain": lambda s, p: baselines.plain(s, p).result,
    "join_overflow": lambda s, p: baselines.overflow(s, replace(p, memory=5e5))[0].result,
    "join_global_spread": lambda s, p: baselines.global_spread(s, p).result,
    "join_feedback": lambda s, p: baselines.feedback_spread(s, p)[0].result,
    "join_native_merge": lambda s, p: baselines.spark_native(s, "merge"),
    "join_native_shuffle_hash": lambda s, p: baselines.spark_native(s, "shuffle_hash"),
    "join_native_broadcast": lambda s, p: baselines.spark_native(s, "broadcast"),
    "join_native_aqe": lambda s, p: baselines.spark_native(s, "aqe"),
    "join_interleave_ffd_greedy": lambda s, p: methods.interleave(s, p).result,
    "join_interleave_sorted_deal": lambda s, p: methods.interleave(s, p, assign_rule="sorted_deal").result,
    "join_interleave_snake": lambda s, p: methods.interleave(s, p, assign_rule="snake", combine_first=False).result,
    "join_interleave_exact_sizes": lambda s, p: methods.interleave(s, p, sizes="exact").result,
    "join_interleave_faithful": lambda s, p: methods.interleave(s, p, start="sender", faithful=True).result,
    "join_relocate_stop": lambda s, p: methods.relocate(s, p, "hot", 0.8, "largest_first_stop", gate=None).result,
    "join_relocate_skip": lambda s, p: methods.relocate(s, p, "hot", 0.8, gate=None).result,
    "join_relocate_gated": lambda s, p: methods.relocate(s, p).result,
    "join_relocate_model_gate": lambda s, p: methods.relocate(s, p, "hot", 0.8, gate="model").result,
    "join_relocate_two_step": lambda s, p: methods.relocate(s, p, "hot", 0.8, gate=None, faithful=True).result,
    "join_local_first_refuse": lambda s, p: methods.local_first(s, p).result,
    "join_local_first_accept": lambda s, p: methods.local_first(s, p, "accept_then_close").result,
    "join_local_first_topk": lambda s, p: methods.local_first(s, p, topk=2).result,
    "join_local_first_bytes": lambda s, p: methods.local_first(s, replace(p, weight="bytes", weight_mode="both_caps")).result,
    "join_local_first_build": lambda s, p: methods.local_first(s, replace(p, weight_mode="build", family="md5")).result,
    "join_merge_hint": lambda s, p: methods.local_first(s, replace(p, hint="merge")).result,
    "join_relocate_sampled_gate": lambda s, p: methods.relocate(s, p, sample=0.1).result,
    "join_auto": lambda s, p: methods.auto(s, p, static="hot", hot_sigma=0.8).result,
    "join_auto_model": lambda s, p: methods.auto(s, p, rule="model").result,
    "join_split_hot": lambda s, p: methods.split_hot(s, p, share=0.0002).result,
}
for _name, _f in JOINS.items():
    named(_name, lambda spark, d, f=_f: f(canon(spark, d), P).select(*CANON))

for _how in ("left", "right", "full"):
    named(f"join_{_how}", lambda spark, d, how=_how: methods.local_first(canon(spark, d, how), P).result.select(*CANON))
for _how in ("semi", "anti"):
    named(f"join_{_how}", lambda spark, d, how=_how: methods.local_first(canon(spark, d, how), P).result.select("k", "o_custkey", "o_orderpriority"))


@query
def join_input_split(spark, d):
    """Rows start on the node of the file split that they are read from."""
    split = fragments.input_split(NODES).alias("fragment")
    left = relations.load(spark, d, "orders").select(F.col("o_orderkey").alias("k"), "o_custkey", "o_orderpriority", split)
    right = relations.load(spark, d, "lineitem").select(F.col("l_orderkey").alias("k"), "l_linenumber", "l_quantity", "l_extendedprice", split.alias("fragment_r"))
    return methods.local_first(Sides(left, right, ["k"], src_l=F.col("fragment"), src_r=F.col("fragment_r")), P).result.select(*CANON)


@query
def join_then_group(spark, d):
    """A grouping by the join's keys that stays at the join's places."""
    run = methods.local_first(canon(spark, d), P)
    return joins.then_group(run.placed, ["k"], ["k"], [F.count("*").alias("lines"), F.round(F.sum("l_extendedprice"), 2).alias("price")])


@query
def join_replay(spark, d):
    """By the placement of an earlier run."""
    s = canon(spark, d)
    return methods.replay(s, P, methods.local_first(s, P).plan.dest).result.select(*CANON)


named("join_overflow_left", lambda spark, d: baselines.overflow(canon(spark, d, "left"), replace(P, memory=5e5))[0].result.select(*CANON))
named("join_two_step_full", lambda spark, d: methods.relocate(canon(spark, d, "full"), P, "hot", 0.8, gate=None, faithful=True).result.select(*CANON))
named("join_local_first_both_caps", lambda spark, d: methods.local_first(canon(spark, d), replace(P, weight_mode="both_caps")).result.select(*CANON))


def _by_source(spark, d, how: str, left: str, right: str) -> DataFrame:
    docs = relations.load(spark, d, "documents", ["doc_id", "source", "lang"])
    dim = docs.filter(right).groupBy("source").agg(F.count("*").alias("n_docs"))
    return methods.split_hot(Sides(docs.filter(left).select("doc_id", "source"), dim, ["source"], how), P, 0.1).result.select("source", "doc_id", "n_docs")


named("join_split_hot_full", lambda spark, d: _by_source(spark, d, "full", "true", "lang <> 'de'"))
named("join_split_hot_right", lambda spark, d: _by_source(spark, d, "right", "lang = 'de'", "true"))


@query
def join_residual(spark, d):
    return methods.local_first(canon(spark, d, extra=F.col("l_extendedprice") > F.col("o_custkey") * 30), P).result.select(*CANON)


@query
def join_composite(spark, d):
    lines = relations.load(spark, d, "lineitem", ["l_partkey", "l_suppkey", "l_orderkey", "l_linenumber"])
    pairs = relations.load(spark, d, "lineitem").groupBy("l_partkey", "l_suppkey").agg(F.count("*").alias("times"))
    return methods.local_first(Sides(lines, pairs, ["l_partkey", "l_suppkey"]), P).result


@query
def join_nullsafe(spark, d):
    left = relations.load(spark, d, "orders").select(F.expr("nullif(o_custkey, 0)").alias("k"), "o_orderkey")
    right = relations.load(spark, d, "customer").select(F.expr("nullif(c_custkey, 0)").alias("k"), "c_name")
    return methods.local_first(Sides(left, right, ["k"], nullsafe=True), P).result.select("k", "o_orderkey", "c_name")


@query
def join_selfjoin(spark, d):
    e = relations.load(spark, d, "events")
    left = e.filter("event_type = 'error'").select("user_id", F.col("event_id").alias("error_id"))
    right = e.filter("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"))
    return methods.local_first(Sides(left, right, ["user_id"]), P).result


def _chained(spark, d):
    t = lambda name: relations.load(spark, d, name)
    nation = t("nation").select(F.col("n_regionkey").alias("rk"), F.col("n_nationkey").alias("nk"), "n_name")
    customer = t("customer").select(F.col("c_nationkey").alias("nk"), F.col("c_custkey").alias("ck"))
    order = t("orders").select(F.col("o_custkey").alias("ck"), F.col("o_orderkey").alias("k"))
    steps = [(t("region").select(F.col("r_regionkey").alias("rk"), "r_name"), None), (nation, ["rk"]), (customer, ["nk"]), (order, ["ck"]), (lineitem(spark, d), ["k"])]
    return methods.chain(steps, P)


@query
def join_chain(spark, d):
    return _chained(spark, d).select("r_name", "n_name", "ck", "k", "l_linenumber", "l_extendedprice")


# ---- joins beside equality -----------------------------------------------------------------------------------------------------


def _events(spark, d, kind: str, prefix: str) -> DataFrame:
    e = relations.load(spark, d, "events").filter(F.col("event_type") == kind)
    return e.select("user_id", F.col("event_id").alias(f"{prefix}_id"), F.col("ts").alias(f"{prefix}_ts"), F.col("value").alias(f"{prefix}_value"))


@query
def asof_events(spark, d):
    right = _events(spark, d, "click", "click").groupBy("user_id", "click_ts").agg(F.max("click_id").alias("click_id"))
    return joins.asof_join(_events(spark, d, "error", "error"), right, ["user_id"], "error_ts", "click_ts", ["click_id"]).select("user_id", "error_id", "click_id")


@query
def asof_events_cut(spark, d):
    """The same, dealt by key and week."""
    right = _events(spark, d, "click", "click").groupBy("user_id", "click_ts").agg(F.max("click_id").alias("click_id"))
    week = lambda t: F.floor(F.datediff(t, F.lit("2020-01-01")) / 7)
    return joins.asof_join(_events(spark, d, "error", "error"), right, ["user_id"], "error_ts", "click_ts", ["click_id"], week).select("user_id", "error_id", "click_id")


@query
def interval_events(spark, d):
    j = joins.interval_join(_events(spark, d, "error", "error"), _events(spark, d, "click", "click"), ["user_id"], "error_ts", "click_ts", 86400)
    return j.select("user_id", "error_id", "click_id")


@query
def range_prices(spark, d):
    part = relations.load(spark, d, "part").select("p_partkey", "p_retailprice")
    bands = spark.range(40).select(F.col("id").alias("band"), (F.col("id") * 50.0).alias("low"), (F.col("id") * 50.0 + 75.0).alias("high"))
    return joins.range_join(part, bands, "p_retailprice", "low", "high", 50.0).groupBy("band").agg(F.count("*").alias("parts"))


@query
def theta_regions(spark, d):
    a = relations.load(spark, d, "region").select(F.col("r_regionkey").alias("a"))
    b = relations.load(spark, d, "region").select(F.col("r_regionkey").alias("b"))
    return joins.pass_through(a, b, F.col("a") < F.col("b"))


# ---- directories, spreading, assignment ----------------------------------------------------------------------------------------


def tagged(spark, d, p: Params = FIXED) -> methods.Tagged:
    return methods.Tagged(canon(spark, d, nodes=p.nodes), p)


@query
def bucket_directory(spark, d):
    return directory.build(tagged(spark, d).subs)


@query
def bucket_directory_md5(spark, d):
    return directory.build(tagged(spark, d, replace(FIXED, family="md5")).subs).select("bucket", "weight")


@query
def subbucket_matrix(spark, d):
    return tagged(spark, d).subs


@query
def subbucket_pivot(spark, d):
    m = measures.matrix(tagged(spark, d).subs, NODES)
    return m.select("bucket", *[F.col(str(i)).alias(f"n{i}") for i in range(NODES)])


@query
def subbucket_rollup(spark, d):
    return directory.rollup(tagged(spark, d).subs).select("side", "bucket", "src", "rows")


@query
def directory_bytes(spark, d):
    docs = relations.load(spark, d, "documents").select("doc_id", "n_chars", (F.col("doc_id") % BUCKETS).cast("int").alias("bucket"), (F.col("doc_id") % NODES).cast("int").alias("src"))
    return directory.subbuckets(docs, "l", F.col("n_chars"))


def _lines_tagged(spark, d) -> DataFrame:
    t = tagged(spark, d)
    return t.right


_ORDER = ["k", "l_linenumber", "l_quantity", "l_extendedprice"]


def _spread_counts(df: DataFrame) -> DataFrame:
    return df.groupBy("bucket", "spread").agg(F.count("*").alias("rows"))


@query
def local_estimate_error(spark, d):
    s = spread.cyclic(_lines_tagged(spark, d), NODES, _ORDER)
    subs = directory.subbuckets(s.drop("src").withColumnRenamed("spread", "src"), "r")
    e = measures.estimate_error(directory.estimate_from_node(subs, NODES), directory.build(subs))
    return e.select("bucket", "weight", "estimate", "error")


named("spread_zero", lambda spark, d: _spread_counts(spread.cyclic(_lines_tagged(spark, d), NODES, _ORDER)))
named("spread_staggered", lambda spark, d: _spread_counts(spread.cyclic(_lines_tagged(spark, d), NODES, _ORDER, "sender")))
named("spread_global", lambda spark, d: _spread_counts(spread.global_cyclic(_lines_tagged(spark, d), NODES, _ORDER)))
named("spread_counter", lambda spark, d: _spread_counts(spread.cyclic(_lines_tagged(spark, d).coalesce(1), NODES, _ORDER, mode="counter")))
_MD5 = lambda: F.conv(F.substring(F.md5(F.concat_ws("/", F.col("k").cast("string"), F.col("l_linenumber").cast("string"))), 1, 8), 16, 10).cast("long")
named("spread_hashed", lambda spark, d: _spread_counts(spread.cyclic(_lines_tagged(spark, d), NODES, _ORDER, mode="hashed", hashed=_MD5())))


@query
def spread_balance(spark, d):
    """Largest and least sub-bucket of each bucket by how it is dealt."""
    out = None
    for start in ("zero", "sender"):
        c = _spread_counts(spread.cyclic(_lines_tagged(spark, d), NODES, _ORDER, start)).groupBy("bucket").agg((F.max("rows") - F.min("rows")).alias("gap"))
        c = c.agg(F.max("gap").alias("gap")).select(F.lit(start).alias("start"), "gap")
        out = c if out is None else out.unionAll(c)
    return out


def supp_sizes(spark, d) -> DataFrame:
    return relations.load(spark, d, "lineitem", ["l_suppkey"]).groupBy((F.col("l_suppkey") % BUCKETS).cast("int").alias("bucket")).agg(F.count("*").alias("weight"))


def _sizes(df: DataFrame) -> dict[int, float]:
    return {r["bucket"]: r["weight"] for r in df.collect()}


def _node_loads(spark, sizes: dict, dest: dict[int, int]) -> DataFrame:
    loads = [0] * NODES
    for b, s in sizes.items():
        loads[dest[b]] += int(s)
    return spark.createDataFrame(list(enumerate(loads)), "node int, rows long")


@query
def assign_largest_first(spark, d):
    sizes = _sizes(supp_sizes(spark, d))
    return _node_loads(spark, sizes, assign.largest_first(sizes, NODES))


@query
def assign_largest_first_udtf(spark, d):
    from .. import sqlapi

    sqlapi.register(spark)
    supp_sizes(spark, d).createOrReplaceTempView("ballast_directory")
    sql = f"SELECT node, SUM(weight) AS rows FROM assign_buckets(TABLE(ballast_directory) WITH SINGLE PARTITION ORDER BY (weight DESC, bucket), {NODES}) GROUP BY node"
    return spark.sql(sql)


named("assign_sorted_deal", lambda spark, d: assign.sorted_deal_frame(supp_sizes(spark, d), NODES))
named("assign_snake", lambda spark, d: assign.sorted_deal_frame(supp_sizes(spark, d), NODES, True))
named("assign_best_holder", lambda spark, d: assign.best_holder(tagged(spark, d).subs))
named("assign_candidates", lambda spark, d: assign.candidates(tagged(spark, d).subs, 2).select("bucket", "src", "rows", F.col("place").cast("long").alias("place")))


@query
def prefer_local_loads(spark, d):
    t = tagged(spark, d)
    out = []
    for rule in ("refuse", "accept_then_close"):
        dest, fallback = assign.prefer_local(t.sizes(), t.held(), NODES, rule)
        loads = [0] * NODES
        for b, s in t.sizes().items():
            loads[dest[b]] += int(s)
        out += [(rule, n, x, len(fallback)) for n, x in enumerate(loads)]
    return spark.createDataFrame(out, "rule string, node int, rows long, fallback int")


HOT = Params(nodes=NODES, buckets=1024, family="mod")


def _hot(spark, d) -> tuple[methods.Tagged, dict[int, int]]:
    return tagged(spark, d, HOT), placement.static_homes(HOT.buckets, NODES, "hot", 0.8)


def _retained(spark, d, rule: str) -> DataFrame:
    t, home = _hot(spark, d)
    sizes = t.sizes()
    kept, _ = assign.retain(sizes, home, NODES, rule)
    rows = [[n, 0, 0] for n in range(NODES)]
    for b, s in sizes.items():
        rows[home[b]][1 if b in kept else 2] += int(s)
    return spark.createDataFrame([tuple(r) for r in rows], "node int, kept long, excess long")


named("retain_stop", lambda spark, d: _retained(spark, d, "largest_first_stop"))
named("retain_skip", lambda spark, d: _retained(spark, d, "largest_first_skip"))


@query
def relocate_loads(spark, d):
    """Loads after moving what overfills nodes, on l_suppkey % 64 with homes by range of buckets."""
    sizes = _sizes(supp_sizes(spark, d))
    home = {b: 0 if b < 24 else 1 + (b - 24) % (NODES - 1) for b in sizes}
    dest, _ = assign.relocate(sizes, home, NODES, "largest_first_stop")
    return _node_loads(spark, sizes, dest)


def _packed(spark, d, rule: str) -> DataFrame:
    sizes = {b: s * 200 for b, s in _sizes(supp_sizes(spark, d)).items()}
    units = combine.first_fit_decreasing(sizes, 1e6) if rule == "ffd" else combine.sequential(sizes, 1e6)
    return spark.createDataFrame([(u, ",".join(map(str, sorted(x))), int(sum(sizes[b] for b in x))) for u, x in enumerate(units)], "unit int, members string, bytes long")


named("pack_ffd", lambda spark, d: _packed(spark, d, "ffd"))
named("pack_sequential", lambda spark, d: _packed(spark, d, "sequential").select("unit", "bytes"))
named("key_cardinality", lambda spark, d: directory.key_cardinality(lineitem(spark, d), ["k"], True))


@query
def key_cardinality_approx(spark, d):
    """The exact number of keys, and whether the sketch's is within a tenth of it."""
    near, keys = directory.key_cardinality(lineitem(spark, d), ["k"]).withColumnRenamed("keys", "x"), directory.key_cardinality(lineitem(spark, d), ["k"], True)
    return keys.crossJoin(near).select("keys", (F.abs(F.col("x") - F.col("keys")) <= F.col("keys") / 10).alias("near"))



named("hot_keys", lambda spark, d: directory.hot_keys(relations.load(spark, d, "documents"), ["lang"], 0.2))


named("bucket_lists", lambda spark, d: combine.lists(directory.build(tagged(spark, d).subs).select("bucket", "weight", placement.home_of(F.col("bucket"), BUCKETS, NODES).alias("node"))).select("node", F.array_join("buckets", ",").alias("buckets")))
named("moved_and_kept", lambda spark, d: measures.moved_and_kept(tagged(spark, d).subs, placement.home_of(F.col("bucket"), BUCKETS, NODES)))
named("load_ranks", lambda spark, d: measures.ranks(supp_sizes(spark, d)).select("bucket", "weight", "quarter", *[F.round(c, 9).alias(c) for c in ("below", "upto")]))
named("semi_filter_keys", lambda spark, d: relations.semi_filter(orders(spark, d), lineitem(spark, d).filter("l_quantity > 45"), ["k"]))


@query
def bloom_filter_keys(spark, d):
    """Whether the bit map keeps every order that has such a line, and passes few others."""
    few = lineitem(spark, d).filter("l_quantity > 45")
    o = orders(spark, d)
    exact, passed = relations.semi_filter(o, few, ["k"]), relations.bloom_filter(o, few, ["k"], 1 << 22)
    n = exact.agg(F.count("*").alias("partners"))
    lost = exact.join(passed.select("k"), "k", "left_anti").agg(F.count("*").alias("lost"))
    more = passed.agg(F.count("*").alias("passed"))
    return n.crossJoin(lost).crossJoin(more).select("partners", "lost", (F.col("passed") <= 1.1 * F.col("partners") + 10).alias("few_others"))


@query
def placement_map(spark, d):
    """A small placement as one literal map, looked up without a join."""
    return spark.range(BUCKETS).select(F.col("id").cast("int").alias("bucket")).withColumn("node", placement.literal(placement.static_homes(BUCKETS, NODES), F.col("bucket")))


@query
def string_filters(spark, d):
    url = F.col("url")
    pages = relations.load(spark, d, "pages", ["url"])
    return pages.agg(F.count_if(url.like("%.com/%")).alias("com"), F.count_if(url.rlike("[0-9]{2,}")).alias("digits"), F.count_if(url.contains("www")).alias("www"), F.count_if(url.startswith("https")).alias("secure"))


@query
def dates_by_month(spark, d):
    o = relations.load(spark, d, "orders", ["o_orderdate"])
    return o.groupBy(F.to_date(F.date_trunc("month", "o_orderdate")).alias("month")).agg(F.count("*").alias("n"), F.min(F.datediff(F.to_date("o_orderdate"), F.lit("1990-01-01"))).cast("long").alias("first_day"))


@query
def same_rows_of_methods(spark, d):
    """Whether each method's rows are those of Spark's own join, copies counted."""
    own, out = JOINS["join_native_merge"](canon(spark, d), P).select(*CANON), None
    for name in ("join_static", "join_relocate_skip", "join_local_first_refuse"):
        same = measures.same_rows(own, JOINS[name](canon(spark, d), P).select(*CANON)).select(F.lit(name).alias("method"), "same")
        out = same if out is None else out.unionAll(same)
    return out


# ---- measures ------------------------------------------------------------------------------------------------------------------


def _hot_loads(spark, d) -> DataFrame:
    t, _ = _hot(spark, d)
    return measures.loads(t.subs, placement.static_map(spark, HOT.buckets, NODES, "hot", 0.8), NODES)


def _hot_flows(spark, d) -> DataFrame:
    t, _ = _hot(spark, d)
    return measures.flows(t.subs, placement.static_map(spark, HOT.buckets, NODES, "hot", 0.8), "split")


named("loads_static", _hot_loads)
named("sigma_static", lambda spark, d: measures.balance(_hot_loads(spark, d)).select("hot", "cold", "total", *[F.round(c, 9).alias(c) for c in ("sigma", "hot_share", "ratio")]))
named("balance_measures", lambda spark, d: measures.balance(_hot_loads(spark, d)).select(F.round("deviation", 6).alias("deviation"), F.round("gini", 9).alias("gini")))
named("hot_share", lambda spark, d: measures.hot_share(_hot_loads(spark, d)).select(F.round("hot_share", 9).alias("hot_share")))
named("load_quantiles", lambda spark, d: measures.load_quantiles(_hot_loads(spark, d)))
named("flows_static", _hot_flows)
named("flows_crossing", lambda spark, d: measures.crossing(_hot_flows(spark, d)))
named("memory_loads", lambda spark, d: measures.memory_loads(_hot_loads(spark, d), 2e5))
named("split_overflow", lambda spark, d: measures.split_overflow(_hot_loads(spark, d)))
named("hot_receiver", lambda spark, d: measures.hot_receiver(_hot_flows(spark, d)))
named("control_volume", lambda spark, d: measures.control_volume(tagged(spark, d).subs, BUCKETS, NODES))
named("counter_cost", lambda spark, d: measures.counter_cost(spark, NODES, BUCKETS))
named("buffer_sends", lambda spark, d: measures.buffer_sends(_hot_flows(spark, d), 4096))
named("indivisible_floor", lambda spark, d: measures.limits(supp_sizes(spark, d), NODES))
named("hottest_buckets", lambda spark, d: measures.hottest(supp_sizes(spark, d), 5, "weight"))
named("overflowed_buckets", lambda spark, d: measures.overflowed_buckets(directory.build(tagged(spark, d).subs), 236_000).select("bucket", "bytes_l", "bytes_r"))


@query
def flows_excess(spark, d):
    """Rows that a second move takes, which are the excess of overfull nodes and nothing else."""
    t, home = _hot(spark, d)
    sizes = t.sizes()
    dest, excess = assign.relocate(sizes, home, NODES)
    return spark.createDataFrame([(len(excess), int(sum(sizes[b] for b in excess)), int(sum(sizes[b] for b in excess if dest[b] != home[b])))], "buckets int, excess long, moved long")


@query
def packing_fill(spark, d):
    rows = _packed(spark, d, "ffd").select(F.lit(0).alias("node"), "unit", "bytes")
    return measures.packing(rows, 1e6).select("units", F.round("fill", 9).alias("fill"))


@query
def method_fingerprints(spark, d):
    """Rows of each method's join, and whether their fingerprint is that of Spark's own join."""
    of = lambda name: measures.fingerprint(JOINS[name](canon(spark, d), P).select(*CANON))
    own, out = of("join_native_merge").select(F.struct("rows", "xor", "sum").alias("own")), None
    for name in ("join_static", "join_interleave_ffd_greedy", "join_relocate_skip", "join_local_first_refuse"):
        f = of(name).crossJoin(own).select(F.lit(name).alias("method"), "rows", (F.struct("rows", "xor", "sum") == F.col("own")).alias("same"))
        out = f if out is None else out.unionAll(f)
    return out


# ---- the cost model ------------------------------------------------------------------------------------------------------------

PARTS = ("io", "comm", "split", "tune", "join", "total")
RATES = (0.25e6, 0.5e6, 1e6, 2e6, 4e6)
M = Machine()


def _rounded(df: DataFrame, parts=PARTS) -> DataFrame:
    return df.select(*[c for c in df.columns if c not in parts], *[F.round(c, 6).alias(c) for c in parts])


named("model_skew_sweep", lambda spark, d: _rounded(costmodel.evaluate(costmodel.grid(spark), M)))
named("model_disk_sweep", lambda spark, d: _rounded(costmodel.evaluate(costmodel.grid(spark, sigmas=[0.8], disks=RATES), M)))
named("model_net_sweep", lambda spark, d: _rounded(costmodel.evaluate(costmodel.grid(spark, sigmas=[0.8], networks=RATES), M)))
named("model_bounds", lambda spark, d: _rounded(costmodel.bounds(costmodel.evaluate(costmodel.grid(spark), M)), ("least", "most")))
named("model_gated", lambda spark, d: _rounded(costmodel.evaluate(costmodel.grid(spark, ["relocate_gated"], 50), M)).select("sigma", "total"))
named("model_two_relation_relocate", lambda spark, d: _rounded(costmodel.evaluate(costmodel.grid(spark, ["relocate"], 50), M, relocate_relations=2)).select("sigma", "total"))
named("model_no_ceiling", lambda spark, d: _rounded(costmodel.evaluate(costmodel.grid(spark, ["static"], 50), M, smooth=True)).select("sigma", "total"))
named("model_savings", lambda spark, d: _rounded(costmodel.savings(costmodel.evaluate(costmodel.grid(spark), M)), ("saving",)))


@query
def model_initial_skew(spark, d):
    """Local-first against interleaving where a relation's share h on one node rises, at skew 0.8."""
    out = None
    for share in (1 / M.nodes, 0.05, 0.1, 0.2, 0.5):
        e = costmodel.evaluate(costmodel.grid(spark, ["interleave", "local_first"], [0.8]), M, fragment_share=share)
        e = e.select("method", F.lit(share).alias("share"), F.round("total", 6).alias("total"))
        out = e if out is None else out.unionAll(e)
    return out


@query
def model_crossover(spark, d):
    """Grid points at which two methods change places."""
    out = None
    for a, b in (("relocate", "static"), ("local_first", "static"), ("local_first", "relocate")):
        c = costmodel.crossings(costmodel.evaluate(costmodel.grid(spark, [a, b], 1000), M), a, b).select(F.lit(a).alias("a"), F.lit(b).alias("b"), F.round("sigma", 3).alias("sigma"), "was", "sign")
        out = c if out is None else out.unionAll(c)
    return out


@query
def model_crossover_exact(spark, d):
    # the next step of 1 / 10,000
    rows = [(a, b, math.ceil(costmodel.crossover(a, b, M) * 10_000 - 1e-6) / 10_000) for a, b in (("relocate", "static"), ("local_first", "static"), ("local_first", "relocate"))]
    return spark.createDataFrame(rows, "a string, b string, sigma double")


named("model_cpu_rate", lambda spark, d: spark.createDataFrame([(costmodel.cpu_rate_to_match_disk(M),)], "instructions_per_second double"))


def _advised(rule: str):
    def f(spark, d):
        rows = [(i / 20, advisor.choose(advisor.Stats(i / 20), M, rule)) for i in range(20)]
        return spark.createDataFrame(rows, "sigma double, choice string")

    return f


named("advisor_paper", _advised("paper"))
named("advisor_model", _advised("model"))


@query
def advisor_uneven(spark, d):
    """Choices where fragments start uneven, by network rate."""
    rows = []
    for rule in ("paper", "model", "minimax"):
        for f in (0.0, 0.8):
            for net in (1e6, 4e6, 8e6):
                rows.append((rule, f, net, advisor.choose(advisor.Stats(0.8, f), replace(M, network=net), rule)))
    return spark.createDataFrame(rows, "rule string, fragment_sigma double, network double, choice string")


named("shift_rounds", lambda spark, d: network.shift_rounds(spark, NODES))
named("shift_round_check", lambda spark, d: network.check_rounds(network.shift_rounds(spark, NODES)))
named("split_ports", lambda spark, d: network.split_ports(spark, 8, [4, 4]))


# ---- workloads -----------------------------------------------------------------------------------------------------------------


SWEEP = Params(nodes=64, buckets=1024, family="mod")


def _swept(spark, d, sigmas, disks=(4e6,), networks=(4e6,)) -> DataFrame:
    """On rows, 64 nodes and 1,024 buckets, the hot map: for each method the fullest node, the skew after, rows that cross in tuning, and
    modelled seconds on the measured loads and flows."""
    p = SWEEP
    t = tagged(spark, d, p)
    sizes, held = t.sizes(), t.held()  # a report: every holder of every bucket
    total = sum(sizes.values())
    local, _ = assign.prefer_local(sizes, held, p.nodes)
    even = assign.largest_first(sizes, p.nodes)
    m = replace(M, memory=max(1.0, total * 200 / 2 / p.nodes / 1.5625))
    stay, got = [0.0] * p.nodes, [0.0] * p.nodes
    for b, node in local.items():
        stay[node] += held.get(b, {}).get(node, 0.0)
        got[node] += sizes[b]
    busy_local = max(max(g - s, f - s) for g, s, f in zip(got, stay, t.fragments()))
    out = []
    for sigma in sigmas:
        home = placement.static_homes(p.buckets, p.nodes, "hot", sigma)
        moved, _ = assign.relocate(sizes, home, p.nodes)
        before = _loads(sizes, home, p.nodes)
        gate = advisor.degree(before) < 0.2
        plans = {
            "static": ("static", home, 0.0, 0.0),
            "relocate": ("relocate", moved, sum(s for b, s in sizes.items() if moved[b] != home[b]), costmodel.busiest(sizes, home, moved, p.nodes)),
            "interleave": ("interleave", even, total * (1 - 1 / p.nodes), total * (1 - 1 / p.nodes) / p.nodes),
            "local_first": ("local_first", local, total - sum(stay), busy_local),
        }
        plans["relocate_gated"] = plans["static" if gate else "relocate"]
        for name, (formula, dest, crossed, busiest) in plans.items():
            loads = _loads(sizes, dest, p.nodes)
            for disk in disks:
                for net in networks:
                    seconds = costmodel.on_measured([x * 200 for x in before], [x * 200 for x in loads], busiest * 200, formula, replace(m, disk=disk, network=net))["total"]
                    out.append((sigma, name, disk, net, int(max(loads)), round(advisor.degree(loads), 6), int(crossed), round(seconds, 9)))
    return spark.createDataFrame(out, "sigma double, method string, disk double, network double, peak long, sigma_after double, crossed long, seconds double")


def _loads(sizes: dict[int, float], dest: dict[int, int], nodes: int) -> list[float]:
    out = [0.0] * nodes
    for b, s in sizes.items():
        out[dest[b]] += s
    return out


named("w1_measured_sweep", lambda spark, d: _swept(spark, d, [i / 10 for i in range(1, 11)]).drop("disk", "network"))
named("w2_measured_disk", lambda spark, d: _swept(spark, d, [0.8], disks=RATES).select("method", "disk", "network", "seconds"))
named("w3_measured_net", lambda spark, d: _swept(spark, d, [0.8], networks=RATES).select("method", "disk", "network", "seconds"))


@query
def w1_joins(spark, d):
    """The sweep's joins themselves: rows and prices of each method at each skew degree. Interleaving and local first have no static map, so
    one join of each stands for all degrees."""
    s, out, degrees = canon(spark, d, nodes=SWEEP.nodes), None, (0.1, 0.45, 0.8, 1.0)
    add = lambda out, df: df if out is None else out.unionAll(df)
    digest = lambda df: df.agg(F.count("*").alias("rows"), F.round(F.sum("l_extendedprice"), 2).alias("price"))
    for sigma in degrees:
        for name, gate in (("relocate", None), ("relocate_gated", "threshold")):
            out = add(out, digest(methods.relocate(s, SWEEP, "hot", sigma, gate=gate).result).select(F.lit(sigma).alias("sigma"), F.lit(name).alias("method"), "rows", "price"))
        out = add(out, digest(baselines.static_buckets(s, SWEEP, "hot", sigma).result).select(F.lit(sigma).alias("sigma"), F.lit("static").alias("method"), "rows", "price"))
    for name, run in (("interleave", methods.interleave), ("local_first", methods.local_first)):
        out = add(out, digest(run(s, SWEEP).result).select(F.explode(F.array(*[F.lit(x) for x in degrees])).alias("sigma"), F.lit(name).alias("method"), "rows", "price"))
    return out


@query
def w1_static_sweep(spark, d):
    """The static baseline of the sweep alone."""
    out = None
    subs = tagged(spark, d, Params(nodes=64, buckets=1024, family="mod")).subs
    for sigma in (0.1, 0.45, 0.8, 0.95):
        b = measures.balance(measures.loads(subs, placement.static_map(spark, 1024, 64, "hot", sigma), 64)).select(F.lit(sigma).alias("target"), F.col("hot").cast("long").alias("hot"), F.round("sigma", 6).alias("sigma"))
        out = b if out is None else out.unionAll(b)
    return out


@query
def w4_equal_pair(spark, d):
    o = relations.load(spark, d, "orders")
    return methods.local_first(Sides(o.select("o_orderkey", "o_custkey"), o.select("o_orderkey", "o_totalprice"), ["o_orderkey"]), P).result


@query
def w5_after_filter(spark, d):
    lines = relations.reduce(relations.load(spark, d, "lineitem"), predicate="l_returnflag = 'R'").select(F.col("l_orderkey").alias("k"), "l_linenumber", "l_quantity", "l_extendedprice")
    return methods.relocate(Sides(orders(spark, d), lines, ["k"]), P).result.select(*CANON)


@query
def w5_uneven_fragments(spark, d):
    """What a selection by date leaves where fragments are ranges of dates: half of the nodes hold all of lineitem's rows."""
    lines = relations.load(spark, d, "lineitem")
    day = F.expr("datediff(l_shipdate, DATE '1990-01-01')")
    span = lines.agg(F.min("l_shipdate").alias("lo"), F.max("l_shipdate").alias("hi"), F.min(day).alias("first"), F.max(day).alias("last")).first()
    rows = relations.reduce(lines.withColumn("src", F.least(F.lit(NODES - 1), F.floor((day - span["first"]) * NODES / (span["last"] - span["first"] + 1))).cast("int")), predicate=F.col("l_shipdate") < F.lit(span["lo"] + (span["hi"] - span["lo"]) / 2))
    rows = rows.select(F.col("l_orderkey").alias("k"), "l_linenumber", "l_quantity", "l_extendedprice", F.col("src").alias("fragment"))
    run = methods.auto(Sides(orders(spark, d), rows, ["k"], src_l=fragments.even(F.col("k"), NODES), src_r=F.col("fragment")), P, static="hot", hot_sigma=0.8)
    return run.result.select(*CANON)


@query
def w6_overflow_docs(spark, d):
    docs = relations.load(spark, d, "documents", ["doc_id", "n_chars"])
    run, _ = baselines.overflow(Sides(docs, relations.load(spark, d, "labels"), ["doc_id"]), replace(P, memory=2e4))
    return run.result.select("doc_id", "n_chars", "quality", "toxic")


@query
def w6_lineitem_part(spark, d):
    lines = relations.load(spark, d, "lineitem").select(F.col("l_partkey").alias("p_partkey"), "l_orderkey", "l_linenumber")
    part = relations.load(spark, d, "part", ["p_partkey", "p_brand"])
    return methods.local_first(Sides(lines, part, ["p_partkey"]), replace(P, memory=1e5)).result.select("p_partkey", "l_orderkey", "l_linenumber", "p_brand")


@query
def w7_initial_skew(spark, d):
    """Rows that each method moves in tuning when a share of lineitem starts on one node."""
    rows = []
    for s in (0.0, 0.5, 0.9):
        t = methods.Tagged(canon(spark, d, sigma0=s or None), FIXED)
        sizes, held = t.sizes(), t.held()
        total = sum(sizes.values())
        dest, fallback = assign.prefer_local(sizes, held, NODES)
        stay = sum(held.get(b, {}).get(n, 0.0) for b, n in dest.items())
        rows.append((s, "local_first", int(total - stay), len(fallback)))
        rows.append((s, "interleave", int(total * (1 - 1 / NODES)), 0))
    return spark.createDataFrame(rows, "share double, method string, crossed long, fallback int")


def _dim_join(big: str, key: str, small: str, small_key: str, columns: list[str], method=methods.local_first):
    def f(spark, d):
        left = relations.load(spark, d, big).withColumnRenamed(key, "key")
        right = relations.load(spark, d, small).withColumnRenamed(small_key, "key")
        return method(Sides(left, right, ["key"]), P).result.select("key", *columns)

    return f


named("w8_nation", _dim_join("customer", "c_nationkey", "nation", "n_nationkey", ["c_custkey", "n_name"]))
named("w8_supplier", _dim_join("supplier", "s_nationkey", "nation", "n_nationkey", ["s_suppkey", "n_name"]))
named("w8_region", _dim_join("nation", "n_regionkey", "region", "r_regionkey", ["n_name", "r_name"]))


def _value_join(table: str, key: str, columns: list[str], method):
    """A table with the dimension of its own key's values."""

    def f(spark, d):
        t = relations.load(spark, d, table)
        dim = t.groupBy(key).agg(F.count("*").alias("members"))
        return method(Sides(t.select(key, *columns), dim, [key]), P).result.select(key, *columns, "members")

    return f


named("w8_brand", _value_join("part", "p_brand", ["p_partkey"], methods.local_first))
named("w9_lang", _value_join("documents", "lang", ["doc_id"], methods.split_hot))
named("w9_role", _value_join("conversations", "role", ["conv_id", "turn"], methods.split_hot))
named("w9_quality", _value_join("labels", "quality", ["doc_id"], methods.local_first))


@query
def w10_events(spark, d):
    e = relations.load(spark, d, "events")
    a = e.select("user_id", F.col("event_type").alias("first_type"))
    b = e.select("user_id", F.col("event_type").alias("second_type"))
    joined = methods.local_first(Sides(a, b, ["user_id"]), P).result
    return joined.groupBy("first_type", "second_type").agg(F.count("*").alias("pairs"))


@query
def w11_chain(spark, d):
    return _chained(spark, d).groupBy("r_name", "n_name").agg(F.round(F.sum("l_extendedprice"), 2).alias("revenue"), F.count("*").alias("n"))


@query
def w12_small(spark, d):
    s = relations.load(spark, d, "supplier").select(F.col("s_nationkey").alias("nk"), "s_suppkey", "s_name")
    n = relations.load(spark, d, "nation").select(F.col("n_nationkey").alias("nk"), "n_name")
    few = place.node_subset(125 * 200, 8_000, NODES)
    return methods.local_first(Sides(s, n, ["nk"]), replace(P, nodes=few)).result.select("nk", "s_suppkey", "n_name")


@query
def w12_concurrent(spark, d):
    """Two joins at once, each on its own part of the nodes and in its own scheduling pool."""
    from concurrent.futures import ThreadPoolExecutor

    n = relations.load(spark, d, "nation").select(F.col("n_nationkey").alias("nk"), "n_name")
    sides = {"supplier": relations.load(spark, d, "supplier").select(F.col("s_nationkey").alias("nk")), "customer": relations.load(spark, d, "customer").select(F.col("c_nationkey").alias("nk"))}

    def one(name: str) -> list:
        spark.sparkContext.setLocalProperty("spark.scheduler.pool", name)
        run = methods.local_first(Sides(sides[name], n, ["nk"]), replace(P, nodes=NODES // 2))
        return [(name, r["n_name"], r["n"]) for r in run.result.groupBy("n_name").agg(F.count("*").alias("n")).collect()]  # a row a nation

    with ThreadPoolExecutor(2) as both:
        rows = [r for part in both.map(one, sides) for r in part]
    return spark.createDataFrame(rows, "query string, n_name string, n long")


@query
def w13_buckets(spark, d):
    """The fullest node by number of buckets: homes by ranges of buckets."""
    out = None
    for p in (8, 32, 128, 512):
        t = tagged(spark, d, Params(nodes=NODES, buckets=p, family="mod"))
        b = measures.balance(measures.loads(t.subs, placement.static_map(spark, p, NODES, "range"), NODES)).select(F.lit(p).alias("buckets"), F.col("hot").cast("long").alias("hot"), F.round("sigma", 6).alias("sigma"))
        out = b if out is None else out.unionAll(b)
    return out


@query
def w13_peaks(spark, d):
    """The fullest node by number of buckets and method, keys l_suppkey."""
    lines = relations.load(spark, d, "lineitem").select(F.col("l_suppkey").alias("s_suppkey"), "l_orderkey", "l_linenumber")
    supp = relations.load(spark, d, "supplier", ["s_suppkey", "s_name"])
    rows = []
    for p in (8, 32, 128, 512):
        own = fragments.even(F.col("l_orderkey") * 7 + F.col("l_linenumber"), NODES)
        t = methods.Tagged(Sides(lines, supp, ["s_suppkey"], src_l=own, src_r=fragments.even(F.col("s_suppkey"), NODES)), Params(nodes=NODES, buckets=p, family="mod"))
        sizes = t.sizes()
        for name, dest in (("static", placement.static_homes(p, NODES)), ("largest_first", assign.largest_first(sizes, NODES)), ("sorted_deal", assign.sorted_deal(sizes, NODES)), ("local_first", assign.prefer_local(sizes, t.held(), NODES)[0])):
            loads = [0.0] * NODES
            for b, s in sizes.items():
                loads[dest[b]] += s
            rows.append((p, name, int(max(loads)), sum(loads) / NODES))
    return spark.createDataFrame(rows, "buckets int, method string, peak long, mean double")


@query
def w14_nodes(spark, d):
    out = None
    for n in (4, 8, 16, 64):
        t = tagged(spark, d, Params(nodes=n, buckets=1024, family="mod"))
        b = measures.balance(measures.loads(t.subs, placement.static_map(spark, 1024, n), n)).select(F.lit(n).alias("nodes"), F.col("hot").cast("long").alias("hot"), F.round("sigma", 6).alias("sigma"))
        out = b if out is None else out.unionAll(b)
    return out


@query
def w15_vectors(spark, d):
    e = relations.load(spark, d, "embeddings")
    dim = e.groupBy("label").agg(F.count("*").alias("members"))
    return methods.local_first(Sides(e, dim, ["label"]), P).result.select("vec_id", "label", F.size("embedding").cast("long").alias("width"), "members")


@query
def w15_pages(spark, d):
    pages = relations.load(spark, d, "pages").select(F.col("page_id").alias("doc_id"), "url", F.length("html").cast("long").alias("n_html"))
    return methods.local_first(Sides(pages, relations.load(spark, d, "documents", ["doc_id", "n_chars"]), ["doc_id"]), P).result.select("doc_id", "url", "n_html", "n_chars")


@query
def w15_text_key(spark, d):
    docs = relations.load(spark, d, "documents").select(F.md5("text").alias("h"), "doc_id")
    left, right = docs.select("h", F.col("doc_id").alias("a")), docs.select("h", F.col("doc_id").alias("b"))
    return methods.local_first(Sides(left, right, ["h"], extra=F.col("a") < F.col("b")), P).result.select("a", "b")


@query
def w15_empty(spark, d):
    b = relations.load(spark, d, "benchmark")
    return methods.local_first(Sides(b, relations.load(spark, d, "documents", ["doc_id", "text"]), ["text"]), P).result.select("item_id", "doc_id")


@query
def w15_chats(spark, d):
    c = relations.load(spark, d, "conversations")
    dim = c.groupBy("conv_id").agg(F.count("*").alias("turns"), F.sum(F.length("text")).alias("chars"))
    return methods.local_first(Sides(c.select("conv_id", "turn", "role"), dim, ["conv_id"]), P).result.select("conv_id", "turn", "role", "turns", "chars")


# ---- loads of a stream, in batch form ------------------------------------------------------------------------------------------


def _batch_events(spark, d) -> DataFrame:
    return relations.load(spark, d, "events")


def _windowed(spark, d, size: str, slide: str | None) -> DataFrame:
    m = monitor.load_monitor(_batch_events(spark, d), size, slide)
    return m.select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), F.col("node").cast("int").alias("node"), "rows")


named("events_load_tumbling", lambda spark, d: _windowed(spark, d, "1 day", None))
named("events_load_sliding", lambda spark, d: _windowed(spark, d, "1 day", "12 hours"))


@query
def events_load_session(spark, d):
    s = monitor.sessions(_batch_events(spark, d), "6 hours")
    return s.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("rows").alias("longest"))


@query
def events_decayed(spark, d):
    """Bucket sizes in which a row counts half after each day, at the bucket's last row."""
    return monitor.decayed(_batch_events(spark, d), 86400.0).select(F.col("bucket").cast("long").alias("bucket"), F.round("size", 6).alias("size"))


@query
def events_rolling(spark, d):
    """Rows of a user in the day before each event, by a range frame."""
    e = _batch_events(spark, d).select("event_id", "user_id", F.expr("unix_seconds(cast(ts as timestamp))").alias("at"))
    w = Window.partitionBy("user_id").orderBy("at").rangeBetween(-86400, 0)
    return e.select("event_id", F.count("*").over(w).alias("rows"))


@query
def events_json_key(spark, d):
    e = _batch_events(spark, d).select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))
    dim = spark.range(50).select(F.col("id").alias("k"), (F.col("id") * 2).alias("twice"))
    return methods.local_first(Sides(e, dim, ["k"]), P).result.select("k", "event_id", "twice")


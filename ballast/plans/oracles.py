"""SQL twins of the workload queries, for an engine that knows nothing of placements."""

from __future__ import annotations

from ..config import Machine

N, B = 8, 64
M = Machine()
ORACLES: dict[str, str] = {}

CANON = "SELECT o_orderkey AS k, o_custkey, o_orderpriority, l_linenumber, l_quantity, l_extendedprice FROM orders {how} JOIN lineitem ON o_orderkey = l_orderkey"
for _name in (
    "static plain overflow global_spread feedback native_merge native_shuffle_hash native_broadcast native_aqe interleave_ffd_greedy interleave_sorted_deal interleave_snake interleave_exact_sizes "
    "interleave_faithful relocate_stop relocate_skip relocate_gated relocate_model_gate relocate_two_step local_first_refuse local_first_accept local_first_topk local_first_bytes local_first_build "
    "merge_hint auto auto_model split_hot"
).split():
    ORACLES[f"join_{_name}"] = CANON.format(how="")
for _how in ("left", "right", "full"):
    ORACLES[f"join_{_how}"] = CANON.format(how=_how).replace("o_orderkey AS k", "coalesce(o_orderkey, l_orderkey) AS k")
for _how, _not in (("semi", ""), ("anti", "NOT ")):
    ORACLES[f"join_{_how}"] = f"SELECT o_orderkey AS k, o_custkey, o_orderpriority FROM orders WHERE {_not}EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)"

ORACLES |= {
    "join_residual": CANON.format(how="") + " AND l_extendedprice > o_custkey * 30",
    "join_composite": "SELECT l.l_partkey, l.l_suppkey, l.l_orderkey, l.l_linenumber, times FROM lineitem l JOIN (SELECT l_partkey, l_suppkey, count(*) AS times FROM lineitem GROUP BY ALL) p USING (l_partkey, l_suppkey)",
    "join_nullsafe": "SELECT o.k, o_orderkey, c_name FROM (SELECT nullif(o_custkey, 0) AS k, o_orderkey FROM orders) o JOIN (SELECT nullif(c_custkey, 0) AS k, c_name FROM customer) c ON o.k IS NOT DISTINCT FROM c.k",
    "join_selfjoin": "SELECT a.user_id, a.event_id AS error_id, b.event_id AS click_id FROM events a JOIN events b USING (user_id) WHERE a.event_type = 'error' AND b.event_type = 'click'",
    "join_chain": "SELECT r_name, n_name, c_custkey AS ck, o_orderkey AS k, l_linenumber, l_extendedprice FROM region JOIN nation ON r_regionkey = n_regionkey JOIN customer ON n_nationkey = c_nationkey JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey",
    "asof_events": "SELECT user_id, event_id AS error_id, (SELECT max(c.event_id) FROM events c WHERE c.event_type = 'click' AND c.user_id = e.user_id AND c.ts = (SELECT max(m.ts) FROM events m WHERE m.event_type = 'click' AND m.user_id = e.user_id AND m.ts <= e.ts)) AS click_id FROM events e WHERE event_type = 'error'",
    "interval_events": "SELECT a.user_id, a.event_id AS error_id, b.event_id AS click_id FROM events a JOIN events b USING (user_id) WHERE a.event_type = 'error' AND b.event_type = 'click' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 DAY",
    "range_prices": "SELECT band, count(*) AS parts FROM part JOIN (SELECT i AS band, i * 50.0 AS low, i * 50.0 + 75.0 AS high FROM range(40) t(i)) ON p_retailprice >= low AND p_retailprice < high GROUP BY band",
    "theta_regions": "SELECT a.r_regionkey AS a, b.r_regionkey AS b FROM region a JOIN region b ON a.r_regionkey < b.r_regionkey",
}

# ---- directories ---------------------------------------------------------------------------------------------------------------


def subs(buckets: int = B, nodes: int = N, bucket: str | None = None) -> str:
    """Sub-bucket sizes of the canonical pair as a common table `subs`."""
    cut = bucket or "{k} % {b}"
    left, right = (f"CAST({cut.format(k=k, b=buckets)} AS INT)" for k in ("o_orderkey", "l_orderkey"))
    return f"""raw AS (
        SELECT 'l' AS side, {left} AS bucket, CAST(o_orderkey % {nodes} AS INT) AS src FROM orders
        UNION ALL SELECT 'r', {right}, CAST((l_orderkey * 7 + l_linenumber) % {nodes} AS INT) FROM lineitem),
      subs AS (SELECT side, bucket, src, count(*) AS n, count(*) * 200 AS bytes FROM raw GROUP BY side, bucket, src)"""


MD5 = "CAST('0x' || substr(md5(CAST({k} AS VARCHAR)), 1, 8) AS BIGINT) % {b}"
DIRECTORY = """SELECT bucket, CAST(sum(CASE WHEN side = 'l' THEN n ELSE 0 END) AS BIGINT) AS rows_l, CAST(sum(CASE WHEN side = 'r' THEN n ELSE 0 END) AS BIGINT) AS rows_r,
    CAST(sum(CASE WHEN side = 'l' THEN bytes ELSE 0 END) AS BIGINT) AS bytes_l, CAST(sum(CASE WHEN side = 'r' THEN bytes ELSE 0 END) AS BIGINT) AS bytes_r, CAST(sum(n) AS BIGINT) AS weight FROM subs GROUP BY bucket"""
SUPP = f"SELECT CAST(l_suppkey % {B} AS INT) AS bucket, count(*) AS weight FROM lineitem GROUP BY 1"
LINES = f"SELECT CAST(l_orderkey % {B} AS INT) AS bucket, CAST((l_orderkey * 7 + l_linenumber) % {N} AS INT) AS src, l_orderkey, l_linenumber, l_quantity, l_extendedprice FROM lineitem"
ORDER = "l_orderkey, l_linenumber, l_quantity, l_extendedprice"


def spread(start: str, by: str = "src, bucket", order: str = ORDER) -> str:
    return f"SELECT bucket, CAST(({start} + row_number() OVER (PARTITION BY {by} ORDER BY {order}) - 1) % {N} AS INT) AS spread FROM ({LINES})"


def counts(inner: str) -> str:
    return f'SELECT bucket, spread, count(*) AS "rows" FROM ({inner}) GROUP BY ALL'


ORACLES |= {
    "bucket_directory": f"WITH {subs()} {DIRECTORY}",
    "bucket_directory_md5": f"WITH {subs(bucket=MD5)} SELECT bucket, CAST(sum(n) AS BIGINT) AS weight FROM subs GROUP BY bucket",
    "subbucket_matrix": f'WITH {subs()} SELECT side, bucket, src, n AS "rows", bytes FROM subs',
    "subbucket_pivot": f"WITH {subs()} SELECT bucket, " + ", ".join(f"CAST(sum(CASE WHEN src = {i} THEN n ELSE 0 END) AS BIGINT) AS n{i}" for i in range(N)) + " FROM subs GROUP BY bucket",
    "subbucket_rollup": f'WITH {subs()} SELECT side, bucket, src, CAST(sum(n) AS BIGINT) AS "rows" FROM subs GROUP BY CUBE (side, bucket, src)',
    "directory_bytes": f"""SELECT 'l' AS side, CAST(doc_id % {B} AS INT) AS bucket, CAST(doc_id % {N} AS INT) AS src, count(*) AS "rows", CAST(sum(n_chars) AS BIGINT) AS bytes FROM documents GROUP BY ALL""",
    "local_estimate_error": f"""WITH c AS ({counts(spread("0"))}), t AS (SELECT bucket, CAST(sum("rows") AS BIGINT) AS weight, CAST(sum(CASE WHEN spread = 0 THEN "rows" ELSE 0 END) * {N} AS BIGINT) AS estimate FROM c GROUP BY bucket)
        SELECT *, abs(estimate - weight) AS error FROM t""",
    "spread_zero": counts(spread("0")),
    "spread_staggered": counts(spread("src")),
    "spread_global": counts(spread("0", "bucket", "src, " + ORDER)),
    "spread_counter": counts(spread("0")),
    "spread_balance": " UNION ALL ".join(f"""SELECT '{n}' AS start, max(gap) AS gap FROM (SELECT max("rows") - min("rows") AS gap FROM ({counts(spread(s))}) GROUP BY bucket)""" for n, s in (("zero", "0"), ("sender", "src"))),
    "assign_sorted_deal": f"SELECT bucket, weight, CAST((row_number() OVER (ORDER BY weight DESC, bucket) - 1) % {N} AS INT) AS dest FROM ({SUPP})",
    "assign_snake": f"""SELECT bucket, weight, CAST(CASE WHEN (i // {N}) % 2 = 1 THEN {N - 1} - i % {N} ELSE i % {N} END AS INT) AS dest FROM (SELECT *, row_number() OVER (ORDER BY weight DESC, bucket) - 1 AS i FROM ({SUPP}))""",
    "assign_best_holder": f"""WITH {subs()}, t AS (SELECT bucket, src, CAST(sum(n) AS BIGINT) AS r FROM subs GROUP BY ALL) SELECT bucket, src AS node, r AS "rows" FROM (SELECT *, row_number() OVER (PARTITION BY bucket ORDER BY r DESC, src) AS i FROM t) WHERE i = 1""",
    "assign_candidates": f"""WITH {subs()}, t AS (SELECT bucket, src, CAST(sum(n) AS BIGINT) AS "rows" FROM subs GROUP BY ALL) SELECT bucket, src, "rows", i AS place FROM (SELECT *, row_number() OVER (PARTITION BY bucket ORDER BY "rows" DESC, src) AS i FROM t) WHERE i <= 2""",
    "key_cardinality": "SELECT count(DISTINCT l_orderkey) AS keys FROM lineitem",
    "hot_keys": 'SELECT lang, count(*) AS "rows" FROM documents GROUP BY lang HAVING count(*) > 0.2 * (SELECT count(*) FROM documents)',
    "hottest_buckets": f"SELECT bucket, weight FROM ({SUPP}) ORDER BY weight DESC, bucket LIMIT 5",
    "indivisible_floor": f"SELECT max(weight) AS largest, sum(weight) / {N}::DOUBLE AS mean, max(weight) / (sum(weight) / {N}::DOUBLE) AS floor FROM ({SUPP})",
    "overflowed_buckets": f"WITH {subs()} SELECT bucket, bytes_l, bytes_r FROM ({DIRECTORY}) WHERE bytes_l + bytes_r > 236000",
}


def greedy(items: str, start: str) -> str:
    """Largest first to the least load, as a recursion that carries the loads. items: bucket, weight; start: a list of loads."""
    return f"""WITH RECURSIVE items AS ({items}), d AS (SELECT bucket, weight, row_number() OVER (ORDER BY weight DESC, bucket) AS i FROM items),
      walk AS (SELECT CAST(0 AS BIGINT) AS i, CAST({start} AS BIGINT[]) AS loads
        UNION ALL SELECT d.i, list_concat(list_concat(loads[1:list_position(loads, list_min(loads)) - 1], [loads[list_position(loads, list_min(loads))] + d.weight]), loads[list_position(loads, list_min(loads)) + 1:])
        FROM walk JOIN d ON d.i = walk.i + 1),
      final AS (SELECT loads FROM walk ORDER BY i DESC LIMIT 1)
      SELECT CAST(j AS INT) AS node, loads[j + 1] AS "rows" FROM final, range({N}) t(j)"""


HOME24 = f"CASE WHEN bucket < 24 THEN 0 ELSE 1 + (bucket - 24) % {N - 1} END"
_RUN = f"SELECT bucket, weight, {HOME24} AS home, sum(weight) OVER (PARTITION BY {HOME24} ORDER BY weight DESC, bucket ROWS UNBOUNDED PRECEDING) AS upto, sum(weight) OVER (PARTITION BY {HOME24}) AS total, sum(weight) OVER () / {N}.0 AS mean FROM ({SUPP})"
_KEPT = f"SELECT *, (total <= mean OR upto <= mean) AS kept FROM ({_RUN})"
HOT = 427  # buckets of 1024 that the hot map gives node 0 of 8 at skew 0.8
_HOT = f"CASE WHEN bucket < {HOT} THEN 0 ELSE 1 + (bucket - {HOT}) % {N - 1} END"
_HOT_LOADS = f"{subs(1024)}, loads AS (SELECT CAST({_HOT} AS INT) AS node, CAST(sum(n) AS BIGINT) AS n, CAST(sum(bytes) AS BIGINT) AS bytes FROM subs GROUP BY 1)"
_FLOWS = f"{subs(1024)}, flows AS (SELECT src AS from_node, CAST({_HOT} AS INT) AS to_node, CAST(sum(n) AS BIGINT) AS n, CAST(sum(bytes) AS BIGINT) AS bytes FROM subs GROUP BY 1, 2)"
_BALANCE = "SELECT max(n)::DOUBLE AS hot, (sum(n) - max(n))::DOUBLE / (count(*) - 1) AS cold, sum(n)::DOUBLE AS total, count(*) AS k FROM loads"


def _kept_sql(rule_home: str) -> str:
    return f"""WITH {subs(1024)}, d AS (SELECT bucket, sum(n) AS weight, {rule_home} AS home FROM subs GROUP BY bucket),
      r AS (SELECT *, sum(weight) OVER (PARTITION BY home ORDER BY weight DESC, bucket ROWS UNBOUNDED PRECEDING) AS upto, sum(weight) OVER (PARTITION BY home) AS total, sum(weight) OVER () / {N}.0 AS mean FROM d)
      SELECT CAST(home AS INT) AS node, CAST(sum(CASE WHEN total <= mean OR upto <= mean THEN weight ELSE 0 END) AS BIGINT) AS kept, CAST(sum(CASE WHEN total <= mean OR upto <= mean THEN 0 ELSE weight END) AS BIGINT) AS excess FROM r GROUP BY home"""


ORACLES |= {
    "assign_largest_first": greedy(SUPP, "[" + ", ".join("0" * N) + "]"),
    "assign_largest_first_udtf": greedy(SUPP, "[" + ", ".join("0" * N) + "]"),
    "relocate_loads": greedy(f"SELECT bucket, weight FROM ({_KEPT}) WHERE NOT kept", f"(SELECT list(s ORDER BY h) FROM (SELECT h, coalesce(sum(CASE WHEN kept THEN weight END), 0)::BIGINT AS s FROM range({N}) t(h) LEFT JOIN ({_KEPT}) ON home = h GROUP BY h))"),
    "retain_stop": _kept_sql(_HOT),
    "loads_static": f'WITH {_HOT_LOADS} SELECT node, n AS "rows", bytes FROM loads',
    "sigma_static": f"WITH {_HOT_LOADS} SELECT hot, cold, total, round(1 - cold / hot, 9) AS sigma, round(hot / total, 9) AS hot_share, round(hot * k / total, 9) AS ratio FROM ({_BALANCE})",
    "balance_measures": f"WITH {_HOT_LOADS}, o AS (SELECT n, row_number() OVER (ORDER BY n) AS i FROM loads) SELECT round(stddev_pop(n), 6) AS deviation, round((2 * sum(i * n) - (count(*) + 1) * sum(n)) / (count(*) * sum(n))::DOUBLE, 9) AS gini FROM o",
    "hot_share": f"WITH {_HOT_LOADS} SELECT round(hot / total, 9) AS hot_share FROM ({_BALANCE})",
    "load_quantiles": f"WITH {_HOT_LOADS} SELECT quantile_cont(n::DOUBLE, 0) AS least, quantile_cont(n::DOUBLE, 0.5) AS median, quantile_cont(n::DOUBLE, 0.9) AS p90, quantile_cont(n::DOUBLE, 1) AS most FROM loads",
    "flows_static": f"""WITH {_FLOWS} SELECT 'split' AS phase, from_node, to_node, n AS "rows", bytes FROM flows""",
    "flows_crossing": f"""WITH {_FLOWS} SELECT CAST(sum(n) AS BIGINT) AS "rows", CAST(sum(bytes) AS BIGINT) AS bytes FROM flows WHERE from_node <> to_node""",
    "memory_loads": f"WITH {_HOT_LOADS} SELECT node, bytes, CAST(ceil(bytes / 200000.0) AS BIGINT) AS memory_loads FROM loads",
    "split_overflow": f'WITH {_HOT_LOADS} SELECT node, greatest(0.0, bytes - sum(bytes) OVER () / count(*) OVER ())::DOUBLE AS "over" FROM loads',
    "hot_receiver": f"WITH {_FLOWS} SELECT CAST(max(b) AS BIGINT) AS bytes FROM (SELECT sum(bytes) AS b FROM flows WHERE from_node <> to_node GROUP BY to_node)",
    "control_volume": f"WITH {subs()} SELECT count(*) AS reported, CAST({B * N} AS BIGINT) AS broadcast FROM (SELECT DISTINCT bucket, src FROM subs)",
    "counter_cost": f"SELECT * FROM (VALUES ('per_sender', {B}::BIGINT), ('all_senders', {B * N}::BIGINT), ('switch', {N * 3 * B}::BIGINT)) t(design, counters)",
    "buffer_sends": f"WITH {_FLOWS} SELECT CAST(sum(ceil(bytes / 4096.0)) AS BIGINT) AS sends FROM flows WHERE from_node <> to_node",
}

# ---- decisions as recursions -----------------------------------------------------------------------------------------------------


def _put(values: str, at: str, value: str) -> str:
    """A list with one place (from 0) replaced."""
    return f"list_concat(list_concat({values}[1:{at}], [{value}]), {values}[{at} + 2:])"


def local_walk(raw: str, nodes: int, refuse: bool = True) -> str:
    """Common tables after raw's `subs`: `placed` (bucket, w, held, node, fallback) of preferring holders, and `ended`, the loads."""
    zeros = lambda kind: "[" + ", ".join(["0"] * nodes) + f"]::{kind}[]"
    fits = "loads[j + 1] + w <= mean" if refuse else "true"
    return f"""{raw}, d AS (SELECT bucket, CAST(sum(n) AS BIGINT) AS w, row_number() OVER (ORDER BY sum(n) DESC, bucket) AS i FROM subs GROUP BY bucket),
      cells AS (SELECT b.bucket, j, coalesce(sum(s.n), 0)::BIGINT AS n FROM d b CROSS JOIN range({nodes}) t(j) LEFT JOIN subs s ON s.bucket = b.bucket AND s.src = j GROUP BY ALL),
      items AS (SELECT i, bucket, w, held, (SELECT sum(w) / {nodes}.0 FROM d) AS mean FROM d JOIN (SELECT bucket, list(n ORDER BY j) AS held FROM cells GROUP BY bucket) USING (bucket)),
      walk AS (SELECT 0::BIGINT AS i, NULL::INT AS bucket, NULL::BIGINT AS w, {zeros("BIGINT")} AS loads, {zeros("BOOLEAN")} AS closed, -1::BIGINT AS node
        UNION ALL SELECT i, bucket, w, CASE WHEN node < 0 THEN loads ELSE {_put("loads", "node", "loads[node + 1] + w")} END,
          CASE WHEN node < 0 THEN closed ELSE {_put("closed", "node", "loads[node + 1] + w >= mean")} END, node
        FROM (SELECT t.i, t.bucket, t.w, t.mean, loads, closed, coalesce(list_sort(list_transform(list_filter(range({nodes}), lambda j: held[j + 1] > 0 AND NOT closed[j + 1] AND {fits.replace("w <=", "t.w <=")}),
          lambda j: {{'a': -held[j + 1], 'b': loads[j + 1], 'n': j}}))[1].n, -1) AS node FROM walk JOIN items t ON t.i = walk.i + 1)),
      rest AS (SELECT row_number() OVER (ORDER BY walk.i) AS i, items.bucket, items.w, held FROM walk JOIN items ON items.i = walk.i WHERE node < 0),
      fall AS (SELECT 0::BIGINT AS i, NULL::INT AS bucket, (SELECT loads FROM walk ORDER BY i DESC LIMIT 1) AS loads, -1::BIGINT AS node
        UNION ALL SELECT i, bucket, {_put("loads", "node", "loads[node + 1] + w")}, node FROM (SELECT t.i, t.bucket, t.w, loads,
          list_sort(list_transform(range({nodes}), lambda j: {{'a': loads[j + 1], 'b': -held[j + 1], 'n': j}}))[1].n AS node FROM fall JOIN rest t ON t.i = fall.i + 1)),
      ended AS (SELECT loads FROM fall ORDER BY i DESC LIMIT 1),
      placed AS (SELECT bucket, w, held, node, fallback FROM items JOIN (SELECT bucket, node, false AS fallback FROM walk WHERE node >= 0 UNION ALL SELECT bucket, node, true FROM fall WHERE i > 0) USING (bucket))"""


def retain_walk(items: str, nodes: int) -> str:
    """Common tables after items (bucket, w, home): `kept` (bucket, w, home, kept) where a node goes on to smaller buckets that still fit."""
    return f"""items AS ({items}), ranked AS (SELECT *, row_number() OVER (PARTITION BY home ORDER BY w DESC, bucket) AS i, sum(w) OVER () / {nodes}.0 AS mean FROM items),
      keep AS (SELECT DISTINCT home, 0::BIGINT AS i, 0::BIGINT AS load, NULL::INT AS bucket, NULL::BIGINT AS w, false AS kept FROM ranked
        UNION ALL SELECT r.home, r.i, CASE WHEN load + r.w <= mean THEN load + r.w ELSE load END::BIGINT, r.bucket, r.w, load + r.w <= mean FROM keep k JOIN ranked r ON r.home = k.home AND r.i = k.i + 1),
      kept AS (SELECT bucket, w, home, kept FROM keep WHERE i > 0)"""


def move_walk(nodes: int) -> str:
    """After `kept`: `moved` (bucket, w, node), what is not kept, largest first to the least load."""
    return f"""out AS (SELECT bucket, w, home, row_number() OVER (ORDER BY w DESC, bucket) AS i FROM kept WHERE NOT kept),
      mw AS (SELECT 0::BIGINT AS i, NULL::INT AS bucket, NULL::BIGINT AS w, (SELECT list(x ORDER BY j) FROM (SELECT j, coalesce(sum(CASE WHEN kept THEN w END), 0)::BIGINT AS x FROM range({nodes}) t(j) LEFT JOIN kept ON home = j GROUP BY j)) AS loads, -1::BIGINT AS node
        UNION ALL SELECT i, bucket, w, {_put("loads", "node", "loads[node + 1] + w")}, node FROM (SELECT o.i, o.bucket, o.w, loads, list_position(loads, list_min(loads)) - 1 AS node FROM mw JOIN out o ON o.i = mw.i + 1)),
      moved AS (SELECT bucket, w, node FROM mw WHERE i > 0)"""


def pack_walk(sizes: str, memory: float, first_fit: bool) -> str:
    """`units` (unit, members, load): buckets (bucket, w) put in order into the first unit with room, or the last one."""
    order = "w DESC, bucket" if first_fit else "bucket"
    at = f"list_position(list_transform(loads, lambda x: x + w <= {memory}), true)" if first_fit else f"CASE WHEN len(loads) > 0 AND loads[len(loads)] + w <= {memory} THEN len(loads) END"
    grown = lambda values, value, alone: f"CASE WHEN spot IS NULL THEN list_append({values}, {alone}) ELSE list_concat(list_concat({values}[1:spot - 1], [{value}]), {values}[spot + 1:]) END"
    return f"""items AS (SELECT bucket, w, row_number() OVER (ORDER BY {order}) AS i FROM ({sizes})),
      walk AS (SELECT 0::BIGINT AS i, []::DOUBLE[] AS loads, []::INT[][] AS members
        UNION ALL SELECT i, {grown("loads", "loads[spot] + w", "w::DOUBLE")}, {grown("members", "list_append(members[spot], bucket)", "[bucket]")} FROM (SELECT t.i, t.bucket, t.w, loads, members, {at.replace(" w", " t.w")} AS spot FROM walk JOIN items t ON t.i = walk.i + 1)),
      units AS (SELECT CAST(u AS INT) AS unit, list_sort(members[u + 1]) AS members, CAST(loads[u + 1] AS BIGINT) AS load FROM (SELECT * FROM walk ORDER BY i DESC LIMIT 1), range(len(loads)) r(u))"""


_HOT_ITEMS = f"SELECT bucket, CAST(sum(n) AS BIGINT) AS w, {_HOT} AS home FROM subs GROUP BY bucket"
_SUPP_BYTES = f"SELECT bucket, weight * 200 AS w FROM ({SUPP})"
_SPREAD_MD5 = "CAST('0x' || substr(md5(CAST(l_orderkey AS VARCHAR) || '/' || CAST(l_linenumber AS VARCHAR)), 1, 8) AS BIGINT)"


def skewed_subs(share: float) -> str:
    own = "(l_orderkey * 7 + l_linenumber)"
    lines = f"{own} % {N}" if not share else f"CASE WHEN ({own} * 7919) % 10007 < {share * 10007!r} THEN 0 ELSE {own} % {N - 1} + 1 END"
    return f"""raw AS (SELECT CAST(o_orderkey % {B} AS INT) AS bucket, CAST(o_orderkey % {N} AS INT) AS src FROM orders
        UNION ALL SELECT CAST(l_orderkey % {B} AS INT), CAST({lines} AS INT) FROM lineitem), subs AS (SELECT bucket, src, count(*) AS n FROM raw GROUP BY ALL)"""


def _peaks(p: int) -> str:
    """The fullest node of 8 by method, keys l_suppkey, p buckets."""
    raw = f"""raw AS (SELECT CAST(l_suppkey % {p} AS INT) AS bucket, CAST((l_orderkey * 7 + l_linenumber) % {N} AS INT) AS src FROM lineitem UNION ALL SELECT CAST(s_suppkey % {p} AS INT), CAST(s_suppkey % {N} AS INT) FROM supplier),
      subs AS (SELECT bucket, src, count(*) AS n FROM raw GROUP BY ALL)"""
    sizes = "SELECT bucket, w AS weight FROM d"
    deal = f"(SELECT max(x) FROM (SELECT sum(w) AS x FROM (SELECT w, (row_number() OVER (ORDER BY w DESC, bucket) - 1) % {N} AS j FROM d) GROUP BY j))"
    least = f"""(WITH RECURSIVE lw AS (SELECT 0::BIGINT AS i, [{", ".join("0" * N)}]::BIGINT[] AS loads UNION ALL SELECT i, {_put("loads", "node", "loads[node + 1] + w")} FROM
      (SELECT d.i, d.w, loads, list_position(loads, list_min(loads)) - 1 AS node FROM lw JOIN d ON d.i = lw.i + 1)) SELECT list_max(loads) FROM lw ORDER BY i DESC LIMIT 1)"""
    rows = [("static", f"(SELECT max(x) FROM (SELECT sum(w) AS x FROM d GROUP BY bucket % {N}))"), ("largest_first", least), ("sorted_deal", deal), ("local_first", "(SELECT list_max(loads) FROM ended)")]
    each = " UNION ALL ".join(f"SELECT {p}::INT AS buckets, '{n}' AS method, CAST({x} AS BIGINT) AS peak, (SELECT sum(w) / {N}.0 FROM d)::DOUBLE AS mean" for n, x in rows)
    return f"(WITH RECURSIVE {local_walk(raw, N)} {each})"


ORACLES |= {
    "prefer_local_loads": " UNION ALL ".join(f"""(WITH RECURSIVE {local_walk(subs(), N, rule == "refuse")} SELECT '{rule}' AS rule, CAST(j AS INT) AS node, loads[j + 1] AS "rows", (SELECT CAST(count_if(fallback) AS INT) FROM placed) AS fallback FROM ended, range({N}) t(j))""" for rule in ("refuse", "accept_then_close")),
    "retain_skip": f"WITH RECURSIVE {subs(1024)}, {retain_walk(_HOT_ITEMS, N)} SELECT CAST(home AS INT) AS node, CAST(sum(CASE WHEN kept THEN w ELSE 0 END) AS BIGINT) AS kept, CAST(sum(CASE WHEN kept THEN 0 ELSE w END) AS BIGINT) AS excess FROM kept GROUP BY home",
    "flows_excess": f"WITH RECURSIVE {subs(1024)}, {retain_walk(_HOT_ITEMS, N)}, {move_walk(N)} SELECT CAST(count(*) AS INT) AS buckets, CAST(sum(m.w) AS BIGINT) AS excess, CAST(sum(CASE WHEN node <> home THEN m.w ELSE 0 END) AS BIGINT) AS moved FROM moved m JOIN kept USING (bucket)",
    "pack_ffd": f"WITH RECURSIVE {pack_walk(_SUPP_BYTES, 1e6, True)} SELECT unit, array_to_string(members, ',') AS members, load AS bytes FROM units",
    "pack_sequential": f"WITH RECURSIVE {pack_walk(_SUPP_BYTES, 1e6, False)} SELECT unit, load AS bytes FROM units",
    "packing_fill": f"WITH RECURSIVE {pack_walk(_SUPP_BYTES, 1e6, True)} SELECT count(*) AS units, round(avg(load / 1e6), 9) AS fill FROM units",
    "spread_hashed": f"""SELECT bucket, CAST(h % {N} AS INT) AS spread, count(*) AS "rows" FROM (SELECT CAST(l_orderkey % {B} AS INT) AS bucket, {_SPREAD_MD5} AS h FROM lineitem) GROUP BY ALL""",
    "key_cardinality_approx": "SELECT count(DISTINCT l_orderkey) AS keys, true AS near FROM lineitem",
    "method_fingerprints": "SELECT method, (SELECT count(*) FROM orders JOIN lineitem ON o_orderkey = l_orderkey) AS \"rows\", true AS same FROM (VALUES ('join_static'), ('join_interleave_ffd_greedy'), ('join_relocate_skip'), ('join_local_first_refuse')) t(method)",
    "w7_initial_skew": " UNION ALL ".join(f"""(WITH RECURSIVE {local_walk(skewed_subs(s), N)} SELECT {s}::DOUBLE AS share, 'local_first' AS method, CAST(sum(w - held[node + 1]) AS BIGINT) AS crossed, CAST(count_if(fallback) AS INT) AS fallback FROM placed
      UNION ALL SELECT {s}::DOUBLE, 'interleave', CAST(floor(sum(w) * {1 - 1 / N}::DOUBLE) AS BIGINT), 0 FROM d)""" for s in (0.0, 0.5, 0.9)),
    "w13_peaks": " UNION ALL ".join(_peaks(p) for p in (8, 32, 128, 512)),
}

# ---- the cost model ------------------------------------------------------------------------------------------------------------

_D = f"{M.rows * M.tuple_bytes / M.nodes}::DOUBLE"
_REST = f"(1 - 1 / {M.nodes}::DOUBLE)"
ALL = ("static", "relocate", "interleave", "local_first", "relocate_gated")


def model(methods=ALL, sigmas="SELECT i / 10::DOUBLE AS sigma FROM range(11) t(i)", disks=(4e6,), networks=(4e6,), relations: int = 1, share: str = f"1 / {M.nodes}::DOUBLE", smooth: bool = False) -> str:
    """The grid with all parts, unrounded."""
    values = lambda v: ", ".join(f"({x!r}::DOUBLE)" if not isinstance(x, str) else f"('{x}')" for x in v)
    up = "" if smooth else "ceil"
    return f"""SELECT method, sigma, disk, network, io, comm, split, tune, jn AS "join", split + tune + jn AS total FROM (SELECT *,
      greatest(io, cpu, comm) AS split,
      CASE method WHEN 'static' THEN 0 WHEN 'relocate' THEN greatest(mv / disk, mv / network)
        WHEN 'relocate_gated' THEN least(greatest(mv / disk, mv / network) + je, jh) - least(je, least(greatest(mv / disk, mv / network) + je, jh))
        WHEN 'interleave' THEN greatest(4 * d * {_REST} / disk, 4 * d * {_REST} / network) ELSE greatest(2 * (s0 + d) * {_REST} / disk, 2 * (s0 + d) * {_REST} / network) END AS tune,
      CASE method WHEN 'static' THEN jh WHEN 'relocate_gated' THEN least(je, least(greatest(mv / disk, mv / network) + je, jh)) ELSE je END AS jn
      FROM (SELECT *, {relations} * (h - d) AS mv, 2 * {up}(d / {M.memory}) * fill AS je, 2 * {up}(h / {M.memory}) * fill AS jh,
        CASE WHEN method IN ('static', 'relocate', 'relocate_gated') THEN 2 * (d + h) / disk WHEN method = 'interleave' THEN 2 * (s0 + d) / disk ELSE 4 * s0 / disk END AS io,
        CASE WHEN method IN ('static', 'relocate', 'relocate_gated') THEN (2 * h + 2 * d * (1 - 2 / {M.nodes}::DOUBLE)) / network WHEN method = 'interleave' THEN 2 * (s0 + d) * {_REST} / network ELSE 0 END AS comm,
        {2 * M.rows / M.nodes * M.path / M.mips}::DOUBLE AS cpu
        FROM (SELECT *, {_D} AS d, {M.rows * M.tuple_bytes}::DOUBLE / (1 + {M.nodes - 1} * (1 - sigma)) AS h, ({share}) * {M.rows * M.tuple_bytes}::DOUBLE AS s0,
          greatest({M.memory} / disk, {M.memory / M.tuple_bytes * M.path / M.mips}::DOUBLE) AS fill
          FROM ({sigmas}), (VALUES {values(methods)}) a(method), (VALUES {values(disks)}) b(disk), (VALUES {values(networks)}) c(network))))"""


def rounded(inner: str, parts=("io", "comm", "split", "tune", "join", "total"), keep="method, sigma, disk, network") -> str:
    return f"SELECT {keep}, " + ", ".join(f'round("{p}", 6) AS "{p}"' for p in parts) + f" FROM ({inner})"


POINT8 = "SELECT 0.8::DOUBLE AS sigma"
FIFTY = "SELECT i / 50::DOUBLE AS sigma FROM range(51) t(i)"
RATES = (0.25e6, 0.5e6, 1e6, 2e6, 4e6)


def crossing(a: str, b: str) -> str:
    grid = model((a, b), "SELECT i / 1000::DOUBLE AS sigma FROM range(1001) t(i)")
    return f"""SELECT '{a}' AS a, '{b}' AS b, round(sigma, 3) AS sigma, was, sign FROM (SELECT sigma, sign, lag(sign) OVER (ORDER BY sigma) AS was FROM
      (SELECT sigma, sign(round(max(CASE WHEN method = '{a}' THEN total END) - max(CASE WHEN method = '{b}' THEN total END), 9))::DOUBLE AS sign FROM ({grid}) GROUP BY sigma)) WHERE was IS NOT NULL AND was <> sign"""


ORACLES |= {
    "model_skew_sweep": rounded(model()),
    "model_disk_sweep": rounded(model(sigmas=POINT8, disks=RATES)),
    "model_net_sweep": rounded(model(sigmas=POINT8, networks=RATES)),
    "model_bounds": f'SELECT method, sigma, disk, network, round(greatest(split, tune, "join"), 6) AS least, round(total, 6) AS most FROM ({model()})',
    "model_gated": rounded(model(("relocate_gated",), FIFTY), ("total",), "sigma"),
    "model_two_relation_relocate": rounded(model(("relocate",), FIFTY, relations=2), ("total",), "sigma"),
    "model_no_ceiling": rounded(model(("static",), FIFTY, smooth=True), ("total",), "sigma"),
    "model_savings": f"WITH e AS ({model()}) SELECT e.method, sigma, disk, network, round((r.total - e.total) / r.total, 6) AS saving FROM e JOIN (SELECT * FROM e WHERE method = 'static') r USING (sigma, disk, network)",
    "model_initial_skew": " UNION ALL ".join(f"SELECT method, {s}::DOUBLE AS share, round(total, 6) AS total FROM ({model(('interleave', 'local_first'), POINT8, share=f'{s}::DOUBLE')})" for s in (1 / M.nodes, 0.05, 0.1, 0.2, 0.5)),
    "model_crossover": " UNION ALL ".join(crossing(a, b) for a, b in (("relocate", "static"), ("local_first", "static"), ("local_first", "relocate"))),
    "model_cpu_rate": f"SELECT {M.path} * {M.disk} / {M.tuple_bytes}::DOUBLE AS instructions_per_second",
    "advisor_paper": "SELECT i / 20::DOUBLE AS sigma, CASE WHEN i / 20::DOUBLE < 0.2 THEN 'static' WHEN i / 20::DOUBLE <= 0.6 THEN 'relocate' ELSE 'local_first' END AS choice FROM range(20) t(i)",
    "shift_rounds": f"SELECT CAST(r AS INT) AS round, CAST(i AS INT) AS from_node, CAST((i + r) % {N} AS INT) AS to_node FROM range({N}) a(r), range({N}) b(i)",
    "shift_round_check": f"SELECT CAST(r AS INT) AS round, count(*) AS senders, count(DISTINCT (i + r) % {N}) AS receivers FROM range({N}) a(r), range({N}) b(i) GROUP BY r",
    "split_ports": "SELECT CAST(p AS INT) AS part, CAST(r AS INT) AS round, CAST(4 * p + i AS INT) AS from_node, CAST(4 * p + (i + r) % 4 AS INT) AS to_node FROM range(2) a(p), range(4) b(r), range(4) c(i)",
}

def advised(sigma: str, share: str = f"1 / {M.nodes}::DOUBLE", network: float = 4e6) -> str:
    """sigma and the method of least modelled time; ties go to the one named first."""
    names = ("static", "relocate_gated", "local_first", "interleave")
    rank = "CASE method " + " ".join(f"WHEN '{n}' THEN {i}" for i, n in enumerate(names)) + " END"
    return f"SELECT sigma, replace(arg_min(method, [round(total, 9), {rank}]), '_gated', '') AS choice FROM ({model(names, sigma, networks=(network,), share=share)}) GROUP BY sigma"


def _uneven() -> str:
    out, bands = [], "SELECT i / 20::DOUBLE AS sigma FROM range(20) t(i)"
    names = ("static", "relocate", "local_first", "interleave")
    rank = "CASE method " + " ".join(f"WHEN '{n}' THEN {i}" for i, n in enumerate(names)) + " END"
    for f in (0.0, 0.8):
        share = f"1 / (1 + {M.nodes - 1} * (1 - {f}::DOUBLE))"
        for net in (1e6, 4e6, 8e6):
            at = f"{f}::DOUBLE AS fragment_sigma, {net}::DOUBLE AS network"
            out.append(f"SELECT 'paper' AS rule, {at}, '{'interleave' if f > 0.5 and net >= M.disk else 'local_first'}' AS choice")
            out.append(f"SELECT 'model' AS rule, {at}, choice FROM ({advised(POINT8, share, net)})")
            grid = model(names, bands, networks=(net,))
            out.append(f"SELECT 'minimax' AS rule, {at}, arg_min(method, [round(regret, 9), {rank}]) AS choice FROM (SELECT method, max(total - least) AS regret FROM (SELECT *, min(total) OVER (PARTITION BY sigma) AS least FROM ({grid})) GROUP BY method)")
    return " UNION ALL ".join(out)


def _first_under(a: str, b: str) -> str:
    grid = model((a, b), "SELECT i / 10000::DOUBLE AS sigma FROM range(1, 10001) t(i)")
    return f"SELECT '{a}' AS a, '{b}' AS b, round(min(sigma), 4) AS sigma FROM (SELECT sigma FROM ({grid}) GROUP BY sigma HAVING max(CASE WHEN method = '{a}' THEN total END) < max(CASE WHEN method = '{b}' THEN total END))"


ORACLES |= {
    "advisor_model": advised("SELECT i / 20::DOUBLE AS sigma FROM range(20) t(i)"),
    "advisor_uneven": _uneven(),
    "model_crossover_exact": " UNION ALL ".join(_first_under(a, b) for a, b in (("relocate", "static"), ("local_first", "static"), ("local_first", "relocate"))),
}

# ---- workloads -----------------------------------------------------------------------------------------------------------------


def skew(label: str, value: str, buckets: int, nodes: int, home: str) -> str:
    return f"""(WITH {subs(buckets, nodes)}, per AS (SELECT {home} AS node, sum(n) AS n FROM subs GROUP BY 1), loads AS (SELECT j AS node, coalesce(n, 0) AS n FROM range({nodes}) t(j) LEFT JOIN per ON node = j)
      SELECT {value} AS {label}, CAST(max(n) AS BIGINT) AS hot, round(1 - (sum(n) - max(n))::DOUBLE / (count(*) - 1) / max(n), 6) AS sigma FROM loads)"""


def hot_map(sigma: float, buckets: int, nodes: int) -> str:
    k = int(buckets / (1 + (nodes - 1) * (1 - sigma)) + 0.5)
    return f"CASE WHEN bucket < {k} THEN 0 ELSE 1 + (bucket - {k}) % {nodes - 1} END"


def own_dimension(table: str, key: str, columns: str) -> str:
    return f"SELECT t.{key}, {columns}, members FROM {table} t JOIN (SELECT {key}, count(*) AS members FROM {table} GROUP BY 1) d USING ({key})"


SIGMAS = (0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.8, 0.9, 1.0)


def swept(sigmas: tuple, disks=(4e6,), networks=(4e6,)) -> str:
    """Common tables up to `timed`: the measured sweep on 64 nodes and 1,024 buckets, each method's peak, skew, crossing rows and seconds."""
    n, p = 64, 1024
    cut = lambda x: int(p / (1 + (n - 1) * (1 - x)) + 0.5)
    values = ", ".join(f"({x}::DOUBLE, {cut(x)})" for x in sigmas)
    rates = lambda v: ", ".join(f"({x}::DOUBLE)" for x in v)
    m = f"greatest(1, total * 200 / 2 / {n} / 1.5625)"
    return f"""WITH RECURSIVE {local_walk(subs(p, n), n)},
      ew AS (SELECT 0::BIGINT AS i, NULL::INT AS bucket, [{", ".join("0" * n)}]::BIGINT[] AS loads, -1::BIGINT AS node
        UNION ALL SELECT i, bucket, {_put("loads", "node", "loads[node + 1] + w")}, node FROM (SELECT d.i, d.bucket, d.w, loads, list_position(loads, list_min(loads)) - 1 AS node FROM ew JOIN d ON d.i = ew.i + 1)),
      homes AS (SELECT sigma, bucket, w, CASE WHEN bucket < k THEN 0 ELSE 1 + (bucket - k) % {n - 1} END AS home FROM d, (VALUES {values}) s(sigma, k)),
      ranked AS (SELECT *, row_number() OVER (PARTITION BY sigma, home ORDER BY w DESC, bucket) AS i, sum(w) OVER (PARTITION BY sigma) / {n}.0 AS mean FROM homes),
      keep AS (SELECT DISTINCT sigma, home, 0::BIGINT AS i, 0::BIGINT AS load, NULL::INT AS bucket, NULL::BIGINT AS w, false AS kept FROM ranked
        UNION ALL SELECT r.sigma, r.home, r.i, CASE WHEN load + r.w <= mean THEN load + r.w ELSE load END::BIGINT, r.bucket, r.w, load + r.w <= mean FROM keep k JOIN ranked r ON r.sigma = k.sigma AND r.home = k.home AND r.i = k.i + 1),
      kept AS (SELECT sigma, bucket, w, home, kept FROM keep WHERE i > 0),
      excess AS (SELECT *, row_number() OVER (PARTITION BY sigma ORDER BY w DESC, bucket) AS i FROM kept WHERE NOT kept),
      mw AS (SELECT sigma, 0::BIGINT AS i, NULL::INT AS bucket, list(x ORDER BY j) AS loads, -1::BIGINT AS node
          FROM (SELECT s.sigma, j, coalesce(sum(CASE WHEN kept THEN w END), 0)::BIGINT AS x FROM (SELECT DISTINCT sigma FROM homes) s CROSS JOIN range({n}) t(j) LEFT JOIN kept k ON k.sigma = s.sigma AND home = j GROUP BY ALL) GROUP BY sigma
        UNION ALL SELECT sigma, i, bucket, {_put("loads", "node", "loads[node + 1] + w")}, node FROM (SELECT o.sigma, o.i, o.bucket, o.w, loads, list_position(loads, list_min(loads)) - 1 AS node FROM mw JOIN excess o ON o.sigma = mw.sigma AND o.i = mw.i + 1)),
      dests AS (SELECT sigma, 'static' AS method, bucket, w, home AS src, home AS node FROM homes
        UNION ALL SELECT h.sigma, 'relocate', h.bucket, h.w, h.home, coalesce(m.node, h.home) FROM homes h LEFT JOIN mw m ON m.sigma = h.sigma AND m.bucket = h.bucket
        UNION ALL SELECT h.sigma, 'interleave', h.bucket, h.w, h.home, e.node FROM homes h JOIN ew e ON e.bucket = h.bucket
        UNION ALL SELECT h.sigma, 'local_first', h.bucket, h.w, h.home, l.node FROM homes h JOIN placed l ON l.bucket = h.bucket),
      loads AS (SELECT sigma, method, max(x) AS peak, sum(x) AS total FROM (SELECT sigma, method, node, sum(w) AS x FROM dests GROUP BY ALL) GROUP BY ALL),
      flows AS (SELECT sigma, method, sum(x) AS crossed, max(y) AS busiest FROM (
          SELECT sigma, method, j, sum(CASE WHEN src = j AND node <> j THEN w ELSE 0 END) AS x, greatest(sum(CASE WHEN src = j AND node <> j THEN w ELSE 0 END), sum(CASE WHEN node = j AND src <> j THEN w ELSE 0 END)) AS y
          FROM dests, range({n}) t(j) WHERE method IN ('static', 'relocate') GROUP BY ALL) GROUP BY ALL
        UNION ALL SELECT DISTINCT sigma, 'interleave', (SELECT sum(w) FROM d) * {1 - 1 / n}::DOUBLE, (SELECT sum(w) FROM d) * {1 - 1 / n}::DOUBLE / {n} FROM homes
        UNION ALL SELECT sigma, 'local_first', x, y FROM (SELECT DISTINCT sigma FROM homes), (SELECT sum(got - stay) AS x, max(greatest(got - stay, had - stay)) AS y FROM
          (SELECT j, coalesce((SELECT sum(w) FROM placed WHERE node = j), 0) AS got, coalesce((SELECT sum(held[j + 1]) FROM placed WHERE node = j), 0) AS stay, (SELECT sum(c.n) FROM cells c WHERE c.j = t.j) AS had FROM range({n}) t(j)))),
      each AS (SELECT l.sigma, l.method, l.peak, total, crossed, busiest, s.hot, 1 - (total - l.peak)::DOUBLE / {n - 1} / l.peak AS after FROM loads l JOIN flows USING (sigma, method) JOIN (SELECT sigma, peak AS hot FROM loads WHERE method = 'static') s ON s.sigma = l.sigma),
      gated AS (SELECT sigma, method, peak, total, crossed, busiest, hot, after, method AS formula FROM each
        UNION ALL SELECT sigma, 'relocate_gated', peak, total, crossed, busiest, hot, after, method FROM each WHERE method = CASE WHEN 1 - (total - hot)::DOUBLE / {n - 1} / hot < 0.2 THEN 'static' ELSE 'relocate' END),
      timed AS (SELECT sigma, method, disk, network, peak, after, crossed,
          greatest(CASE WHEN formula IN ('static', 'relocate') THEN 2 * (even + hot * 100) ELSE 4 * even END / disk, 2 * even / {M.tuple_bytes} * {M.path / M.mips}::DOUBLE,
            CASE formula WHEN 'interleave' THEN 4 * even * {1 - 1 / n}::DOUBLE WHEN 'local_first' THEN 0 ELSE 2 * hot * 100 + 2 * even * {1 - 2 / n}::DOUBLE END / network)
          + CASE WHEN formula = 'static' THEN 0 ELSE greatest(busiest * 200 / disk, busiest * 200 / network) END
          + 2 * ceil(peak * 100 / memory) * greatest(memory / disk, memory / {M.tuple_bytes} * {M.path / M.mips}::DOUBLE) AS seconds
        FROM (SELECT *, total * 200 / 2 / {n}::DOUBLE AS even, {m} AS memory FROM gated), (VALUES {rates(disks)}) b(disk), (VALUES {rates(networks)}) c(network))"""


ORACLES |= {
    "w1_measured_sweep": f"{swept(SIGMAS)} SELECT sigma, method, CAST(peak AS BIGINT) AS peak, round(after, 6) AS sigma_after, CAST(floor(crossed) AS BIGINT) AS crossed, round(seconds, 9) AS seconds FROM timed",
    "w2_measured_disk": f"{swept((0.8,), disks=RATES)} SELECT method, disk, network, round(seconds, 9) AS seconds FROM timed",
    "w3_measured_net": f"{swept((0.8,), networks=RATES)} SELECT method, disk, network, round(seconds, 9) AS seconds FROM timed",
    "w1_joins": """SELECT sigma, method, count(*) AS "rows", round(sum(l_extendedprice), 2) AS price FROM orders JOIN lineitem ON o_orderkey = l_orderkey, (VALUES """
    + ", ".join(f"({s}::DOUBLE, '{m}')" for s in (0.1, 0.45, 0.8, 1.0) for m in ("static", "relocate", "relocate_gated", "interleave", "local_first")) + ") t(sigma, method) GROUP BY ALL",
    "w5_uneven_fragments": CANON.format(how="") + " WHERE l_shipdate < (SELECT min(l_shipdate) + (max(l_shipdate) - min(l_shipdate)) / 2 FROM lineitem)",
    "w12_concurrent": "SELECT 'supplier' AS query, n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name UNION ALL SELECT 'customer', n_name, count(*) FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name",
    "join_then_group": "SELECT o_orderkey AS k, count(*) AS lines, round(sum(l_extendedprice), 2) AS price FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1",
    "join_replay": CANON.format(how=""),
    "join_split_hot_full": "SELECT coalesce(d.source, e.source) AS source, doc_id, n_docs FROM documents d FULL JOIN (SELECT source, count(*) AS n_docs FROM documents WHERE lang <> 'de' GROUP BY source) e ON d.source = e.source",
    "join_split_hot_right": "SELECT e.source AS source, doc_id, n_docs FROM (SELECT * FROM documents WHERE lang = 'de') d RIGHT JOIN (SELECT source, count(*) AS n_docs FROM documents GROUP BY source) e ON d.source = e.source",
    "join_overflow_left": CANON.format(how="LEFT"),
    "join_two_step_full": CANON.format(how="FULL").replace("o_orderkey AS k", "coalesce(o_orderkey, l_orderkey) AS k"),
    "join_local_first_both_caps": CANON.format(how=""),
    "asof_events_cut": "SELECT user_id, event_id AS error_id, (SELECT max(c.event_id) FROM events c WHERE c.event_type = 'click' AND c.user_id = e.user_id AND c.ts = (SELECT max(m.ts) FROM events m WHERE m.event_type = 'click' AND m.user_id = e.user_id AND m.ts <= e.ts)) AS click_id FROM events e WHERE event_type = 'error'",
    "string_filters": "SELECT count(*) FILTER (WHERE url LIKE '%.com/%') AS com, count(*) FILTER (WHERE regexp_matches(url, '[0-9]{2,}')) AS digits, count(*) FILTER (WHERE contains(url, 'www')) AS www, count(*) FILTER (WHERE starts_with(url, 'https')) AS secure FROM pages",
    "bucket_lists": f"WITH {subs()}, t AS (SELECT bucket, CAST(sum(n) AS BIGINT) AS w FROM subs GROUP BY bucket) SELECT CAST(bucket % {N} AS INT) AS node, string_agg(bucket::VARCHAR, ',' ORDER BY w DESC, bucket) AS buckets FROM t GROUP BY 1",
    "moved_and_kept": f"WITH {subs()} SELECT bucket, CAST(sum(n) FILTER (WHERE src = bucket % {N}) AS BIGINT) AS kept, CAST(sum(n) FILTER (WHERE src <> bucket % {N}) AS BIGINT) AS moved, count(*) FILTER (WHERE src <> bucket % {N}) AS senders FROM subs GROUP BY bucket",
    "load_ranks": f"SELECT bucket, weight, ntile(4) OVER (ORDER BY weight, bucket) AS quarter, round(percent_rank() OVER (ORDER BY weight), 9) AS below, round(cume_dist() OVER (ORDER BY weight), 9) AS upto FROM ({SUPP})",
    "same_rows_of_methods": "SELECT * FROM (VALUES ('join_static', true), ('join_relocate_skip', true), ('join_local_first_refuse', true)) t(method, same)",
    "bloom_filter_keys": "SELECT count(*) AS partners, 0::BIGINT AS lost, true AS few_others FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_quantity > 45)",
    "join_input_split": CANON.format(how=""),
    "join_relocate_sampled_gate": CANON.format(how=""),
    "placement_map": f"SELECT CAST(b AS INT) AS bucket, CAST(b % {N} AS INT) AS node FROM range({B}) t(b)",
    "semi_filter_keys": "SELECT o_orderkey AS k, o_custkey, o_orderpriority FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_quantity > 45)",
    "dates_by_month": "SELECT date_trunc('month', o_orderdate)::DATE AS month, count(*) AS n, min(date_diff('day', DATE '1990-01-01', o_orderdate::DATE)) AS first_day FROM orders GROUP BY 1",
    "events_decayed": """SELECT bucket, round(sum(power(0.5, (newest - made) / 86400.0)), 6) AS size FROM (SELECT user_id % 64 AS bucket, epoch(ts) AS made, max(epoch(ts)) OVER (PARTITION BY user_id % 64) AS newest FROM events) GROUP BY bucket""",
}

DAY = "SELECT strftime(w, '%Y-%m-%d %H:%M:%S') AS start, CAST((user_id % 64) % 8 AS INT) AS node, count(*) AS \"rows\" FROM ({}) GROUP BY ALL"
ORACLES |= {
    "w1_static_sweep": " UNION ALL ".join(skew("target", f"{s}::DOUBLE", 1024, 64, hot_map(s, 1024, 64)) for s in (0.1, 0.45, 0.8, 0.95)),
    "w4_equal_pair": "SELECT a.o_orderkey, a.o_custkey, b.o_totalprice FROM orders a JOIN orders b USING (o_orderkey)",
    "w5_after_filter": CANON.format(how="") + " WHERE l_returnflag = 'R'",
    "w6_overflow_docs": "SELECT doc_id, n_chars, quality, toxic FROM documents JOIN labels USING (doc_id)",
    "w6_lineitem_part": "SELECT p_partkey, l_orderkey, l_linenumber, p_brand FROM lineitem JOIN part ON l_partkey = p_partkey",
    "w8_nation": "SELECT c_nationkey AS key, c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey",
    "w8_supplier": "SELECT s_nationkey AS key, s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey",
    "w8_region": "SELECT n_regionkey AS key, n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey",
    "w8_brand": own_dimension("part", "p_brand", "p_partkey"),
    "w9_lang": own_dimension("documents", "lang", "doc_id"),
    "w9_role": own_dimension("conversations", "role", "conv_id, turn"),
    "w9_quality": own_dimension("labels", "quality", "doc_id"),
    "w10_events": "SELECT a.event_type AS first_type, b.event_type AS second_type, count(*) AS pairs FROM events a JOIN events b USING (user_id) GROUP BY ALL",
    "w11_chain": "SELECT r_name, n_name, round(sum(l_extendedprice), 2) AS revenue, count(*) AS n FROM region JOIN nation ON r_regionkey = n_regionkey JOIN customer ON n_nationkey = c_nationkey JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL",
    "w12_small": "SELECT s_nationkey AS nk, s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey",
    "w13_buckets": " UNION ALL ".join(skew("buckets", f"{p}::INT", p, N, f"(bucket * {N}) // {p}") for p in (8, 32, 128, 512)),
    "w14_nodes": " UNION ALL ".join(skew("nodes", f"{n}::INT", 1024, n, f"bucket % {n}") for n in (4, 8, 16, 64)),
    "w15_vectors": "SELECT vec_id, e.label, len(embedding) AS width, members FROM embeddings e JOIN (SELECT label, count(*) AS members FROM embeddings GROUP BY 1) d USING (label)",
    "w15_pages": "SELECT doc_id, url, length(html) AS n_html, n_chars FROM pages JOIN documents ON page_id = doc_id",
    "w15_text_key": "SELECT x.doc_id AS a, y.doc_id AS b FROM documents x JOIN documents y ON x.text = y.text AND x.doc_id < y.doc_id",
    "w15_empty": "SELECT item_id, doc_id FROM benchmark b JOIN documents d ON b.text = d.text",
    "w15_chats": "SELECT c.conv_id, turn, role, turns, chars FROM conversations c JOIN (SELECT conv_id, count(*) AS turns, CAST(sum(length(text)) AS BIGINT) AS chars FROM conversations GROUP BY 1) d USING (conv_id)",
    "events_load_tumbling": DAY.format("SELECT user_id, date_trunc('day', ts) AS w FROM events"),
    "events_load_sliding": DAY.format("SELECT user_id, time_bucket(INTERVAL 12 HOURS, ts) - i * INTERVAL 12 HOURS AS w FROM events, range(2) t(i)"),
    "events_load_session": """SELECT user_id, count(*) AS sessions, max(n) AS longest FROM (SELECT user_id, s, count(*) AS n FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM
      (SELECT user_id, ts, event_id, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) IS NULL OR ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) > INTERVAL 6 HOURS THEN 1 ELSE 0 END AS new FROM events)) GROUP BY user_id, s) GROUP BY user_id""",
    "events_rolling": 'SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY "at" RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS "rows" FROM (SELECT event_id, user_id, CAST(floor(epoch(ts)) AS BIGINT) AS "at" FROM events)',
    "events_json_key": "SELECT k, event_id, k * 2 AS twice FROM (SELECT CAST(props->>'$.k' AS BIGINT) AS k, event_id FROM events) WHERE k < 50",
}

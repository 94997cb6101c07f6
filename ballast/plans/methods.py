"""The three placement methods, their gated, automatic, chained and key-splitting forms.

Each tags both sides with bucket and source, measures sizes, decides on the driver over the directory, and moves rows with
`repartitionById`; the result stays lazy from there on. The driver sees a row a bucket and side, and `holders` a bucket where it must know
who holds it, whatever the nodes. A node's buckets are combined into units that fit memory, and a unit is a partition of the join, so a
task holds a unit and not a node's whole share. Logical moves are measured from the directory; `faithful` runs them all.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import Params
from ..functions import hashing, spread
from ..config import Machine
from ..operators import assign, combine, directory, joins, place, placement
from ..sources import relations


@dataclass
class Sides:
    """Two relations and their join; src_l, src_r: the node a row lies on (None: the number of the task that reads it). shift: a key column of small numbers
    that moves a row so many buckets on instead of being hashed, so that the parts of one key never share a bucket."""

    left: DataFrame
    right: DataFrame
    on: list[str]
    how: str = "inner"
    src_l: Column | None = None
    src_r: Column | None = None
    extra: Column | None = None
    nullsafe: bool = False
    shift: str | None = None


@dataclass
class Plan:
    method: str
    family: str  # avoidance: no node overfills; resolution: repaired afterwards; none
    subs: DataFrame
    dest: dict[int, int]
    home: dict[int, int] = field(default_factory=dict)
    excess: set[int] = field(default_factory=set)
    fallback: set[int] = field(default_factory=set)
    units: dict[int, tuple[int, int]] = field(default_factory=dict)
    sizes: dict[int, float] = field(default_factory=dict)
    gated: bool = False

    def placement(self) -> DataFrame:
        return placement.frame(self.subs.sparkSession, self.dest)


@dataclass
class Run:
    """placed: the result with its place as a column, for joins.then_group."""

    result: DataFrame
    plan: Plan
    placed: DataFrame | None = None


class Tagged:
    """Both sides with bucket and src, and their directory. sample: of rows to size buckets by, for gates only."""

    def __init__(self, sides: Sides, p: Params, sample: float | None = None):
        self.sides, self.p = sides, p
        left, right = relations.common_type(sides.left, sides.right, sides.on)
        self.left, self.right = self._tag(left, sides.src_l), self._tag(right, sides.src_r)
        measured = p.weight == "bytes"
        of = lambda df, side: directory.subbuckets(df, side, relations.row_bytes(df.drop("bucket", "src")) if measured else F.lit(p.tuple_bytes))
        if sample:
            few = of(relations.sample(self.left, sample), "l").unionAll(of(relations.sample(self.right, sample), "r"))
            self.subs = few.withColumns({c: F.round(F.col(c) / sample).cast("long") for c in ("rows", "bytes")})
        else:
            self.subs = of(self.left, "l").unionAll(of(self.right, "r"))
        self._totals: dict | None = None

    def _tag(self, df: DataFrame, src: Column | None) -> DataFrame:
        p, on = self.p, self.sides.on
        keys = [hashing.normal_key(df, k) for k in on]
        hashed = [k for k, name in zip(keys, on) if name != self.sides.shift]
        bucket = hashing.bucket_of(hashed, p.buckets, p.family, p.seed)
        if self.sides.shift:
            bucket = F.pmod(bucket + F.col(self.sides.shift), F.lit(p.buckets)).cast("int")
        if not self.sides.nullsafe:
            whole = F.lit(True)
            for k in keys:
                whole = whole & k.isNotNull()
            bucket = F.when(whole, bucket)
        # the task that reads a row stands for its node, so that sizes are told by a scan of the keys alone
        src = src if src is not None else F.pmod(F.spark_partition_id(), F.lit(p.nodes)).cast("int")
        return df.withColumns({"bucket": bucket, "src": src})

    def totals(self, **more: Column) -> dict[str, dict[str, dict[int, float]]]:
        """By measure (rows, bytes, and more sums over sub-buckets) and side, the size of every bucket: summed before the driver sees it, 2 *
        buckets rows."""
        if self._totals is None:
            out = {m: {s: dict.fromkeys(range(self.p.buckets), 0.0) for s in "lr"} for m in ("rows", "bytes", *more)}
            sums = [F.sum(c).alias(m) for m, c in {"rows": F.col("rows"), "bytes": F.col("bytes"), **more}.items()]
            for r in self.subs.groupBy("side", "bucket").agg(*sums).collect():
                for m in out:
                    out[m][r["side"]][r["bucket"]] = float(r[m])
            self._totals = out
        return self._totals

    def sizes(self) -> dict[int, float]:
        """Size of every bucket by weight and weight_mode, empty ones too."""
        of = self.totals()[self.p.weight]
        left, right = {"build": (0, 1), "probe": (1, 0)}.get(self.p.weight_mode, (1, 1))
        return {b: left * of["l"][b] + right * of["r"][b] for b in range(self.p.buckets)}

    def by_side(self) -> dict[int, tuple[float, float]] | None:
        """Sizes in each relation, where a node must stay within the mean of either."""
        of = self.totals()[self.p.weight]
        return {b: (of["l"][b], of["r"][b]) for b in range(self.p.buckets)} if self.p.weight_mode == "both_caps" else None

    def held(self, most: int | None = None) -> dict[int, dict[int, float]]:
        """What the nodes that hold most of a bucket have of it: `most` rows a bucket (None: all nodes, for reports). The same rows carry the
        buckets' totals, so one scan of the keys tells both."""
        p, sums = self.p, [f"{m}_{s}" for m in ("rows", "bytes") for s in "lr"]
        parts = [F.coalesce(F.sum(F.when(F.col("side") == c[-1], F.col(c[:-2]))), F.lit(0)).alias(c) for c in sums]
        cells = self.subs.groupBy("bucket", F.pmod("src", F.lit(p.nodes)).alias("src")).agg(*parts)
        whole = Window.partitionBy("bucket")
        size = F.col(f"{p.weight}_l") + F.col(f"{p.weight}_r")
        cells = cells.select("bucket", "src", size.alias("x"), F.row_number().over(whole.orderBy(F.desc(size), "src")).alias("place"), *[F.sum(c).over(whole).alias(c) for c in sums])
        out: dict[int, dict[int, float]] = {}
        totals = {m: {s: dict.fromkeys(range(p.buckets), 0.0) for s in "lr"} for m in ("rows", "bytes")}
        for r in cells.filter(F.col("place") <= (most or p.nodes)).collect():
            out.setdefault(r["bucket"], {})[r["src"]] = float(r["x"])
            for c in sums:
                totals[c[:-2]][c[-1]][r["bucket"]] = float(r[c])
        self._totals = totals
        return out

    def fragments(self) -> list[float]:
        """Load of each node before anything moves."""
        out = [0.0] * self.p.nodes
        for r in self.subs.groupBy(F.pmod("src", F.lit(self.p.nodes)).alias("src")).agg(F.sum(self.p.weight).alias("x")).collect():
            out[r["src"]] = float(r["x"])
        return out

    def bytes_of(self) -> dict[int, float]:
        of = self.totals()["bytes"]
        return {b: of["l"][b] + of["r"][b] for b in range(self.p.buckets)}

    def machine(self, base: Machine | None = None) -> Machine:
        """The cost model's machine with this join's own nodes, memory, rows of a relation and row width."""
        t = self.totals()
        rows, size = (sum(sum(of.values()) for of in t[m].values()) for m in ("rows", "bytes"))
        return replace(base or Machine(), nodes=self.p.nodes, memory=self.p.memory, rows=max(1, int(rows / 2)), tuple_bytes=max(1, round(size / max(rows, 1))))

    def joined(self, units: dict[int, tuple[int, int]], passes: dict[int, int] | None = None) -> DataFrame:
        """The join with every row at its bucket's unit, (node, number) by bucket; each unit is a partition. passes: over how many
        partitions a second hash of the key cuts a bucket's unit. For inner joins null keys are dropped first."""
        p, s, spark = self.p, self.sides, self.left.sparkSession
        first, parts = {}, 0
        for unit in sorted({*units.values(), *((n, 0) for n in range(p.nodes))}):
            first[unit] = parts
            parts += max((passes or {}).get(unit[0], 1), 1)
        rows = [(b, first[unit], (passes or {}).get(unit[0], 1)) for b, unit in sorted(units.items())]
        frame = spark.createDataFrame(rows, "bucket int, dest int, passes int")
        second = None
        sides = []
        for df, drops in ((self.left, s.how in ("inner", "right", "left_semi", "semi")), (self.right, s.how in ("inner", "left", "left_semi", "left_anti", "semi", "anti"))):
            df = df.filter(F.col("bucket").isNotNull()) if drops and not s.nullsafe else df
            if passes:
                second = F.xxhash64(*[hashing.normal_key(df, k) for k in s.on], F.lit(p.seed + 1))
            df = place.with_dest(df, frame if passes else frame.drop("passes"), parts, len(units) <= p.broadcast_rows, second)
            sides.append(place.to_node(df.drop("bucket", "src"), parts))
        # a unit over memory is one bucket that cannot be cut: a merge join spills where a hash table would not fit
        load: dict[tuple[int, int], float] = {}
        for b, size in self.bytes_of().items():
            if b in units:
                load[units[b]] = load.get(units[b], 0.0) + size / max((passes or {}).get(units[b][0], 1), 1)
        hint = "merge" if p.hint == "shuffle_hash" and max(load.values(), default=0.0) > 2 * p.memory else p.hint
        return joins.local(sides[0], sides[1], s.on, s.how, hint, s.nullsafe, s.extra)

    def run(self, plan: Plan) -> Run:
        plan.units = combine.pack(self.bytes_of(), plan.dest, self.p.memory)
        placed = self.joined(plan.units)
        return Run(placed.drop(place.NODE), plan, placed)


def interleave(sides: Sides, p: Params, assign_rule: str = "largest_first", sizes: str = "local", combine_first: bool = True, start: str = "zero", faithful: bool = False, order: dict[str, list[str]] | None = None) -> Run:
    """Spread every bucket evenly over the nodes, guess sizes from one node's share, assign whole (combined) buckets, collect, join.

    faithful runs the first move too; else its destinations are only measured, as a shuffle that the second one undoes gains nothing."""
    t = Tagged(sides, p)
    order = order or {}
    # what the first node gets of a sender's rows, scaled to all nodes, in the same scan as the sizes
    got = spread.share(F.col("rows"), F.lit(0), p.nodes, F.col("src") if start == "sender" else F.lit(0))
    totals = t.totals(guess=F.col(p.weight) * got / F.col("rows") * p.nodes)
    true = t.sizes()
    t.subs = spread.shares(t.subs, p.nodes, start)
    guess = {b: totals["guess"]["l"][b] + totals["guess"]["r"][b] for b in true} if sizes == "local" else true
    if faithful:
        for name in ("left", "right"):
            df = getattr(t, name)
            by = order.get(name) or [c for c, k in df.dtypes if c not in ("bucket", "src") and "map<" not in k]
            # null keys have no bucket and are dealt by themselves
            dealt = spread.cyclic(df, p.nodes, by, start).withColumnRenamed("spread", place.NODE)
            setattr(t, name, place.to_node(dealt, p.nodes).withColumn("src", F.col(place.NODE)).drop(place.NODE))
    rule = {"largest_first": assign.largest_first, "sorted_deal": assign.sorted_deal, "snake": lambda s, n: assign.sorted_deal(s, n, True)}[assign_rule]
    if combine_first:
        scale = p.tuple_bytes if p.weight == "rows" else 1
        # a unit must fit memory, and be small against a node's share, or whole units could not be dealt evenly
        cap = min(p.memory, sum(guess.values()) * scale / p.nodes / 4)
        units = combine.first_fit_decreasing({b: s * scale for b, s in guess.items()}, max(cap, 1))
        whole = {u: sum(guess[b] for b in unit) for u, unit in enumerate(units)}
        placed = rule(whole, p.nodes)
        dest = {b: placed[u] for u, unit in enumerate(units) for b in unit}
    else:
        dest = rule(guess, p.nodes)
    return t.run(Plan("interleave", "avoidance", t.subs, dest, sizes=true))


def _gated(t: Tagged, static: str, hot_sigma: float, rule: str, gate: str | None, sigma_min: float, machine) -> Run | None:
    """The join at its static homes, if the gate says that moving does not pay."""
    from . import advisor, costmodel

    p = t.p
    home, sizes = placement.static_homes(p.buckets, p.nodes, static, hot_sigma), t.sizes()
    if gate == "threshold":
        loads = [0.0] * p.nodes
        for b, s in sizes.items():
            loads[home[b]] += s
        stop = advisor.degree(loads) < sigma_min
    else:
        stop = gate == "model" and not costmodel.worth_moving(t.bytes_of(), home, assign.relocate(sizes, home, p.nodes, rule, t.by_side())[0], t.machine(machine))
    return t.run(Plan("relocate", "resolution", t.subs, home, home, sizes=sizes, gated=True)) if stop else None


def relocate(sides: Sides, p: Params, static: str = "mod", hot_sigma: float = 0.0, rule: str = "largest_first_skip", gate: str | None = "threshold", sigma_min: float = 0.2, machine=None, faithful: bool = False, sample: float | None = None) -> Run:
    """Every bucket to its fixed home, then only what overfills a node moves on. With a gate, nothing moves while skew is under
    sigma_min (threshold), or while moving costs more than it saves (model, on this join's own loads, nodes and memory).

    faithful really moves twice: buckets that stay and buckets that move on are joined apart, as a union would lose the placement. A key
    is in one bucket, so this holds for every type of join; null keys stay. sample: sizes for the gate come from this share of the rows
    first, and a join that it stops is never scanned whole for sizes."""
    if sample and gate:
        guess = _gated(Tagged(sides, p, sample), static, hot_sigma, rule, gate, sigma_min, machine)
        if guess is not None:
            return guess
    t = Tagged(sides, p)
    stopped = _gated(t, static, hot_sigma, rule, gate, sigma_min, machine)
    if stopped is not None:
        return stopped
    home, sizes = placement.static_homes(p.buckets, p.nodes, static, hot_sigma), t.sizes()
    dest, excess = assign.relocate(sizes, home, p.nodes, rule, t.by_side())
    plan = Plan("relocate", "resolution", t.subs, dest, home, excess, sizes=sizes)
    if not faithful:
        return t.run(plan)
    flag = F.coalesce(F.col("bucket").isin(*sorted(excess)), F.lit(False)) if excess else F.lit(False)
    kept, moved = (Tagged.__new__(Tagged) for _ in range(2))
    for part, cond in ((kept, ~flag), (moved, flag)):
        part.__dict__.update(t.__dict__)
        part.left, part.right = t.left.filter(cond), t.right.filter(cond)
    frame = placement.frame(t.left.sparkSession, home)
    # the surplus first goes home like everything else
    for name in ("left", "right"):
        df = place.to_node(place.with_dest(getattr(moved, name), frame, p.nodes, len(home) <= p.broadcast_rows), p.nodes)
        setattr(moved, name, df.drop(place.NODE))
    plan.units = combine.pack(t.bytes_of(), dest, p.memory)
    return Run(kept.joined(plan.units).unionByName(moved.joined(plan.units)).drop(place.NODE), plan)


def local_first(sides: Sides, p: Params, close_rule: str = "refuse", topk: int | None = None) -> Run:
    """Nothing moves until sizes are known; each bucket goes to the open node that holds most of it, so a row crosses once at most."""
    t = Tagged(sides, p)
    held = t.held(topk or p.holders)
    sizes = t.sizes()
    dest, fallback = assign.prefer_local(sizes, held, p.nodes, close_rule, by_side=t.by_side())
    return t.run(Plan("local_first", "avoidance", t.subs, dest, fallback=fallback, sizes=sizes))


def auto(sides: Sides, p: Params, rule: str = "paper", machine=None, static: str = "mod", hot_sigma: float = 0.0) -> Run:
    """The method that the advisor picks from the skew of the static placement and of the fragments, for this join's own nodes and sizes."""
    from . import advisor, baselines

    t = Tagged(sides, p)
    stats = advisor.stats_of(t, static, hot_sigma)
    choice = advisor.choose(stats, t.machine(machine), rule)
    if choice == "interleave":
        return interleave(sides, p)
    if choice == "local_first":
        return local_first(sides, p)
    if choice == "static":
        return baselines.static_buckets(sides, p, static, hot_sigma)
    return relocate(sides, p, static, hot_sigma, gate="threshold")


def chain(steps: list[tuple[DataFrame, list[str]]], p: Params, method=local_first) -> DataFrame:
    """Joins one relation after another, sizes measured anew at each step. steps: (relation, keys), the first with keys None."""
    out = steps[0][0]
    for df, on in steps[1:]:
        out = method(Sides(out, df, on), p).result
    return out


def replay(sides: Sides, p: Params, dest: dict[int, int]) -> Run:
    """The join by a placement of an earlier run (placement.stored) over as many buckets of the same hash."""
    t = Tagged(sides, p)
    return t.run(Plan("replay", "none", t.subs, dest, sizes=t.sizes()))


def split_hot(sides: Sides, p: Params, share: float | None = None) -> Run:
    """Keys with more than a share of a side's rows (a node's mean by default) are cut into salts, on the side where they are hot; the
    other side's rows of the key are copied to each salt. Where a key is hot on both, salts make a grid, and every pair meets once.

    A copied row may meet nobody under one salt; as a key that is hot on a side is present there, such a copy is never an unmatched row of
    the join, and outer joins drop it. Semi and anti joins take the right side's distinct keys, so only the left is cut. Hot keys
    number 2 / share at most, so their list is broadcast."""
    share = share or 1 / p.nodes
    on = sides.on
    left, right = relations.common_type(sides.left, sides.right, on)
    one_sided = joins.SEMI.get(sides.how, sides.how) in ("left_semi", "left_anti")

    def cuts(df: DataFrame, name: str) -> DataFrame:
        hot = directory.hot_keys(df, on, share).dropna(subset=on)
        total = df.select(F.count("*")).scalar()
        return hot.select(*on, F.least(F.lit(p.nodes), F.ceil(F.col("rows") / (total * share))).cast("int").alias(name))

    hot = cuts(left, "__sl").withColumn("__sr", F.lit(1)) if one_sided else cuts(left, "__sl").join(cuts(right, "__sr"), on, "full")
    hot = F.broadcast(hot.select(*on, F.coalesce("__sl", F.lit(1)).alias("__sl"), F.coalesce("__sr", F.lit(1)).alias("__sr")))

    def salted(df: DataFrame, mine: str, other: str, grid) -> DataFrame:
        plain = [F.col(f"`{c}`") for c, t in df.dtypes if "map<" not in t]
        own = F.pmod(F.xxhash64(*plain), F.coalesce(mine, F.lit(1)))
        out = df.join(hot, on, "left").withColumns({"__own": own, "__copy": F.coalesce(other, F.lit(1))})
        out = out.withColumn("__at", F.explode(F.sequence(F.lit(0), F.col("__copy") - 1)))
        return out.withColumns({"__salt": grid(F.col("__own"), F.col("__at")).cast("int"), f"{mine}_copied": F.col("__copy") > 1}).drop("__sl", "__sr", "__own", "__at", "__copy")

    left = salted(left, "__sl", "__sr", lambda i, j: i * F.coalesce("__sr", F.lit(1)) + j).withColumn("__here", F.lit(True))
    right = salted(right, "__sr", "__sl", lambda j, i: i * F.coalesce("__sr", F.lit(1)) + j).withColumn("__there", F.lit(True))
    run = local_first(replace(sides, left=left, right=right, on=[*on, "__salt"], shift="__salt"), replace(p, family="xx64"))
    out = run.result
    if not one_sided:
        lost = (F.col("__there").isNull() & F.col("__sl_copied")) | (F.col("__here").isNull() & F.col("__sr_copied"))
        out = out.filter(~F.coalesce(lost, F.lit(False)))
    run.result, run.plan.method = out.drop("__salt", "__here", "__there", "__sl_copied", "__sr_copied"), "split_hot"
    return run

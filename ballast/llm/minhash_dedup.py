"""Near-duplicate documents: one-permutation MinHash, optimal densification, banded buckets, star-shaped candidates.

A document is its set of distinct word shingles (64-bit hashes; A-Z as a-z; fewer words than a shingle has: the whole sequence).
Documents of equal sets fold into the smallest doc_id first. One permutation splits the hashes of a set over
bins and keeps the least of each; an empty bin copies a full one that a fixed random sequence of bins leads it to.
Bands of bins make buckets. A bucket's members are dealt into blocks, each a star around its smallest id, and the centres of a bucket's
blocks are a star too, so a bucket of n gives n - 1 pairs and no centre has more than a block's worth of partners a band. Candidates are
confirmed on the full sets. A bucket of three or more that then still holds several components is open: in small ones all pairs of members of
different components are compared, in others blocks of members meet in bounded matrix products, without a limit on their number. So the
components are those of a full comparison within every bucket, whatever the stars found.

Bands and rows follow from the least similarity: rows as many as `most_bands` bands allow while a pair at just that similarity shares no
bucket once in 1 / `miss` times. More rows keep pairs of half that similarity, such as documents with a passage in common, out of the buckets.

Defined results: null and empty texts have no shingles and link with nothing; null doc_ids link with nothing and stay; rows of one
doc_id are one document, of one of its texts; an empty table gives an empty result; other columns, whatever their names, are not read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored
from .components import components
from .embedding_dedup import star
from .wordhash import mix, word_hashes

BROADCAST_IDS = 1_000_000


@dataclass(frozen=True)
class Near:
    """shingle: words of one. percent: least similarity. miss: chance at most that a pair at that similarity meets in no bucket. most_bands: of
    the signature. star: members of a block of a bucket's stars, on average. small: members of an open bucket up to which pairs are made.
    block, load: members and shingles of a block of larger ones, on average."""

    shingle: int = 5
    percent: int = 80
    miss: float = 1e-5
    most_bands: int = 40
    star: int = 4_096
    small: int = 16
    block: int = 1_024
    load: int = 500_000

    def shape(self) -> tuple[int, int]:
        """Bands and rows."""
        needed = lambda rows: math.ceil(math.log(self.miss) / math.log1p(-min((self.percent / 100) ** rows, 1 - 1e-9)))
        rows = max((r for r in range(1, 17) if needed(r) <= self.most_bands), default=1)
        return max(1, needed(rows)), rows


def shingle_sets(texts, shingle: int):
    """The sorted distinct shingle hashes of each text of an Arrow string array, in order."""
    for _, h, counts in word_hashes(texts):
        n = len(h)
        rolled = np.zeros(n, np.uint64)
        for k in range(shingle):
            # the factor makes the order of words matter
            rolled[: n - k] = mix(rolled[: n - k] * np.uint64(3) + h[k:]) if n > k else rolled[: n - k]
        at = 0
        for c in counts.tolist():
            if c >= shingle:
                yield np.unique(rolled[at : at + c - shingle + 1])
            elif c:
                whole = np.array([c], np.uint64)
                for k in range(at, at + c):
                    whole = mix(whole * np.uint64(3) + h[k : k + 1])
                yield whole
            else:
                yield np.zeros(0, np.uint64)
            at += c


class Signer:
    """Signatures and band keys of sorted distinct hashes."""

    def __init__(self, bands: int, rows: int):
        self.bands, self.rows, self.bins = bands, rows, bands * rows
        self.paths = np.random.default_rng(5).integers(0, self.bins, size=(16 * self.bins, self.bins), dtype=np.int16)

    def signature(self, h: np.ndarray) -> np.ndarray:
        bins = ((h >> np.uint64(32)) * np.uint64(self.bins) >> np.uint64(32)).astype(np.int64)
        first = np.flatnonzero(np.diff(bins, prepend=-1))
        out, full = np.zeros(self.bins, np.uint64), np.zeros(self.bins, bool)
        out[bins[first]] = h[first]
        full[bins[first]] = True
        source = np.arange(self.bins)
        empty = np.flatnonzero(~full)
        for at in range(0, len(self.paths), 32):
            if not len(empty):
                break
            path = self.paths[at : at + 32, empty]
            hit = full[path]
            found = hit.any(axis=0)
            source[empty[found]] = path[hit.argmax(axis=0)[found], np.flatnonzero(found)]
            empty = empty[~found]
        source[empty] = bins[first[0]]
        return out[source]

    def keys(self, h: np.ndarray) -> np.ndarray:
        sig = self.signature(h).reshape(self.bands, self.rows)
        key = np.arange(self.bands, dtype=np.uint64)
        for k in range(self.rows):
            key = mix(key * np.uint64(3) + sig[:, k])
        return key


def signed(docs: DataFrame, how: Near) -> DataFrame:
    """doc_id, n (set size), f1, f2 (a 128-bit fingerprint of the set), keys (one a band)."""
    import pyarrow as pa

    names = ["doc_id", "n", "f1", "f2", "keys"]

    def run(batches):
        signer = Signer(*how.shape())
        for b in batches:
            for at in range(0, b.num_rows, 1024):
                part = b.slice(at, 1024)
                n, f1, f2, keys = [], [], [], []
                for h in shingle_sets(part.column(1), how.shingle):
                    n.append(len(h))
                    f1.append(int(mix(h).sum(dtype=np.uint64).view(np.int64)) if len(h) else 0)
                    f2.append(int(mix(h + np.uint64(0x632BE59BD9B4E019)).sum(dtype=np.uint64).view(np.int64)) if len(h) else 0)
                    keys.append(signer.keys(h).view(np.int64) if len(h) else None)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(n, pa.int64()), pa.array(f1, pa.int64()), pa.array(f2, pa.int64()), pa.array(keys, pa.list_(pa.int64()))], names=names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n long, f1 long, f2 long, keys array<long>")


def sets_of(docs: DataFrame, ids: DataFrame, shingle: int) -> DataFrame:
    """(id, set) of the documents that ids (id) names."""
    import pyarrow as pa

    ids = F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids
    some = docs.select(F.col("doc_id").cast("long").alias("id"), "text").join(ids, "id", "left_semi")

    def run(batches):
        for b in batches:
            for at in range(0, b.num_rows, 1024):
                part = b.slice(at, 1024)
                sets = [h.view(np.int64) for h in shingle_sets(part.column(1), shingle)]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sets, pa.list_(pa.int64()))], names=["id", "set"])

    return some.mapInArrow(run, "id long, set array<long>")


def confirmed(docs: DataFrame, pairs: DataFrame, how: Near) -> DataFrame:
    """Those pairs (a, b, distinct) whose full sets are similar enough."""
    ids = stored(pairs.select(F.col("a").alias("id")).unionAll(pairs.select(F.col("b").alias("id"))).distinct(), "ends")
    sets = stored(sets_of(docs, ids, how.shingle).dropDuplicates(["id"]), "sets")
    left = sets.select(F.col("id").alias("a"), F.col("set").alias("sa"))
    right = sets.select(F.col("id").alias("b"), F.col("set").alias("sb"))
    both = pairs.join(right, "b").join(left, "a")
    shared = F.size(F.array_intersect("sa", "sb")).cast("long")
    counted = both.select("a", "b", shared.alias("s"), (F.size("sa") + F.size("sb")).cast("long").alias("t"))
    return counted.filter(100 * F.col("s") >= how.percent * (F.col("t") - F.col("s"))).select("a", "b")


def common(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """How many hashes each set of the left shares with each of the right."""
    words, at = np.unique(np.concatenate([*left, *right]), return_inverse=True)
    n, m, cut = len(left), len(right), sum(map(len, left))
    row, col = np.repeat(np.arange(n), list(map(len, left))), np.repeat(np.arange(m), list(map(len, right)))
    a, b = at[:cut], at[cut:]
    fa, fb = np.bincount(a, minlength=len(words)), np.bincount(b, minlength=len(words))
    out = np.zeros((n, m), np.float32)
    # hashes in many sets: products of dense matrices
    often = np.flatnonzero(fa * fb * 64 > n * m)
    for i in range(0, len(often), 2048):
        place = np.full(len(words), -1)
        place[often[i : i + 2048]] = np.arange(len(often[i : i + 2048]))
        x, y = np.zeros((n, 2048), np.float32), np.zeros((m, 2048), np.float32)
        x[row[place[a] >= 0], place[a][place[a] >= 0]] = 1
        y[col[place[b] >= 0], place[b][place[b] >= 0]] = 1
        out += x @ y.T
    # the others: each set on the left that has one meets those on the right
    rare = fa * fb > 0
    rare[often] = False
    order = np.argsort(b, kind="stable")
    col, start = col[order], np.cumsum(fb) - fb
    mine = np.flatnonzero(rare[a])
    meet = np.cumsum(fb[a[mine]])
    flat = out.reshape(-1)
    lo = 0
    while lo < len(mine):
        hi = max(lo + 1, int(np.searchsorted(meet, (meet[lo - 1] if lo else 0) + 500_000, "right")))
        k, times = mine[lo:hi], fb[a[mine[lo:hi]]]
        step = np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)
        flat += np.bincount(np.repeat(row[k], times) * m + col[np.repeat(start[a[k]], times) + step], minlength=n * m)
        lo = hi
    return out


def unresolved(docs: DataFrame, crowded: DataFrame, comp: DataFrame, tried: DataFrame, how: Near) -> DataFrame:
    """Links (a, b) between components, of all pairs of members of a bucket, which keep the components of all such links."""
    # the star of a bucket of two is its only pair
    rows = crowded.filter("members > 2").join(comp, "id", "left").select("key", "id", "size", F.coalesce("component_id", "id").alias("comp"))
    parts = rows.groupBy("key", "comp").agg(F.count("*").alias("n"), F.sum("size").alias("w"), F.sum(F.xxhash64("id").cast("decimal(38,0)")).alias("s1"), F.sum(F.xxhash64("id", F.lit(1)).cast("decimal(38,0)")).alias("s2"))
    wide = parts.groupBy("key").agg(F.count("*").alias("comps"), F.max(F.struct("n", "w", "comp")).alias("core"), F.sum("n").alias("n"), F.sum("w").alias("w"), F.sum("s1").alias("s1"), F.sum("s2").alias("s2")).filter("comps > 1")
    # buckets of the same members are one
    wide = wide.groupBy("n", "w", "s1", "s2").agg(F.min_by(F.struct("key", "core"), "key").alias("one")).select("one.key", "one.core", "n", "w")
    open_ = stored(rows.join(wide, "key"), "open")
    few, many = open_.agg(F.count_if(F.col("n") <= how.small), F.count_if(F.col("n") > how.small)).first()
    found = docs.sparkSession.createDataFrame([], "a long, b long")
    if few:
        found = paired(docs, open_, tried, how)
    if many:
        found = found.unionAll(tiled(docs, open_, how))
    return stored(found, "confirmed")


def paired(docs: DataFrame, open_: DataFrame, tried: DataFrame, how: Near) -> DataFrame:
    """Links of open buckets of `small` members at most, by all their pairs that were not tried."""
    less = open_.filter(F.col("n") <= how.small).select("key", "id", "size", "comp")
    other = less.select("key", *[F.col(c).alias(f"{c}_2") for c in ("id", "size", "comp")])
    bound = 100 * F.least("size", "size_2") >= how.percent * F.greatest("size", "size_2")
    pairs = less.join(other, "key").filter((F.col("id") < F.col("id_2")) & (F.col("comp") != F.col("comp_2")) & bound).select(F.col("id").alias("a"), F.col("id_2").alias("b")).distinct()
    return confirmed(docs, stored(pairs.join(tried, ["a", "b"], "left_anti"), "candidates"), how)


def tiled(docs: DataFrame, open_: DataFrame, how: Near) -> DataFrame:
    """Links of larger open buckets: the members of a bucket's largest component meet the rest, and the rest meet one another, in blocks."""
    import pyarrow as pa

    big = open_.filter(F.col("n") > how.small).withColumn("cored", F.col("comp") == F.col("core.comp"))
    blocks = lambda n, w: F.greatest(F.lit(1), F.ceil(n / F.lit(how.block)), F.ceil(w / F.lit(how.load))).cast("int")
    rest_sizes = big.filter("not cored").groupBy("key").agg(F.min("size").alias("lo"), F.max("size").alias("hi"))
    big = big.join(rest_sizes, "key")
    big = big.filter(~F.col("cored") | ((100 * F.col("size") >= how.percent * F.col("lo")) & (100 * F.col("hi") >= how.percent * F.col("size"))))
    bc, bn = blocks(F.col("core.n"), F.col("core.w")), blocks(F.col("n") - F.col("core.n"), F.col("w") - F.col("core.w"))
    big = big.select("key", "id", "comp", "cored", bc.alias("bc"), bn.alias("bn"))
    big = big.withColumn("mine", F.pmod(F.xxhash64("id", F.lit(2)), F.when(F.col("cored"), F.col("bc")).otherwise(F.col("bn"))).cast("int"))
    mine, rest = F.col("mine"), big.filter("not cored")
    each = lambda c: F.explode(F.sequence(F.lit(0), F.col(c) - 1)).alias("x")
    side = F.when(F.col("x") == mine, 2).when(F.col("x") > mine, 0).otherwise(1)
    tiles = (
        rest.select("key", "id", "comp", "mine", each("bn")).select("key", "id", "comp", F.lit(False).alias("cored"), F.least("x", mine).alias("i"), F.greatest("x", mine).alias("j"), side.alias("side"))
        .unionAll(rest.select("key", "id", "comp", "mine", each("bc")).select("key", "id", "comp", F.lit(True), "x", "mine", F.lit(1)))
        .unionAll(big.filter("cored").select("key", "id", "comp", "mine", each("bn")).select("key", "id", "comp", F.lit(True), "mine", "x", F.lit(0)))
    )
    sets = stored(sets_of(docs, stored(big.select("id").distinct(), "ends"), how.shingle).dropDuplicates(["id"]), "sets")

    def compare(table):
        ids, comps, sides = (np.array(table.column(c).to_pylist(), dtype=np.int64) for c in ("id", "comp", "side"))
        left, right = np.flatnonzero(sides != 1), np.flatnonzero(sides != 0)
        pairs = []
        if len(left) and len(right):
            held = [x.values.to_numpy() for x in table.column("set")]
            sizes = np.array([len(x) for x in held])
            for at in range(0, len(left), how.block):
                for to in range(0, len(right), how.block):
                    a, b = left[at : at + how.block], right[to : to + how.block]
                    s = common([held[k] for k in a], [held[k] for k in b]).astype(np.int64)
                    hit = (100 * s >= how.percent * (sizes[a][:, None] + sizes[b][None, :] - s)) & (comps[a][:, None] != comps[b][None, :])
                    pairs += star(hit, ids[a], ids[b])
        x, y = zip(*pairs) if pairs else ((), ())
        return pa.table([pa.array(x, pa.int64()), pa.array(y, pa.int64())], names=["a", "b"])

    return tiles.join(sets, "id").groupBy("key", "cored", "i", "j").applyInArrow(compare, "a long, b long")


def stars(groups: DataFrame, how: Near) -> DataFrame:
    """Buckets of two or more sets: key, members, block, id, size. groups: first, n, keys."""
    bands = stored(groups.select(F.col("first").alias("id"), F.col("n").alias("size"), F.explode("keys").alias("key")).distinct(), "bands")
    shared = bands.groupBy("key").agg(F.count("*").alias("members")).filter("members > 1")
    block = F.pmod(F.xxhash64("id"), F.ceil(F.col("members") / F.lit(how.star))).cast("int")
    return bands.join(shared, "key").select("key", "members", block.alias("block"), "id", "size")


def deduplicated(docs: DataFrame, how: Near = Near()) -> DataFrame:
    """docs (doc_id, text) -> a row per row: doc_id, n_shingles, component_id, kept."""
    marks = stored(signed(docs, how), "signatures")
    real = marks.filter("n > 0 and doc_id is not null")
    # equal sets have equal keys
    groups = stored(real.groupBy("n", "f1", "f2").agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("last"), F.first("keys").alias("keys")), "groups")
    crowded = stored(stars(groups, how), "buckets")
    blocks = crowded.groupBy("key", "block").agg(F.min(F.struct("id", "size")).alias("c"))
    inner = crowded.join(blocks, ["key", "block"]).select("id", "size", "c")
    outer = blocks.join(blocks.groupBy("key").agg(F.min("c").alias("top")), "key").select("c.id", "c.size", F.col("top").alias("c"))
    # the smaller set over the larger bounds the similarity
    near = inner.unionAll(outer).filter((F.col("id") > F.col("c.id")) & (100 * F.least("size", F.col("c.size")) >= how.percent * F.greatest("size", F.col("c.size"))))
    pairs = stored(near.select(F.col("c.id").alias("a"), F.col("id").alias("b")).distinct(), "candidates")
    links = stored(confirmed(docs, pairs, how), "confirmed")
    comp = stored(components(links), "components")
    more = unresolved(docs, crowded, comp, pairs, how)
    if more.limit(1).count():
        comp = stored(components(links.unionAll(more)), "components")
    copied = groups.filter("first <> last").select("n", "f1", "f2", "first")
    out = marks.join(copied, ["n", "f1", "f2"], "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("first", "doc_id").alias("id"))
    out = out.join(comp, "id", "left").select("doc_id", "n_shingles", F.coalesce("component_id", "id").alias("component_id"))
    out = out.withColumn("component_id", F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id")))
    return out.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))


def without_copies(docs: DataFrame, how: Near = Near()) -> DataFrame:
    """docs without the documents that a smaller doc_id stands for; all columns."""
    gone = stored(deduplicated(docs.select("doc_id", "text"), how).filter("not kept").select("doc_id").distinct(), "copies")
    gone = F.broadcast(gone) if gone.count() <= BROADCAST_IDS else gone
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)

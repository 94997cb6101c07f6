"""Near-duplicate embeddings: spherical k-means cells, blocked cosine products, one representative a group.

Exact copies fold into one vector with a count first. Cells are the nearest of k centroids, fitted on a bounded
sample; k grows with the number of vectors. A vector within half the angle of its centroid is of the cell's core. Two vectors of a core link
for certain (the triangle inequality), so these links are counted, not compared: a large group of near copies costs no pairs.

What is compared, in bounded matrix products and each pair once:
- a core with the vectors within one and a half times the angle of its centroid, as no other can link with it;
- the others with one another, by blocks of neighbouring cells. An owner of cell c lies on c's side of the bisector between c and
  another vector's centroid, so a vector farther from it than the chord of the angle has no partner there; it is sent once to each block
  that holds a cell this leaves.
So no link can be lost, whatever the centroids, and there is no limit on cells, partners or visits. Where vectors have no structure in many
dimensions no bound can exclude a block, and the products grow with the square of the input (in single precision; what comes near the limit is
decided in double). Pairs are counted and folded to one link a vector in place.

Defined results: vectors that are null, zero, of another length than most, or hold null or non-finite components link with
nothing; equal vectors link; repeated rows are counted as others; an empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored
from .components import components


@dataclass(frozen=True)
class Cells:
    """cosine: least of a link. sample: most vectors to fit centroids on. per_cell: vectors a cell should hold on average.
    most: centroids at most. per_block: cells in a block of neighbours, on average. left, right: vectors on the sides of a product.
    rounds: of k-means."""

    cosine: float = 0.9
    sample: int = 16_384
    per_cell: int = 256
    most: int = 4_096
    per_block: int = 16
    left: int = 4_096
    right: int = 16_384
    rounds: int = 8


def centroids(x: np.ndarray, k: int, rounds: int, seed: int = 11) -> np.ndarray:
    """Spherical k-means of unit rows."""
    rng = np.random.default_rng(seed)
    c = x[rng.permutation(len(x))[:k]].copy()
    for _ in range(rounds):
        near = np.concatenate([(x[i : i + 2048] @ c.T).argmax(axis=1) for i in range(0, len(x), 2048)])
        total = np.zeros_like(c)
        np.add.at(total, near, x)
        size = np.linalg.norm(total, axis=1)
        c = np.where(size[:, None] > 1e-12, total / np.maximum(size, 1e-12)[:, None], c)
    return c


def _unit(col) -> np.ndarray:
    """Rows of unit length in double precision."""
    if hasattr(col, "combine_chunks"):
        col = col.combine_chunks()
    flat = col.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    x = flat.reshape(len(col), -1) if len(col) else np.zeros((0, 1))
    x = x / np.abs(x).max(axis=1, initial=0.0, keepdims=True) if len(col) else x  # so that no square overflows
    return x / np.linalg.norm(x, axis=1)[:, None]


CORE, REST = 0, 1
#: What a vector is to the products of a target: on the left (a core), on the right (a guest), or on both sides (the others' owners).
LEFT, RIGHT, BOTH = 0, 1, 2


def cells(sample: np.ndarray, n: int, how: Cells) -> tuple[np.ndarray, np.ndarray]:
    """Centroids, sorted by the block of neighbours that each is in, and the first centroid of every block."""
    k = int(min(how.most, max(1, n // how.per_cell), len(sample)))
    c = centroids(sample, k, how.rounds)
    groups = centroids(c, max(1, k // how.per_block), how.rounds)
    block = (c @ groups.T).argmax(axis=1)
    order = np.argsort(block, kind="stable")
    return c[order], np.flatnonzero(np.diff(block[order], prepend=-1))


def links(vectors: DataFrame, how: Cells = Cells()) -> tuple[DataFrame, DataFrame]:
    """vectors (vec_id, embedding, copies), finite, non-zero, of one length and distinct -> (counts: vec_id, n_links, of partners with
    their copies), (star links: a, b, which keep the components of all links)."""
    import pyarrow as pa

    n = vectors.count()
    spark = vectors.sparkSession
    if not n:
        return spark.createDataFrame([], "vec_id long, n_links long"), spark.createDataFrame([], "a long, b long")
    picked = vectors.orderBy(F.xxhash64("vec_id"), "vec_id").limit(how.sample).select("embedding").toArrow()
    shared = spark.sparkContext.broadcast(cells(_unit(picked.column(0)), n, how))  # `most` rows at most
    angle = float(np.arccos(how.cosine))
    chord = 2 * np.sin(angle / 2) + 1e-9
    of_core, to_core = np.cos(angle / 2 - 1e-7), np.cos(min(1.5 * angle + 1e-7, np.pi))

    def deal(batches):
        c, first = shared.value
        block_of = np.repeat(np.arange(len(first)), np.diff(first, append=len(c)))
        for b in batches:
            for at in range(0, b.num_rows, 512):
                part = b.slice(at, 512)
                u = _unit(part.column(1))
                everyone = np.arange(len(u))
                dots = u @ c.T
                own = dots.argmax(axis=1)
                best = dots[everyone, own]
                core, mine = best >= of_core, block_of[own]
                # guests of cores: of all that are near enough, but a core meets those of lower cells only, and its own not at all
                near = dots >= to_core
                near &= ~core[:, None] | (np.arange(len(c)) < own[:, None])
                gr, gc = np.nonzero(near)
                # guests of blocks: the others, in lower blocks where the bisector leaves a cell
                gap = np.sqrt(np.maximum(2 - 2 * (c[own] @ c.T), 0))
                allowed = np.logical_or.reduceat((best[:, None] - dots) <= chord * gap + 1e-9, first, axis=1)
                allowed &= ~core[:, None] & (np.arange(len(first)) < mine[:, None])
                br, bc = np.nonzero(allowed)
                rows = np.concatenate([everyone, gr, br])
                kind = np.concatenate([np.where(core, CORE, REST), np.full(len(gr), CORE), np.full(len(br), REST)])
                target = np.concatenate([np.where(core, own, mine), gc, bc])
                role = np.concatenate([np.where(core, LEFT, BOTH), np.full(len(gr) + len(br), RIGHT)])
                taken = part.take(pa.array(rows))
                cols = [pa.array(x, pa.int32()) for x in (kind, target, role)]
                yield pa.RecordBatch.from_arrays([*cols, taken.column(0), taken.column(1), taken.column(2)], names=["kind", "target", "role", "vec_id", "embedding", "copies"])

    kinds = f"kind int, target int, role int, vec_id long, embedding {vectors.schema['embedding'].dataType.simpleString()}, copies long"
    dealt = stored(vectors.select("vec_id", "embedding", "copies").mapInArrow(deal, kinds), "cells")
    # cores: known links, counted and not compared
    cores = dealt.filter(F.col("role") == LEFT).groupBy("target").agg(F.sum("copies").alias("n"), F.min("vec_id").alias("first"))
    in_core = dealt.filter(F.col("role") == LEFT).select("target", "vec_id", "copies").join(F.broadcast(cores), "target")  # `most` rows at most
    core_counts = in_core.select("vec_id", (F.col("n") - F.col("copies")).alias("n_links"))
    core_links = in_core.filter("vec_id <> first").select(F.col("vec_id").alias("a"), F.col("first").alias("b"))
    # products: the left side of a target in parts, the right side in wider ones, every part with every part
    parts = lambda role, size: F.ceil(F.count_if(F.col("role").isin(role, BOTH)) / F.lit(size)).cast("int")
    sizes = dealt.groupBy("kind", "target").agg(parts(LEFT, how.left).alias("nl"), parts(RIGHT, how.right).alias("nr")).filter("nl > 0 and nr > 0")
    sized = dealt.join(F.broadcast(sizes), ["kind", "target"])  # two rows a centroid at most
    each = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    part = lambda n: F.pmod(F.xxhash64("vec_id"), F.col(n)).cast("int")
    cols = ["kind", "target", "role", "vec_id", "embedding", "copies"]
    tiles = (
        sized.filter(F.col("role") != RIGHT).select(*cols, F.lit(True).alias("is_left"), part("nl").alias("i"), each("nr").alias("j"))
        .unionAll(sized.filter(F.col("role") != LEFT).select(*cols, F.lit(False), each("nl"), part("nr")))
    )

    def compare(table):
        is_left = table.column("is_left").combine_chunks().to_numpy(zero_copy_only=False)
        role, ids, copies = (table.column(c).combine_chunks().to_numpy(zero_copy_only=False) for c in ("role", "vec_id", "copies"))
        u = _unit(table.column("embedding"))
        single = u.astype(np.float32)
        off = 1e-5 + 1.2e-7 * u.shape[1]  # more than single precision can be
        a, b = np.flatnonzero(is_left), np.flatnonzero(~is_left)
        counts, pairs, back = [], [], np.zeros(len(b), dtype=np.int64)
        turned = single[b].T
        for at in range(0, len(a) if len(b) else 0, 256):
            mine = a[at : at + 256]
            dots = single[mine] @ turned
            x, y = np.nonzero(dots >= how.cosine - off)
            close = np.flatnonzero(dots[x, y] < how.cosine + off)
            keep = ids[mine[x]] != ids[b[y]]
            keep[close] &= np.einsum("ij,ij->i", u[mine[x[close]]], u[b[y[close]]]) >= how.cosine
            x, y = x[keep], y[keep]
            if len(x):
                got = np.bincount(x, weights=copies[b[y]], minlength=len(mine)).astype(np.int64)
                counts += [p for p in zip(ids[mine].tolist(), got.tolist()) if p[1]]
                # owners of the block count their pairs as rows; guests and those of cores count them here
                back += np.bincount(y, weights=copies[mine[x]], minlength=len(b)).astype(np.int64)
                pairs += folded(ids[mine[x]], ids[b[y]])
        counts += [p for p, r in zip(zip(ids[b].tolist(), back.tolist()), role[b].tolist()) if p[1] and r == RIGHT]
        x, y = zip(*(counts + pairs)) if counts or pairs else ((), ())
        return pa.table([pa.array(x, pa.int64()), pa.array(y, pa.int64()), pa.array([False] * len(counts) + [True] * len(pairs), pa.bool_())], names=["x", "y", "is_link"])

    found = stored(tiles.groupBy("kind", "target", "i", "j").applyInArrow(compare, "x long, y long, is_link boolean"), "tiles")
    counts = found.filter("not is_link").select(F.col("x").alias("vec_id"), F.col("y").alias("n_links")).unionAll(core_counts)
    return counts.groupBy("vec_id").agg(F.sum("n_links").alias("n_links")), found.filter("is_link").select(F.col("x").alias("a"), F.col("y").alias("b")).unionAll(core_links)


def star(hit: np.ndarray, left: np.ndarray, right: np.ndarray) -> list[tuple[int, int]]:
    """Links that keep the components of a block's pairs: each member to the smallest it reaches here."""
    rows, cols = np.nonzero(hit)
    return folded(left[rows], right[cols])


def folded(x: np.ndarray, y: np.ndarray) -> list[tuple[int, int]]:
    """The same for pairs of ids."""
    if not len(x):
        return []
    names, at = np.unique(np.concatenate([x, y]), return_inverse=True)
    a, b = at[: len(x)], at[len(x) :]
    mark = np.arange(len(names))
    while True:
        low = np.minimum(mark[a], mark[b])
        new = mark.copy()
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        new = new[new]
        if (new == mark).all():
            break
        mark = new
    return [(int(names[i]), int(names[m])) for i, m in enumerate(mark) if i != m]


def deduplicated(embeddings: DataFrame, how: Cells = Cells()) -> DataFrame:
    """embeddings (vec_id, embedding) -> a row per vector: vec_id, n_links, component_id, kept."""
    df = embeddings.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding")
    whole = F.coalesce(F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))), F.lit(False))
    alive = whole & F.coalesce(F.exists("embedding", lambda x: x != 0), F.lit(False)) & F.col("vec_id").isNotNull()
    df = df.withColumns({"alive": alive, "width": F.size("embedding")})
    widths = df.filter("alive").groupBy("width").count().orderBy(F.desc("count"), "width").limit(1).collect()
    width = widths[0]["width"] if widths else 0
    df = df.withColumn("alive", F.col("alive") & (F.col("width") == width))
    # exact copies fold into the smallest id
    groups = df.filter("alive").groupBy("embedding").agg(F.min("vec_id").alias("first"), F.count("*").alias("copies"))
    groups = stored(groups, "vectors")
    counts, pairs = links(groups.select(F.col("first").alias("vec_id"), "embedding", "copies"), how)
    found = counts.withColumnRenamed("vec_id", "first").join(components(pairs).withColumnRenamed("id", "first"), "first", "full")
    named = groups.join(found, "first", "left").select("embedding", "first", (F.coalesce("n_links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component_id", "first").alias("component_id"))
    # single vectors find their group by id; only copies are joined by value
    singles = named.drop("embedding")
    copied = groups.filter("copies > 1").select("embedding", F.col("first").alias("group_first"))
    owners = df.join(copied, df["alive"] & (df["embedding"] == copied["embedding"]), "left").select("vec_id", "alive", F.when(F.col("alive"), F.coalesce("group_first", "vec_id")).alias("first"))
    out = owners.join(singles, "first", "left")
    final = out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
    return final.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))

"""Katz backoff language model over words: Good-Turing discounts, exactly normalised backoff weights, partitioned tables.

The corpus is stored as chunks: the distinct words of some documents (64-bit hashes, sorted) and their tokens as
positions in that list. Everything global is a lookup: a chunk sends its distinct keys (words, n-grams or contexts, sorted by
hash, so that the leading bits name the bucket), one task a bucket adds up what all chunks sent, and the answer goes back in the same
order. A key comes once a chunk however often it occurs, so no word, however common, loads one task. A chunk sends one row to each bucket
it has keys for, until in a large corpus a row holds a single key, as in any grouping by key. Answers are stored in some thousand folders at
most, sorted by chunk within, so that a task reads the row groups of its chunk.

Order 1: counts of words. For each further order: counts of n-grams, then per context the number of tokens, the discounted
count and the lower-order probability of the words seen after it, each n-gram being told by the one chunk that owns it. A token's
probability is then found by recursion: discounted if its n-gram was seen, else the context's weight times the probability in the
shorter context.

Unseen words share one class, so the probabilities of all known words and that class sum to one in every context: what the
discounts leave is never under `least` of a count, and the seen words share the rest.

Defined results: null and empty texts are the end token alone; null doc_ids are kept; repeated rows count each; without
training rows every token has probability one for the one class; an empty table gives an empty result.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import freed, made, stored, work_dir
from .token_files import _store, decode_ranks, encode_ranks
from .wordhash import mix, word_hashes

#: Tokens of a chunk that are worked on at once.
BLOCK = 1 << 17
END, START = np.uint64(0x5851F42D4C957F2D), np.uint64(0x14057B7EF767814F)


@dataclass(frozen=True)
class Katz:
    """order: of the n-grams. cutoff: counts over it are not discounted. chunk: tokens. bucket: keys a task adds up, about. folders: of
    answers at most. least: see above."""

    order: int = 3
    cutoff: int = 5
    chunk: int = 2_000_000
    bucket: int = 2_000_000
    folders: int = 4_096
    least: float = 0.5


def _shut(keys: np.ndarray) -> bytes:
    """Sorted keys as differences, byte by byte, which compresses."""
    return np.diff(keys, prepend=np.uint64(0)).view(np.uint8).reshape(-1, 8).T.tobytes()


def _open(raw: bytes) -> np.ndarray:
    return np.cumsum(np.frombuffer(raw, np.uint8).reshape(8, -1).T.copy().view("<u8").reshape(-1), dtype=np.uint64)


def _distinct(keys: np.ndarray, first: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct keys, and each key's place among them, or where each comes first. As numpy's unique, in half its memory: places
    take 32 bits, and what is sorted is dropped as soon as it is used."""
    order = np.argsort(keys, kind="stable").astype(np.int32)
    ranked = keys[order]
    new = np.ones(len(keys), dtype=bool)
    np.not_equal(ranked[1:], ranked[:-1], out=new[1:])
    found = ranked[new]
    del ranked
    if first:
        return found, order[new]
    place = np.cumsum(new, dtype=np.int32)
    place -= 1
    out = np.empty(len(keys), dtype=np.int32)
    out[order] = place
    return found, out


def _rows(batches):
    """A batch's rows one by one, as each is large."""
    for b in batches:
        for i in range(b.num_rows):
            yield b.slice(i, 1).to_pylist()[0]


def chunks(docs: DataFrame, train: Column, how: Katz) -> DataFrame:
    """The stored corpus: chunk, words, control and data (tokens, in rank code), and for each document its id, tokens and whether it trains."""
    import pyarrow as pa

    df = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.coalesce(train, F.lit(True)).alias("train"))
    names = ["chunk", "words", "control", "data", "doc_ids", "lengths", "trains"]

    def shut(part: int, k: int, hashes: list, ids: list, lengths: list, trains: list):
        h = np.concatenate(hashes)
        hashes.clear()
        words, inverse = _distinct(h)
        del h
        counts = np.bincount(inverse, minlength=len(words))
        # positions by falling frequency take fewest bytes
        order = np.argsort(-counts, kind="stable")
        rank = np.empty(len(order), dtype=np.uint32)
        rank[order] = np.arange(len(order), dtype=np.uint32)
        control, data = encode_ranks(rank[inverse])
        # the words go by rank; sorting them again gives both orders
        cols = [pa.array([(part << 24) + k], pa.int64()), *[pa.array([x], pa.binary()) for x in (words[order].tobytes(), control, data)]]
        return pa.RecordBatch.from_arrays([*cols, pa.array([ids], pa.list_(pa.int64())), pa.array([lengths], pa.list_(pa.int64())), pa.array([trains], pa.list_(pa.bool_()))], names=names)

    def run(batches):
        from pyspark import TaskContext

        part, k = TaskContext.get().partitionId(), 0
        hashes, ids, lengths, trains, size = [], [], [], [], 0
        for b in batches:
            for at, h, counts in word_hashes(b.column(1)):
                n = len(counts)
                stops = np.cumsum(counts)
                hashes.append(np.insert(h, stops, END))  # one end after each document
                ids += b.column(0).slice(at, n).to_pylist()
                trains += b.column(2).slice(at, n).to_pylist()
                lengths += (counts + 1).tolist()
                size += len(h) + n
                if size >= how.chunk:
                    yield shut(part, k, hashes, ids, lengths, trains)
                    hashes, ids, lengths, trains, size, k = [], [], [], [], 0, k + 1
        if ids:
            yield shut(part, k, hashes, ids, lengths, trains)

    kind = "chunk long, words binary, control binary, data binary, doc_ids array<long>, lengths array<long>, trains array<boolean>"
    return stored(df.mapInArrow(run, kind), "lm-corpus", compression="zstd")


class Chunk:
    """One chunk open: tokens as hashes, training marks, and n-gram keys of each order."""

    def __init__(self, row: dict):
        words = np.frombuffer(row["words"], "<u8")
        self.lengths = np.array(row["lengths"], dtype=np.int64)
        n = int(self.lengths.sum())
        self.tokens = words[decode_ranks(np.frombuffer(row["control"], np.uint8), np.frombuffer(row["data"], np.uint8), n)]
        self.train = np.repeat(np.array(row["trains"], dtype=bool), self.lengths)
        self.starts = np.cumsum(self.lengths) - self.lengths
        self.ids = row["doc_ids"]

    def before(self, k: int) -> np.ndarray:
        """The token k places earlier in the document."""
        out = np.full(len(self.tokens), START)
        out[k:] = self.tokens[: len(out) - k] if k else self.tokens
        for j in range(k):
            out[self.starts[self.lengths > j] + j] = START
        return out

    def grams(self, order: int) -> np.ndarray:
        """Keys of the n-grams that end at each token; order 0: all one."""
        return self._folded(np.zeros(len(self.tokens), np.uint64), range(order))

    def contexts(self, order: int) -> np.ndarray:
        """Keys of the order - 1 tokens before each token."""
        return self._folded(np.full(len(self.tokens), np.uint64(order)), range(1, order))

    def _folded(self, key: np.ndarray, places: range) -> np.ndarray:
        for k in places:
            before = self.before(k)
            for at in range(0, len(key), BLOCK):
                part = key[at : at + BLOCK]
                part[:] = mix(part * np.uint64(3) + before[at : at + BLOCK])
        return key


def _discounts(counted: dict[int, int], cutoff: int) -> np.ndarray:
    """Factors of counts 1 to cutoff by Good and Turing as Katz has it, from the counts of counts. Where these give no factors between
    0 and 1 (a group of copies lifts one of them), they are smoothed by a line through their logarithms; where that does not fall fast
    enough, an absolute discount is taken."""
    n = np.array([0.0, *[counted.get(r, 0) for r in range(1, cutoff + 2)]])
    r = np.arange(1, cutoff + 2)

    def factors(n: np.ndarray) -> np.ndarray | None:
        top = (cutoff + 1) * n[cutoff + 1] / n[1]
        if top >= 1:
            return None
        d = (r[1:] * n[2:] / (r[:-1] * n[1:-1]) - top) / (1 - top)
        return np.concatenate([[1.0], d]) if ((d > 0) & (d < 1)).all() else None

    if (n[1:] > 0).all():
        found = factors(n)
        if found is None:
            slope, level = np.polyfit(np.log(r), np.log(n[1:]), 1)
            found = factors(np.concatenate([[0.0], np.exp(level + slope * np.log(r))]))
        if found is not None:
            return found
    cut = min(n[1] / (n[1] + 2 * n[2]), 0.9) if n[1] else 0.1
    return np.concatenate([[1.0], (r[:-1] - cut) / r[:-1]])


def _discounted(counts: np.ndarray, d: np.ndarray) -> np.ndarray:
    return counts * np.where(counts < len(d), d[np.minimum(counts, len(d) - 1)], 1.0)


class Tables:
    """Answers to lookups, stored by chunk, and what was learned of each order."""

    def __init__(self, corpus: DataFrame, how: Katz, tokens: int, held: int):
        self.corpus, self.how, self.spark = corpus, how, corpus.sparkSession
        self.folders = max(1, min(how.folders, held // 4))
        self.bits = max(1, int(np.ceil(np.log2(max(2, tokens / how.bucket)))) + 1)
        self.paths: dict[str, str] = {}
        self.known: dict = {}

    def answers(self) -> Answers:
        return Answers(dict(self.paths), dict(self.known), self.how, self.folders)

    def rows(self) -> DataFrame:
        """Chunks, and the folder of each one's answers."""
        return self.corpus.withColumn("folder", F.pmod(F.xxhash64("chunk"), F.lit(self.folders)).cast("int"))

    def lookup(self, name: str, ask, add) -> dict[int, float]:
        """ask(chunk, answers) -> sorted keys and payload arrays; add(keys, payloads, starts) -> answer arrays, told back, and facts
        (key, value) that are summed over all buckets. Returns the facts."""
        import pyarrow as pa

        bits, answers = self.bits, self.answers()
        kinds = "chunk long, bucket int, keys binary, payload array<binary>"

        def split(batches):
            for row in _rows(batches):
                keys, payload = ask(Chunk(row), answers.of(row["chunk"], row["folder"]))
                bucket = (keys >> np.uint64(64 - bits)).astype(np.int64)
                cuts = np.flatnonzero(np.diff(bucket, prepend=-1, append=1 << bits))
                spans = list(zip(cuts[:-1].tolist(), cuts[1:].tolist()))
                if spans:
                    cols = [[row["chunk"]] * len(spans), [int(bucket[s]) for s, _ in spans], [_shut(keys[s:e]) for s, e in spans], [[p[s:e].tobytes() for p in payload] for s, e in spans]]
                    del keys, payload, bucket
                    yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int32()), pa.array(cols[2], pa.binary()), pa.array(cols[3], pa.list_(pa.binary()))], names=["chunk", "bucket", "keys", "payload"])

        def reduce(table):
            rows = sorted(table.to_pylist(), key=lambda r: r["chunk"])
            parts = [_open(r["keys"]) for r in rows]
            all_keys = np.concatenate(parts)
            keys, first, inverse = np.unique(all_keys, return_index=True, return_inverse=True)
            payload = [b"".join(r["payload"][i] for r in rows) for i in range(len(rows[0]["payload"]))]
            told, facts = add(len(keys), inverse, first, payload)
            ends = np.cumsum([len(p) for p in parts])
            out = [{"chunk": r["chunk"], "bucket": r["bucket"], "told": [t[e - len(p) : e].tobytes() for t in told], "fact": None, "n": None} for r, p, e in zip(rows, parts, ends)]
            out += [{"chunk": -1, "bucket": rows[0]["bucket"], "told": None, "fact": int(k), "n": float(v)} for k, v in facts.items()]
            return pa.Table.from_pylist(out, schema=pa.schema([("chunk", pa.int64()), ("bucket", pa.int32()), ("told", pa.list_(pa.binary())), ("fact", pa.int64()), ("n", pa.float64())]))

        asked = self.rows().mapInArrow(split, kinds)
        told = asked.groupBy("bucket").applyInArrow(reduce, "chunk long, bucket int, told array<binary>, fact long, n double")
        self.paths[name] = path = made(f"{work_dir(self.spark)}/lm-{name}-{uuid.uuid4().hex}")
        # by a hash, as chunks are numbered by task
        placed = told.withColumn("folder", F.pmod(F.xxhash64("chunk"), F.lit(self.folders)).cast("int")).repartition(self.folders, "folder")
        sized = placed.sortWithinPartitions("folder", "chunk", "bucket").write.option("parquet.block.size", 8 << 20).option("compression", "zstd")
        sized.partitionBy("folder").parquet(path)
        facts = self.spark.read.schema("chunk long, fact long, n double").parquet(path).filter("chunk = -1")
        out = {r["fact"]: r["n"] for r in facts.groupBy("fact").agg(F.sum("n").alias("n")).collect()}
        del asked, told, placed, sized, facts
        freed(self.spark)
        return out


@dataclass
class Answers:
    """What a chunk was told, read from its part of the stored answers."""

    paths: dict[str, str]
    known: dict
    how: Katz
    folders: int
    chunk: int = 0
    folder: int = 0

    def of(self, chunk: int, folder: int) -> Answers:
        return Answers(self.paths, self.known, self.how, self.folders, chunk, folder)

    def get(self, name: str, *kinds: str) -> list[np.ndarray]:
        import pyarrow.compute as pc
        import pyarrow.parquet as pq

        fs, top = _store(self.paths[name])
        from pyarrow.fs import FileSelector

        files = sorted(f.path for f in fs.get_file_info(FileSelector(f"{top}/folder={self.folder}")) if f.path.endswith(".parquet"))
        rows = []
        for f in files:
            with fs.open_input_file(f) as source:
                table = pq.ParquetFile(source)
                at = table.schema_arrow.names.index("chunk")
                for k in range(table.num_row_groups):
                    span = table.metadata.row_group(k).column(at).statistics
                    if span is None or not span.has_min_max or span.min <= self.chunk <= span.max:
                        part = table.read_row_group(k, columns=["chunk", "bucket", "told"])
                        rows += part.filter(pc.equal(part.column("chunk"), self.chunk)).to_pylist()
        rows.sort(key=lambda r: r["bucket"])
        return [np.frombuffer(b"".join(r["told"][i] for r in rows), kind) for i, kind in enumerate(kinds)]

    def probability(self, c: Chunk, order: int) -> np.ndarray:
        """P(token | order - 1 tokens before), at each token of the chunk."""
        if order == 1:
            _, inverse = _distinct(c.tokens)
            (counts,) = self.get("count1", "<i8")
            facts = self.known[1]
            p = np.where(counts > 0, _discounted(counts, facts["d"]) * facts["scale"], facts["unseen"])
            return p[inverse]
        out = self.probability(c, order - 1)
        counts = self.counts(c, order)
        _, inverse = _distinct(c.contexts(order))
        told = self.get(f"weight{order}", "<f8", "<f8", "<f8")
        for at in range(0, len(out), BLOCK):
            part = slice(at, at + BLOCK)
            lower, (total, kept, below) = out[part], (x[inverse[part]] for x in told)
            left = np.maximum(1 - kept / np.maximum(total, 1), self.how.least / (total + 1))
            held = (1 - left) * _discounted(counts[part], self.known[order]["d"]) / np.maximum(kept, 1e-300)
            backed = left / np.maximum(1 - below, 1e-12) * lower
            out[part] = np.where(total > 0, np.where(counts[part] > 0, held, backed), lower)
        return out

    def counts(self, c: Chunk, order: int) -> np.ndarray:
        _, inverse = _distinct(c.grams(order))
        counts, _ = self.get(f"count{order}", "<i8", "?")
        return counts[inverse]


def _ask_counts(order: int):
    def ask(c: Chunk, _: Answers):
        keys = c.tokens if order == 1 else c.grams(order)
        grams, inverse = _distinct(keys)
        return grams, [np.bincount(inverse[c.train], minlength=len(grams)).astype("<i4")]

    return ask


def _add_counts(order: int, cutoff: int):
    def add(n: int, inverse: np.ndarray, first: np.ndarray, payload: list):
        counts = np.bincount(inverse, weights=np.frombuffer(payload[0], "<i4"), minlength=n).astype("<i8")
        owner = np.zeros(len(inverse), dtype=bool)
        owner[first] = True
        low = np.bincount(counts[counts <= cutoff + 1], minlength=cutoff + 2)
        # facts: number of keys by count; -1 all tokens, -2 all types, -3 tokens of counts over the cutoff
        facts = {r: low[r] for r in range(1, cutoff + 2)} | {-1: counts.sum(), -2: (counts > 0).sum(), -3: counts[counts > cutoff].sum()}
        told = [counts[inverse]] if order == 1 else [counts[inverse], owner]
        return told, facts

    return add


def _ask_weights(order: int):
    def ask(c: Chunk, answers: Answers):
        at = _distinct(c.grams(order), first=True)[1]
        counts, owner = answers.get(f"count{order}", "<i8", "?")
        mine = np.flatnonzero(owner & (counts > 0))
        at, counts = at[mine], counts[mine]
        lower = answers.probability(c, order - 1)[at]
        contexts, place = _distinct(c.contexts(order))
        where = place[at]
        sums = [counts.astype(float), _discounted(counts, answers.known[order]["d"]), lower]
        return contexts, [np.bincount(where, weights=s, minlength=len(contexts)) for s in sums]

    return ask


def _add_sums(n: int, inverse: np.ndarray, first: np.ndarray, payload: list):
    return [np.bincount(inverse, weights=np.frombuffer(p, "<f8"), minlength=n)[inverse] for p in payload], {}


def fit(docs: DataFrame, train: Column, how: Katz = Katz()) -> Tables:
    corpus = chunks(docs, train, how)
    tokens, held = corpus.select(F.coalesce(F.sum(F.aggregate("lengths", F.lit(0).cast("long"), lambda s, x: s + x)), F.lit(0)), F.count("*")).first()
    tables = Tables(corpus, how, tokens, held)
    for order in range(1, how.order + 1):
        facts = tables.lookup(f"count{order}", _ask_counts(order), _add_counts(order, how.cutoff)) if tokens else {}
        total, types = facts.get(-1, 0.0), facts.get(-2, 0.0)
        d = _discounts({int(r): int(v) for r, v in facts.items() if r > 0}, how.cutoff)
        known = {"d": d, "N": total, "V": types}
        if order == 1:
            kept = facts.get(-3, 0.0) + sum(r * facts.get(r, 0.0) * d[r] for r in range(1, how.cutoff + 1))
            unseen = max(1 - kept / total, how.least / (total + 1)) if total else 1.0
            known |= {"unseen": unseen, "scale": (1 - unseen) / kept if kept else 0.0}
        tables.known[order] = known
        if order > 1 and tokens:
            tables.lookup(f"weight{order}", _ask_weights(order), _add_sums)
    return tables


def scored(tables: Tables) -> DataFrame:
    """A row per document: doc_id, trains, n_tokens, n_known, train_tokens, base_score, score (log10 of the text)."""
    import pyarrow as pa

    answers = tables.answers()

    def run(batches):
        for row in _rows(batches):
            c, a = Chunk(row), answers.of(row["chunk"], row["folder"])
            _, inverse = _distinct(c.tokens)
            (counts,) = a.get("count1", "<i8")
            n, v, docs = a.known[1]["N"], a.known[1]["V"], len(c.lengths)
            doc = np.repeat(np.arange(docs), c.lengths)
            base = np.bincount(doc, weights=np.log10((counts + 0.5) / (n + 0.5 * (v + 1)))[inverse], minlength=docs)
            known = np.bincount(doc, weights=(counts > 0)[inverse], minlength=docs).astype(np.int64)
            del inverse, doc
            p = a.probability(c, a.how.order)
            score = np.bincount(np.repeat(np.arange(docs), c.lengths), weights=np.log10(p, out=p), minlength=docs)
            cols = [pa.array(row["doc_ids"], pa.int64()), pa.array(row["trains"], pa.bool_()), pa.array(c.lengths), pa.array(known), pa.array(np.full(docs, int(n))), pa.array(base), pa.array(score)]
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "trains", "n_tokens", "n_known", "train_tokens", "base_score", "score"])

    return tables.rows().mapInArrow(run, "doc_id long, trains boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")

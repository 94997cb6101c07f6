"""Token files: frequency-ranked ids in byte-aligned variable-length code with separate control bytes.

An id is replaced by its rank by frequency, so that the commonest take one byte. Four ranks share a control byte of four
2-bit lengths (1 to 4 bytes less one); control bytes stand before the data bytes of a block. Decoding looks the control
bytes up in a table of lengths and gathers the data bytes, all in numpy.

A set of files is a folder with `ranks` (the ids in rank order, little-endian unsigned 32-bit) and one file a shard,
shards in ascending doc_id order (nulls first). A shard is a run of blocks:
`BLK1`, documents u32, ids u32, data bytes u32, doc_ids i64 each, null flags u8 each, lengths u32 each, control bytes, data.
A document is never divided over blocks. Each attempt of a task writes a file of its own name; the manifest, a table
that Spark commits, names those that count.

Defined results: a null or empty text is its end id alone; documents of equal or null doc_ids stand in the order of a hash of their ids, and
are dealt over shards by it too; an empty table gives an empty manifest.
"""

from __future__ import annotations

import struct
import uuid

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored, work_dir
from .tokens import tokenized

HEAD = struct.Struct("<4sIII")
BLOCK_IDS = 1 << 20
#: Ids of a shard at most, on average, and at least where the session's partitions would make more shards.
MOST_IDS, LEAST_IDS = 1 << 26, 1 << 18
#: For each control byte, the lengths of its four numbers.
LENGTHS = 1 + ((np.arange(256)[:, None] >> np.array([0, 2, 4, 6])) & 3)


def encode_ranks(ranks: np.ndarray) -> tuple[bytes, bytes]:
    """Control bytes and data bytes."""
    n = len(ranks)
    codes = (ranks > 0xFF).astype(np.uint8) + (ranks > 0xFFFF) + (ranks > 0xFFFFFF)
    four = np.zeros(-(-n // 4) * 4, dtype=np.uint8)
    four[:n] = codes
    control = (four.reshape(-1, 4) << np.array([0, 2, 4, 6], dtype=np.uint8)).sum(axis=1, dtype=np.uint8)
    wide = ranks.astype("<u4").view(np.uint8).reshape(-1, 4)
    return control.tobytes(), wide[np.arange(4) <= codes[:, None]].tobytes()


def decode_ranks(control: np.ndarray, data: np.ndarray, n: int) -> np.ndarray:
    lengths = LENGTHS[control].reshape(-1)[:n]
    at = np.cumsum(lengths) - lengths
    out = data[at].astype(np.uint32)
    for k in (1, 2, 3):
        more = np.flatnonzero(lengths > k)
        out[more] |= data[at[more] + k].astype(np.uint32) << np.uint32(8 * k)
    return out


def block(doc_ids: list, lengths: list[int], ranks: np.ndarray) -> bytes:
    control, data = encode_ranks(ranks)
    ids = np.array([0 if d is None else d for d in doc_ids], dtype="<i8").tobytes()
    nulls = np.array([d is None for d in doc_ids], dtype=np.uint8).tobytes()
    return b"".join([HEAD.pack(b"BLK1", len(doc_ids), len(ranks), len(data)), ids, nulls, np.array(lengths, dtype="<u4").tobytes(), control, data])


def blocks(stream):
    """(doc_ids, lengths, ranks) of each block of an open file."""
    while head := stream.read(HEAD.size):
        magic, docs, n, size = HEAD.unpack(head)
        if magic != b"BLK1":
            raise ValueError("not a block of a token file")
        ids, nulls = np.frombuffer(stream.read(8 * docs), "<i8"), np.frombuffer(stream.read(docs), np.uint8)
        lengths = np.frombuffer(stream.read(4 * docs), "<u4")
        control = np.frombuffer(stream.read(-(-n // 4)), np.uint8)
        ranks = decode_ranks(control, np.frombuffer(stream.read(size), np.uint8), n)
        yield [None if x else int(d) for d, x in zip(ids, nulls)], lengths, ranks


def _numbers(raw: list[bytes], lengths: list[int]) -> np.ndarray:
    """Ids of some documents, whatever width they are kept in."""
    joined, n = b"".join(raw), sum(lengths)
    return np.frombuffer(joined, f"<u{len(joined) // n}" if n else "<u4")


def _store(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else "file://" + uri)


def write(docs: DataFrame, folder: str | None = None, end_id: int = 0, vocabulary: str | None = None) -> DataFrame:
    """Writes the files and returns the manifest: shard, path, docs, ids, a row per file."""
    import pyarrow as pa

    spark = docs.sparkSession
    folder = folder or f"{work_dir(spark)}/tokens-{uuid.uuid4().hex}"
    raw = tokenized(docs.select("doc_id", "text"), end_id, vocabulary, ["doc_id"]).select(F.col("row.doc_id").cast("long").alias("doc_id"), "n_tokens", "ids")
    # ids stay as narrow as the vocabulary allows until they are ranked
    ids = stored(raw, "ids", compression="zstd")

    def count(batches):
        total = np.zeros(0, dtype=np.int64)
        for b in batches:
            for at in range(0, b.num_rows, 256):
                n = np.bincount(_numbers(b.column(1).slice(at, 256).to_pylist(), b.column(0).slice(at, 256).to_pylist()), minlength=len(total))
                n[: len(total)] += total
                total = n
        seen = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(seen, pa.int64()), pa.array(total[seen], pa.int64())], names=["id", "n"])

    counts = ids.select("n_tokens", "ids").mapInArrow(count, "id long, n long").groupBy("id").agg(F.sum("n").alias("n"))
    listed = sorted(counts.collect(), key=lambda r: (-r["n"], r["id"]))  # at most one row an id of the vocabulary
    order = np.array([r["id"] for r in listed], dtype="<u4")
    rank = np.zeros(int(order.max()) + 1 if len(order) else 1, dtype=np.uint32)
    rank[order] = np.arange(len(order), dtype=np.uint32)
    fs, top = _store(folder)
    fs.create_dir(top)
    with fs.open_output_stream(f"{top}/ranks") as f:
        f.write(order.tobytes())

    def save(batches):
        from pyspark import TaskContext

        shard, fs_top, stream, docs_n, ids_n = TaskContext.get().partitionId(), None, None, 0, 0
        name = f"shard-{shard:06d}-{uuid.uuid4().hex}.bvt"
        held: list[tuple] = []
        size = 0

        def flush():
            nonlocal stream, fs_top, docs_n, ids_n, held, size
            if not held:
                return
            if stream is None:
                fs_top = _store(folder)
                stream = fs_top[0].open_output_stream(f"{fs_top[1]}/{name}")
            joined = _numbers([x for _, _, x in held], [n for _, n, _ in held])
            stream.write(block([d for d, _, _ in held], [n for _, n, _ in held], rank[joined]))
            docs_n, ids_n, held, size = docs_n + len(held), ids_n + len(joined), [], 0

        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                for one in zip(*[c.to_pylist() for c in part.columns]):
                    held.append(one)
                    size += one[1]
                    if size >= BLOCK_IDS:
                        flush()
        flush()
        if stream is not None:
            stream.close()
            yield pa.RecordBatch.from_pylist([{"shard": shard, "path": f"{folder}/{name}", "docs": docs_n, "ids": ids_n}], schema=pa.schema([("shard", pa.int32()), ("path", pa.string()), ("docs", pa.int64()), ("ids", pa.int64())]))

    total = sum(r["n"] for r in listed)
    parts = max(1, -(-total // MOST_IDS), min(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-total // LEAST_IDS)))
    order_by = [F.col("doc_id").asc_nulls_first(), F.col("tie")]
    placed = ids.withColumn("tie", F.xxhash64("ids")).repartitionByRange(parts, *order_by).sortWithinPartitions(*order_by).drop("tie")
    return stored(placed.mapInArrow(save, "shard int, path string, docs long, ids long"), "manifest")


def read(manifest: DataFrame) -> DataFrame:
    """doc_id, start, ids (little-endian unsigned 32-bit) of every document, decoded from the files."""
    import pyarrow as pa

    # a running sum over the files, of which there are as many as partitions wrote them
    from_start = manifest.selectExpr("path", "coalesce(sum(ids) over (order by shard rows between unbounded preceding and 1 preceding), 0) as base")

    def load(batches):
        order: dict[str, np.ndarray] = {}
        for b in batches:
            for row in b.to_pylist():
                folder = row["path"].rpartition("/")[0]
                fs, path = _store(row["path"])
                if folder not in order:
                    with fs.open_input_stream(path.rpartition("/")[0] + "/ranks") as f:
                        order[folder] = np.frombuffer(f.read(), "<u4")
                at = row["base"]
                with fs.open_input_stream(path) as f:
                    for doc_ids, lengths, ranks in blocks(f):
                        raw, ends = order[folder][ranks].tobytes(), np.cumsum(lengths, dtype=np.int64)
                        starts = ends - lengths
                        texts = [raw[4 * s : 4 * e] for s, e in zip(starts.tolist(), ends.tolist())]
                        yield pa.RecordBatch.from_arrays([pa.array(doc_ids, pa.int64()), pa.array(starts + at, pa.int64()), pa.array(texts, pa.binary())], names=["doc_id", "start", "ids"])
                        at += int(ends[-1])

    files = max(1, manifest.count())
    return from_start.repartition(files, "path").mapInArrow(load, "doc_id long, start long, ids binary")

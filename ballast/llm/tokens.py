"""Token ids of whole texts by the tokenizers library, through a cache of what stands between spaces.

A byte-level tokenizer of the GPT-2 kind never joins a space that a non-space follows with what precedes it, so a
text may be cut before every such space and the pieces looked up one by one: the ids are those of the whole text. Where the
tokenizer splits by the pattern of GPT-2 itself, ASCII letters, digits, marks and line ends are cut from each other too, so that a word is one
piece whatever follows it.
Texts stay Arrow buffers: pieces are offsets into them, each different piece of a run of texts is looked up once, and Arrow gathers the ids.
"""

from __future__ import annotations

import json
import os
import string

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ident

#: White space: 1 for a byte that is one, 2 for a byte that begins a longer one; and the longer ones, three bytes as a number, the third 0 where there are two.
_WHITE = [c.encode() for c in map(chr, range(0x3001)) if c.isspace()]
_BEGINS = np.zeros(256, dtype=np.uint8)
for _c in _WHITE:
    _BEGINS[_c[0]] = 1 if len(_c) == 1 else 2
_LONGER = np.array([int.from_bytes(c.ljust(3, b"\0"), "big") for c in _WHITE if len(c) > 1])
#: Kinds of bytes that GPT-2's pattern never joins with each other: 1 letters, 2 digits, 3 marks, 4 white space. All others are 0, the space, which goes
#: with what follows, the apostrophe, which may go with letters, and whatever is not ASCII among them; nothing is cut beside those.
_KINDS = np.zeros(256, dtype=np.uint8)
for _k, _set in enumerate((string.ascii_letters, string.digits, string.punctuation.replace("'", ""), "\t\n\v\f\r"), 1):
    _KINDS[list(_set.encode())] = _k
#: Bytes of text that are cut at once (a longer text is a run of its own), pieces that are looked up at once, bytes of a piece that is worth caching, and
#: pieces that the tokenizer gets at once.
RUN, WINDOW, CACHED, NEW = 1 << 22, 1 << 20, 64, 256
_ENCODERS: dict[tuple, Encoder] = {}


def default_vocabulary() -> str:
    from ballast import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class Encoder:
    """Encodes texts to little-endian unsigned ids, of 16 bits where the vocabulary allows it. Two generations of cached pieces bound its memory."""

    def __init__(self, path: str, entries: int = 250_000):
        from tokenizers import Tokenizer

        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core; threads would each keep memory of their own
        self.model = Tokenizer.from_file(path)
        self.model.encode_special_tokens = True  # names of special tokens in a text are ordinary text
        self.model.model._resize_cache(0)  # the caches here ask for each piece once, so one inside would be filled and seldom hit
        self.entries, self.young, self.old = entries, {}, {}
        split = json.loads(self.model.pre_tokenizer.__getstate__()) if self.model.pre_tokenizer else {}
        self.fine = split.get("type") == "ByteLevel" and split.get("use_regex", True) and not split.get("add_prefix_space") and not self.model.normalizer
        # bytes of each id: a byte-level vocabulary writes each byte as one character
        self.kind = np.dtype("<u2" if self.model.get_vocab_size(with_added_tokens=True) <= 1 << 16 else "<u4")
        self.widths = np.zeros(self.model.get_vocab_size(with_added_tokens=True), dtype=np.int64)
        for token, i in self.model.get_vocab(with_added_tokens=True).items():
            self.widths[i] = len(token)

    @staticmethod
    def shared(path: str) -> Encoder:
        if path not in _ENCODERS:
            _ENCODERS[path] = Encoder(path)
        return _ENCODERS[path]

    def _ids(self, texts: list[str]) -> list[np.ndarray]:
        return [np.asarray(e.ids, dtype=self.kind) for e in self.model.encode_batch_fast(texts, add_special_tokens=False)]

    def _known(self, pieces: list[bytes]) -> list[bytes]:
        """The ids of different pieces."""
        if len(self.young) > self.entries:
            self.old, self.young = self.young, {}
        young, old = self.young, self.old
        out = list(map(young.get, pieces))
        spaced, plain, others = [], [], []
        for i in [i for i, x in enumerate(out) if x is None]:
            p = pieces[i]
            if x := old.get(p):
                out[i] = young[p] = x
                continue
            text = p.decode()
            if text[0] == " " and not text[1:2].isspace() and len(text) > 1:
                spaced.append((i, p, text))
            elif self.fine and not text[0].isspace() and not text[-1].isspace():
                plain.append((i, p, text))
            else:
                others.append((i, p, text))
        for some, between in ((spaced, ""), (plain, "\n")):
            for at in range(0, len(some), NEW):
                numbers, part, texts = zip(*some[at : at + NEW])
                for i, p, x in zip(numbers, part, self._joined(part, texts, between)):
                    out[i] = x
                    if len(p) <= CACHED:
                        young[p] = x
        for (i, p, _), x in zip(others, self._ids([text for _, _, text in others])):
            out[i] = x.tobytes()
            if len(p) <= CACHED:
                young[p] = out[i]
        return out

    def _joined(self, pieces: tuple[bytes, ...], texts: tuple[str, ...], between: str) -> list[bytes]:
        """One run over pieces that begin with a space, or else have a line end between them; ids are dealt to the pieces by the bytes that they stand for."""
        ids = self._ids([between.join(texts)])[0]
        sizes = np.fromiter(map(len, pieces), np.int64, len(pieces))
        ends, after = np.cumsum(sizes + len(between)) - len(between), np.cumsum(self.widths[ids])
        starts, stops = (np.searchsorted(after, x, "right") * self.kind.itemsize for x in (ends - sizes, ends))
        raw = ids.tobytes()
        return [raw[a:b] for a, b in zip(starts.tolist(), stops.tolist())]

    def encode(self, texts: pa.Array) -> list[bytes]:
        offsets, data = _buffers(texts)
        out, at = [], 0
        while at < len(texts):
            to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + RUN, "right")) - 1)
            out += self._encode(data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at])
            at = to
        return out

    def _encode(self, data: np.ndarray, offsets: np.ndarray) -> list[bytes]:
        begins = beginnings(data, offsets, self.fine)
        bounds = np.searchsorted(begins, offsets)  # of the texts, in pieces
        begins = np.append(begins, len(data))
        raws, ends = [b""], [np.zeros(1, dtype=np.int64)]
        for at in range(0, len(begins) - 1, WINDOW):
            part = begins[at : at + WINDOW + 1]
            pieces = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(part) - 1, [None, pa.py_buffer(part), pa.py_buffer(data)]).dictionary_encode()
            found = pa.array(self._known(pieces.dictionary.to_numpy(zero_copy_only=False).tolist()), pa.large_binary()).take(pieces.indices)
            stops, raw = _buffers(found)
            ends.append(stops[1:] - stops[0] + ends[-1][-1])
            raws.append(raw[stops[0] : stops[-1]].tobytes())
        raw, ends = b"".join(raws), np.concatenate(ends)[bounds].tolist()
        return [raw[a:b] for a, b in zip(ends, ends[1:])]


def _buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Offsets and bytes of a column of texts or bytes without nulls."""
    column = column.cast(pa.large_binary())
    _, offsets, data = column.buffers()
    if not len(column):
        return np.zeros(1, dtype=np.int64), np.zeros(0, dtype=np.uint8)
    return np.frombuffer(offsets, np.int64, len(column) + 1, 8 * column.offset), np.frombuffer(data or b"", np.uint8)


def beginnings(data: np.ndarray, offsets: np.ndarray, fine: bool) -> np.ndarray:
    """Where the pieces of texts begin that fill data: with each text that is not empty, at each space that a non-space of its text follows, and if fine wherever kinds of bytes part."""
    mark, full = data == 32, offsets[1:] > offsets[:-1]
    mark[offsets[1:][full] - 1] = False
    spaces = np.flatnonzero(mark)
    white = _BEGINS[data[spaces + 1]]
    if len(unsure := spaces[white == 2]):
        a, b, c = (data[np.minimum(unsure + k, len(data) - 1)].astype(np.int64) for k in (1, 2, 3))
        white[white == 2] = np.isin(a << 16 | b << 8 | np.where(a < 0xE0, 0, c), _LONGER)
    mark[spaces[white == 1]] = False
    if fine:
        kinds = _KINDS[data]
        sure = (kinds > 0) & (kinds < 4)
        # white space goes with more of it before it, but for the last one before a non-space
        alone = (kinds[:-1] == 4) & sure[1:]
        alone[(offsets[1:] - 1)[full & (offsets[1:] < len(data))]] = False
        mark[:-1] |= alone
        mark[1:] |= alone | (sure[:-1] & (kinds[1:] > 0) & (kinds[1:] != kinds[:-1]))
    mark[offsets[:-1][full]] = True
    return np.flatnonzero(mark)


def encoded(batches, column: int, end_id: int, path: str):
    """For parts of Arrow batches: the part, the ids of each row's text with the end id as bytes, and their type, Encoder.kind."""
    encoder = Encoder.shared(path)
    tail = np.asarray([end_id], dtype=encoder.kind).tobytes()
    for b in batches:
        for at in range(0, b.num_rows, 1024):
            part = b.slice(at, 1024)
            yield part, [x + tail for x in encoder.encode(part.column(column))], encoder.kind


def with_text(docs: DataFrame, keep: list[str] | None) -> DataFrame:
    """The columns to keep (all by default) in struct `row`, and the text, empty for null."""
    row = F.struct(*[F.col(ident(c)) for c in (docs.columns if keep is None else keep)]).alias("row")
    return docs.select(row, F.coalesce("text", F.lit("")).alias("t"))


def tokenized(docs: DataFrame, end_id: int, vocabulary: str | None = None, keep: list[str] | None = None) -> DataFrame:
    """The columns to keep in struct `row`, n_tokens, and ids: the whole text's ids (null text: none) and the end id, little-endian."""
    path, df = vocabulary or default_vocabulary(), with_text(docs, keep)
    kind = df.select("row", F.lit(0).cast("long").alias("n_tokens"), F.lit(b"").alias("ids")).schema

    def run(batches):
        for part, ids, dtype in encoded(batches, 1, end_id, path):
            n = [len(x) // dtype.itemsize for x in ids]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(n, pa.int64()), pa.array(ids, pa.binary())], names=["row", "n_tokens", "ids"])

    return df.mapInArrow(run, kind)

"""The ids of cut texts are those of whole texts, and the tokenizer gets a word once whatever follows it."""

from __future__ import annotations

import json
import random

import numpy as np
import pyarrow as pa
import pytest
from tokenizers import Tokenizer

from ballast.llm import tokens

WHITE = [chr(c) for c in range(0x3001) if chr(c).isspace()]
ATOMS = [*WHITE, *" " * 40, "  ", "\n", "\n\n", "\r\n", "'", "''", "'s", "'t", "'LL", "don't", "it's", "a", "b", "The", "foo", "Straße", "é", "ü", "日本", "。", "，", "🙂", "1", "23", "½", "²", "٣"]
ATOMS += [".", ",", "!", "...", '"', "“", "”", "—", "-", "_", "<|endoftext|>", "$$$", "é", "́", "ª", "​", "\x00", "\x7f", "ﬁ", "x" * 70]
#: A pattern that joins marks with letters and with line ends, which GPT-2's does not.
JOINING = r"[^\r\n\p{L}\p{N}]?\p{L}+|\p{N}{1,3}| ?[^\s\p{L}\p{N}]+[\r\n]*|\s*[\r\n]+|\s+(?!\S)|\s+"


@pytest.fixture(scope="module")
def joining(tmp_path_factory):
    with open(tokens.default_vocabulary()) as f:
        all_ = json.load(f)
    byte_level = all_["pre_tokenizer"] | {"use_regex": False}
    all_["pre_tokenizer"] = {"type": "Sequence", "pretokenizers": [{"type": "Split", "pattern": {"Regex": JOINING}, "behavior": "Isolated", "invert": False}, byte_level]}
    path = tmp_path_factory.mktemp("vocabulary") / "joining.json"
    path.write_text(json.dumps(all_))
    return str(path)


@pytest.mark.parametrize("run, window, new", [(1, 1, 1), (40, 3, 2), (1 << 22, 1 << 20, 256)])
@pytest.mark.parametrize("kind", ["gpt2", "joining"])
def test_ids_of_whole_texts(kind, run, window, new, joining, monkeypatch):
    for name, value in (("RUN", run), ("WINDOW", window), ("NEW", new)):
        monkeypatch.setattr(tokens, name, value)
    path = joining if kind == "joining" else tokens.default_vocabulary()
    rng = random.Random(f"{kind} {run}")
    texts = ["".join(rng.choice(ATOMS) for _ in range(rng.randrange(14))) for _ in range(3000)]
    whole = Tokenizer.from_file(path)
    whole.encode_special_tokens = True
    want = [np.asarray(e.ids, dtype="<u2").tobytes() for e in whole.encode_batch(texts, add_special_tokens=False)]
    encoder = tokens.Encoder(path, entries=200)
    assert encoder.fine == (kind == "gpt2")
    assert encoder.encode(pa.array(texts)) == want
    assert encoder.encode(pa.array(texts, pa.large_string())[7:]) == want[7:]
    assert encoder.encode(pa.array([], pa.string())) == []


class Counting:
    def __init__(self, model):
        self.model, self.characters = model, 0

    def encode_batch_fast(self, texts, **how):
        self.characters += sum(map(len, texts))
        return self.model.encode_batch_fast(texts, **how)


def test_words_are_learnt_once(monkeypatch):
    """3,000 different words with marks, of 300 words: the tokenizer gets little more than the words."""
    path = tokens.default_vocabulary()
    encoder = tokens.Encoder(path)
    monkeypatch.setitem(tokens._ENCODERS, path, encoder)
    encoder.model = Counting(encoder.model)
    rng = random.Random(1)
    words = ["".join(rng.choices("abcdefghij", k=8)) for _ in range(300)]
    text = "".join(f" {w}{mark}" for mark in (".", ",", ";", ":", "!", "?", "...", ".)", '"', ".\nThe") for w in words)
    batch = pa.RecordBatch.from_arrays([pa.array([text])], names=["t"])
    ((_, (ids,), kind),) = list(tokens.encoded([batch], 0, 0, path))
    assert np.frombuffer(ids, kind).tolist() == [*Tokenizer.from_file(path).encode(text, add_special_tokens=False).ids, 0]
    assert encoder.model.characters < 2 * sum(len(w) + 1 for w in words) < len(text) / 5

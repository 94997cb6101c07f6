"""Queries that SQL cannot express, against brute force on the smallest tables."""

from __future__ import annotations

import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from ballast.llm import katz, packing, queries, token_files
from ballast.llm.minhash_dedup import Signer
from ballast.llm.tokens import default_vocabulary
from ballast.llm.wordhash import word_hashes

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


@pytest.fixture(scope="module")
def texts(spark, sf):
    return {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}


@pytest.fixture(scope="module")
def ids(texts):
    from tokenizers import Tokenizer

    model = Tokenizer.from_file(default_vocabulary())
    keys = sorted(texts)
    return {k: np.array(e.ids, dtype="<u4") for k, e in zip(keys, model.encode_batch([texts[k] for k in keys], add_special_tokens=False))}


def shingles(text: str, k: int) -> frozenset:
    w = WORD.findall(text.translate(LOWER))
    return frozenset(tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))) if w else frozenset()


def components(sets: dict[int, frozenset], percent: int) -> dict[int, int]:
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    keys = sorted(sets)
    for n, a in enumerate(keys):
        for b in keys[n + 1 :]:
            if sets[a] and sets[b] and 100 * min(len(sets[a]), len(sets[b])) >= percent * max(len(sets[a]), len(sets[b])):
                shared = len(sets[a] & sets[b])
                if 100 * shared >= percent * (len(sets[a]) + len(sets[b]) - shared):
                    x, y = sorted((root(a), root(b)))
                    parent[y] = x
    return {i: root(i) for i in sets}


def test_minhash(spark, sf, texts):
    sets = {i: shingles(t, 3) for i, t in texts.items()}
    want = components(sets, 85)
    got = queries.op1_minhash_dedup(spark, sf).collect()
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in got} == {i: (len(sets[i]), want[i], want[i] == i) for i in sets}


def test_chains_and_hot_buckets(spark):
    """Copies that drift, link by link, stay one component; so does a large group of near copies."""
    from ballast.llm import minhash_dedup

    base = [f"w{i}" for i in range(200)]
    rows, words = [], list(base)
    for k in range(12):
        words = words[:]
        words[k * 15] = f"x{k}"
        rows.append((k, " ".join(words)))
    rows += [(100 + k, " ".join([*[f"v{i}" for i in range(150)], f"tail{k}"])) for k in range(80)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = components({i: shingles(t, 5) for i, t in rows}, 80)
    got = {r["doc_id"]: r["component_id"] for r in minhash_dedup.deduplicated(docs).collect()}
    assert got == want and set(want.values()) == {0, 100}


def test_template_family_hides_pairs(spark):
    """Form letters that differ in most slots, and a few true pairs among them that share no bucket's centre."""
    from ballast.llm import minhash_dedup

    rng, fixed = np.random.default_rng(3), " ".join(f"f{i}" for i in range(200))
    slots = rng.integers(0, 6, (4000, 20))
    near = slots[7::100].copy()
    for v in near:
        v[rng.permutation(20)[:4]] += 6
    rows = [(k, " ".join([fixed, *[f"a{i} s{i}v{x} b{i}" for i, x in enumerate(v)]])) for k, v in enumerate([*slots, *near])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in minhash_dedup.deduplicated(docs, minhash_dedup.Near(shingle=3, percent=85)).collect()}
    # a pair that is similar enough agrees in more than 10 slots
    v = np.concatenate([slots, near])
    agree = sum((c[:, None] == c[None, :]).astype(np.int8) for c in v.T)
    want = {i: i for i, _ in rows}
    for i, j in np.argwhere(np.triu(agree > 10, 1)).tolist():
        a, b = shingles(rows[i][1], 3), shingles(rows[j][1], 3)
        if 100 * len(a & b) >= 85 * len(a | b):
            low, high = sorted((want[i], want[j]))
            want = {k: low if c == high else c for k, c in want.items()}
    assert got == want and all(want[4000 + k] != 4000 + k for k in range(40))


def test_common_counts():
    from ballast.llm.minhash_dedup import common

    rng = np.random.default_rng(5)
    sets = [np.unique(np.concatenate([rng.integers(0, 50, 30), rng.integers(100, 9000, 60)])) for _ in range(300)]
    assert common(sets[:100], sets[100:]).tolist() == [[len(np.intersect1d(a, b)) for b in sets[100:]] for a in sets[:100]]


def test_signature_estimates_similarity():
    rng = np.random.default_rng(1)
    pool = rng.integers(0, 1 << 63, 3000, dtype=np.uint64)
    s = Signer(32, 4)
    a, b = np.unique(pool[:2000]), np.unique(pool[500:2500])
    assert abs((s.signature(a) == s.signature(b)).mean() - 0.6) < 0.2
    tiny = np.unique(pool[:2])
    assert set(s.signature(tiny)) <= set(tiny) and len(s.keys(tiny)) == 32


def test_word_hashes():
    import pyarrow as pa

    texts = ["The cat", None, "", "the  CAT\nsat", "É é", "cat"]
    (_, h, counts), = list(word_hashes(pa.array(texts)))
    assert counts.tolist() == [2, 0, 0, 3, 2, 1]
    assert h[0] == h[2] and h[1] == h[3] == h[7] and h[5] != h[6]


def test_packing_query(spark, sf, ids):
    got = queries.op2_pack_sequences(spark, sf).collect()
    whole = {k: np.append(v, np.uint32(2)).astype("<u4") for k, v in ids.items()}
    by: dict[int, list] = defaultdict(list)
    seqs: dict[int, list] = defaultdict(list)
    for r in got:
        part = whole[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        assert len(part) == r["length"] <= 1024 and zlib.crc32(part.tobytes()) == r["ids_crc32"]
        by[r["doc_id"]].append((r["piece"], r["start"], r["length"]))
        seqs[r["sequence_id"]].append((r["offset"], r["length"]))
    for k, pieces in by.items():
        pieces.sort()
        assert [p for p, _, _ in pieces] == list(range(len(pieces))) and all(n == 1024 for _, _, n in pieces[1:])
        assert sum(n for _, _, n in pieces) == len(whole[k])
        assert len(whole[k]) > 1024 or len(pieces) == 1
    assert set(by) == set(whole)
    for spans in seqs.values():
        spans.sort()
        assert spans[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(spans, spans[1:])) and sum(n for _, n in spans) <= 1024
    least = -(-sum(map(len, whole.values())) // 1024)
    assert len(seqs) <= 1.03 * least + 1


def test_local_search_empties_bins():
    """Exchanges use fewer bins than best fit alone on some inputs, keep all pieces, and stop where no exchange is left or none is needed."""
    from itertools import combinations

    def helps(bins: Counter, room: int) -> bool:
        for s in bins:
            for t in bins:
                if (s == t and bins[s] < 2) or not sum(s) <= sum(t) < room:
                    continue
                for out in (g for k in (1, 2) for g in combinations(s, k)):
                    if any(0 < sum(out) - back <= room - sum(t) for back in (0, *t)):
                        return True
        return False

    fewer = 0
    for seed in range(120):
        rng = np.random.default_rng(seed)
        counts = Counter(rng.integers(8, 40, int(rng.integers(10, 40))).tolist())
        first = packing.best_fit(counts, 60)
        after = packing.improve(Counter(first), 60)
        least = -(-sum(x * n for x, n in counts.items()) // 60)
        total = Counter()
        for p, n in after.items():
            assert sum(p) <= 60
            for x in p:
                total[x] += n
        assert total == counts and least <= sum(after.values()) <= sum(first.values())
        fewer += sum(after.values()) < sum(first.values())
        assert sum(after.values()) == least or not helps(after, 60)
    assert fewer >= 5


def test_token_file_query(spark, sf, ids):
    got = {r["doc_id"]: (r["start"], r["n_tokens"], r["ids_crc32"]) for r in queries.op7_token_files(spark, sf).collect()}
    at = 0
    for k in sorted(ids):
        one = np.append(ids[k], np.uint32(0)).astype("<u4")
        assert got[k] == (at, len(one), zlib.crc32(one.tobytes()))
        at += len(one)


def test_code_round_trip():
    rng = np.random.default_rng(2)
    for n in (0, 1, 3, 4, 1000):
        ranks = (rng.integers(0, 1 << 32, n, dtype=np.uint64) >> rng.integers(0, 32, n, dtype=np.uint64)).astype(np.uint32)
        control, data = token_files.encode_ranks(ranks)
        assert (token_files.decode_ranks(np.frombuffer(control, np.uint8), np.frombuffer(data, np.uint8), n) == ranks).all()
        assert len(control) == -(-n // 4)


def test_embeddings(spark, sf):
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").select("vec_id", "embedding").collect()
    rng = np.random.default_rng(3)
    data = [(r["vec_id"], list(r["embedding"])) for r in rows]
    # near copies of some, and a drifting chain
    data += [(10_000 + i, [float(x) for x in np.array(data[i % 7][1]) + rng.normal(0, 0.02, 64)]) for i in range(120)]
    from ballast.llm import embedding_dedup

    df = spark.createDataFrame(data, "vec_id long, embedding array<float>")
    x = np.array([v for _, v in data], dtype=np.float32).astype(float)
    u = x / np.linalg.norm(x, axis=1)[:, None]
    hit = u @ u.T >= 0.9
    np.fill_diagonal(hit, False)
    names, mark = np.array([i for i, _ in data]), np.arange(len(data))
    order = np.argsort(names)
    names, hit = names[order], hit[order][:, order]
    while True:
        new = np.array([min(mark[i], mark[hit[i]].min() if hit[i].any() else mark[i]) for i in range(len(mark))])
        if (new == mark).all():
            break
        mark = new
    for how in (embedding_dedup.Cells(per_cell=32), embedding_dedup.Cells(per_cell=8, per_block=3, left=64, right=100)):
        got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in embedding_dedup.deduplicated(df, how).collect()}
        assert got == {int(names[i]): (int(hit[i].sum()), int(names[mark[i]])) for i in range(len(names))}


def test_embeddings_without_structure(spark):
    """By default no link across cells is lost, and each counts at both ends."""
    from ballast.llm import embedding_dedup

    x = np.random.default_rng(4).normal(size=(8000, 8)).astype(np.float32)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1)[:, None]
    want = (u @ u.T >= 0.9).sum(axis=1) - 1
    for how in (embedding_dedup.Cells(), embedding_dedup.Cells(per_cell=2)):  # 31 and 4,000 cells
        got = {r["vec_id"]: r["n_links"] for r in embedding_dedup.deduplicated(df, how).collect()}
        assert [got[i] for i in range(len(x))] == want.tolist()


def discounts(counts, cutoff: int) -> dict[int, float]:
    """Katz's factors by his own formula; where they are not factors, from a straight line through the logarithms of the counts of counts,
    found by its normal equations."""
    n = Counter(counts)

    def by_formula(n):
        if not all(n[r] > 0 for r in range(1, cutoff + 2)):
            return None
        common = (cutoff + 1) * n[cutoff + 1] / n[1]
        out = {r: ((r + 1) * n[r + 1] / (r * n[r]) - common) / (1 - common) if common < 1 else 0 for r in range(1, cutoff + 1)}
        return out if all(0 < d < 1 for d in out.values()) else None

    if out := by_formula(n):
        return out
    if all(n[r] > 0 for r in range(1, cutoff + 2)):
        x, y = [math.log(r) for r in range(1, cutoff + 2)], [math.log(n[r]) for r in range(1, cutoff + 2)]
        m = len(x)
        slope = (m * sum(p * q for p, q in zip(x, y)) - sum(x) * sum(y)) / (m * sum(p * p for p in x) - sum(x) ** 2)
        level = (sum(y) - slope * sum(x)) / m
        if out := by_formula({r: math.exp(level + slope * math.log(r)) for r in range(1, cutoff + 2)}):
            return out
    cut = min(n[1] / (n[1] + 2 * n[2]), 0.9) if n[1] else 0.1
    return {r: (r - cut) / r for r in range(1, cutoff + 1)}


class BruteKatz:
    def __init__(self, docs: list[list], order: int, cutoff: int = 5):
        grams = lambda d, k: zip(*([*([0] * (k - 1)), *d][i:] for i in range(k)))
        self.counts = {k: Counter(g for d in docs for g in grams(d, k)) for k in range(1, order + 1)}
        self.d = {k: discounts(c.values(), cutoff) for k, c in self.counts.items()}
        self.n, self.grams = sum(self.counts[1].values()), grams
        self.kept = sum(self.cut(1, g) for g in self.counts[1])
        self.unseen = max(1 - self.kept / self.n, 0.5 / (self.n + 1))
        self.total, self.held, self.below = ({k: Counter() for k in self.counts} for _ in range(3))
        for k in range(2, order + 1):
            for g, c in self.counts[k].items():
                self.total[k][g[:-1]] += c
                self.held[k][g[:-1]] += self.cut(k, g)
                self.below[k][g[:-1]] += self.p(g[1:])

    def cut(self, k, g):
        c = self.counts[k][g]
        return c * self.d[k].get(c, 1)

    def p(self, g) -> float:
        k, h = len(g), g[:-1]
        if k == 1:
            return self.cut(1, g) * (1 - self.unseen) / self.kept if g in self.counts[1] else self.unseen
        if not self.total[k][h]:
            return self.p(g[1:])
        left = max(1 - self.held[k][h] / self.total[k][h], 0.5 / (self.total[k][h] + 1))
        if g in self.counts[k]:
            return (1 - left) * self.cut(k, g) / self.held[k][h]
        return left / max(1 - self.below[k][h], 1e-12) * self.p(g[1:])


@pytest.mark.parametrize("order", [2, 3])
def test_katz_query(spark, sf, texts, order):
    docs = {i: [*WORD.findall(t.translate(LOWER)), None] for i, t in texts.items()}
    brute = BruteKatz([d for i, d in docs.items() if zlib.crc32(str(i).encode()) % 5 != 1], order)
    one, n, v = brute.counts[1], brute.n, len(brute.counts[1])
    for h in list(brute.total[order])[:30]:
        assert sum(brute.p((*h, *w)) for w in one) + brute.p((*h, "a word never seen")) == pytest.approx(1.0, abs=1e-9)
    if order == 2:
        got = queries.op6_katz_scores(spark, sf).collect()
    else:
        held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 1
        how = katz.Katz(order=order, chunk=10_000, bucket=5_000)  # many chunks, buckets and folders
        got = katz.scored(katz.fit(spark.read.parquet(f"{sf}/documents.parquet"), ~held, how)).collect()
    assert len(got) == len(docs)
    for r in got:
        d = docs[r["doc_id"]]
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(d), sum((w,) in one for w in d), n)
        assert r["base_score"] == pytest.approx(sum(math.log10((one[w,] + 0.5) / (n + 0.5 * (v + 1))) for w in d), abs=1e-6)
        assert r["score"] == pytest.approx(sum(math.log10(brute.p(g)) for g in brute.grams(d, order)), abs=1e-6)


def test_discounts():
    """Against the twin above, on counts that give factors at once, after smoothing, and not at all."""
    for values in ([1] * 100 + [2] * 40 + [3] * 22 + [4] * 14 + [5] * 10 + [6] * 7 + [40] * 3, [1] * 100 + [2] * 90 + [3] * 30 + [4] * 14 + [5] * 9 + [6] * 5, [1] * 5 + [2] * 5, [7, 9]):
        found, want = katz._discounts(Counter(values), 5), discounts(values, 5)
        assert found[1:] == pytest.approx([want[r] for r in range(1, 6)], rel=1e-9)


def test_classifier_solves_its_problem():
    """The descent ends where the duality gap closes, and scores are margins of the very model that was fitted."""
    from ballast.llm import quality_model as m

    rng = np.random.default_rng(6)
    rows = [np.unique(rng.integers(0 if i % 3 else 40, 90 if i % 3 else 130, 25)) for i in range(240)]
    y = np.where(np.arange(240) % 3 == 0, 1.0, -1.0)
    fit = m.Fit(epochs=400, cost=0.5)
    scale = m.ratios(rows, y, fit.smooth)
    w, bias, alpha = m.descend(rows, y, scale, fit)
    x = np.zeros((240, len(scale)))
    for i, r in enumerate(rows):
        x[i, r] = scale[r] / np.linalg.norm(scale[r])
    most = m.costs(y, fit)
    assert np.allclose(w, (alpha * y) @ x) and np.isclose(bias, alpha @ y) and (alpha >= 0).all() and (alpha <= most + 1e-12).all()
    hinge = np.maximum(0, 1 - y * (x @ w + bias))
    primal = (w @ w + bias**2) / 2 + most @ hinge
    dual = alpha.sum() - (w @ w + bias**2) / 2
    assert primal - dual <= 1e-3 * abs(primal)
    model = m.learn(rows, (y > 0).astype(int), fit)
    assert model.margin(rows[0]) == pytest.approx(x[0] @ w + bias, abs=1e-9)


def test_classifier_held_out(spark):
    folder = "/root/testdata/sf0.01"
    truth = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{folder}/labels.parquet").collect()}
    got = [(r["score"], r["predicted"], truth[r["doc_id"]]) for r in queries.op5_quality_classifier(spark, folder).collect() if r["held_out"] and r["doc_id"] in truth]
    good, bad = [s for s, _, q in got if q == 1], [s for s, _, q in got if q == 0]
    assert sum(a > b for a in good for b in bad) >= 0.98 * len(good) * len(bad)
    assert sum(p == q for _, p, q in got) >= 0.95 * len(got)


def test_mix_comes_near_its_targets(spark):
    rows = queries.op8_mix_sources(spark, "/root/testdata/sf0.01").collect()
    docs = {r["doc_id"]: r["source"] for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").collect()}
    taken, target, largest = Counter(), {}, Counter()
    for r in rows:
        s = docs[r["doc_id"]]
        taken[s] += r["taken"]
        target[s] = r["target"]
        largest[s] = max(largest[s], r["size"])
        assert r["taken"] in (0, r["size"], 2 * r["size"], 3 * r["size"])
    # systematic sampling along sizes is off by a document or two at most
    assert all(abs(taken[s] - target[s]) <= max(0.02 * target[s], 2 * largest[s]) for s in target)
    assert abs(sum(target.values()) - sum(r["size"] for r in rows)) < 1


def test_main_text_query(spark, sf):
    import html as entities

    got = {r["page_id"]: (r["text"], r["n_chars"]) for r in queries.op10_main_text(spark, sf).collect()}
    for r in spark.read.parquet(f"{sf}/pages.parquet").collect():
        inside = re.search(r"<article>(.*?)</article>", r["html"], re.S)[1]
        parts = [" ".join(entities.unescape(re.sub(r"<[^>]*>", "", x.replace("<br>", " "))).split()) for x in re.split(r"</?(?:h1|p)>", inside)]
        want = "\n".join(x for x in parts if x)
        assert got[r["page_id"]] == (want, len(want))

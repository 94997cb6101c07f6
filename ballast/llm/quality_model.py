"""Quality classifier: naive Bayes support vectors.

n-gram indicators of a text (words, whether a word is said two or three times running, and singles and pairs of word
shapes) are hashed, scaled by the classes' log-count ratios, and a linear model with hinge loss is fitted by dual coordinate
descent. Margins become scores from 0 to 1 by a logistic curve fitted on margins of a part of the
sample that the first fit leaves out.

The fit takes a bounded sample of labelled rows (Fit.rows of each class, by a hash of the id, with Fit.size bytes of text at most) to one place;
scoring covers all rows.

Defined results: null and empty texts have no n-grams, and get the score of the bias; rows with null ids or labels teach nothing;
rows of an id teach once for each of its labels and texts, however often they are repeated; equal texts get equal
scores; without rows of both classes every score is the share of class 1 (0.5 without any).
"""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ident, stored

LOWER, UPPER, DIGIT = re.compile(r"[^\W\d_A-Z]+"), re.compile(r"[A-Z]+"), re.compile(r"[0-9]+")
BITS = 18


@dataclass(frozen=True)
class Fit:
    """rows: most labelled rows of each class. size: most bytes of their texts in both; a class has one row at least. cost: of the hinge loss.
    epochs: passes of the descent. smooth: added to counts."""

    rows: int = 4000
    size: int = 64_000_000
    cost: float = 1.0
    epochs: int = 12
    smooth: float = 1.0
    threshold: float = 0.3


@dataclass
class Model:
    """weights: of scaled indicators of unit norm. scale: the log-count ratios. bias, and the curve's slope and shift."""

    weights: np.ndarray
    scale: np.ndarray
    bias: float
    slope: float
    shift: float

    def margin(self, grams: np.ndarray) -> float:
        v = unit(self.scale, grams)
        return self.bias + float(self.weights[grams] @ v)

    def scores(self, texts: list[str | None]) -> np.ndarray:
        margins = np.array([self.margin(features(t)) for t in texts], dtype=np.float64)
        return 1 / (1 + np.exp(-np.clip(self.slope * margins + self.shift, -30, 30)))


def unit(scale: np.ndarray, grams: np.ndarray) -> np.ndarray:
    """A row's indicators, scaled and brought to unit norm: the same at the fit and at scoring."""
    v = scale[grams]
    return v / max(np.sqrt(v @ v), 1e-9)


_KNOWN: dict[str, int] = {}


def _hashed(grams: set[str]) -> list[int]:
    known, out, mask = _KNOWN, [], (1 << BITS) - 1
    if len(known) > 200_000:
        known.clear()
    for g in grams:
        h = known.get(g)
        if h is None:
            h = known[g] = zlib.crc32(g.encode("utf-8", "surrogatepass")) & mask
        out.append(h)
    return out


def features(text: str | None) -> np.ndarray:
    """Distinct hashed n-grams of a whole text."""
    words = (text or "").split()
    shapes = DIGIT.sub("0", UPPER.sub("A", LOWER.sub("a", " ".join(words)))).split(" ") if words else []
    grams = set(words)
    if any(map(str.__eq__, words, words[1:])):
        grams.add("\x01same")
        if any(a == b == c for a, b, c in zip(words, words[1:], words[2:])):
            grams.add("\x01run")
    pairs = set(zip(shapes, shapes[1:]))
    grams.update(["\x02" + s for s in set(shapes)])
    grams.update(["\x03" + a + " " + b for a, b in pairs])
    return np.unique(np.array(_hashed(grams), dtype=np.int64))


def costs(y: np.ndarray, fit: Fit) -> np.ndarray:
    """Of each row, so that both classes weigh the same."""
    return fit.cost * np.where(y > 0, len(y) / max(2 * (y > 0).sum(), 1), len(y) / max(2 * (y < 0).sum(), 1))


def descend(rows: list[np.ndarray], y: np.ndarray, scale: np.ndarray, fit: Fit, seed: int = 7) -> tuple[np.ndarray, float, np.ndarray]:
    """Weights, bias and dual variables of min (|w|^2 + bias^2) / 2 + sum of costs * hinge, over rows of scaled indicators of unit norm, by
    dual coordinate descent."""
    w, bias = np.zeros(len(scale)), 0.0
    values = [unit(scale, r) for r in rows]
    size = np.array([float(v @ v) + 1.0 for v in values])
    most = costs(y, fit)
    alpha, rng = np.zeros(len(y)), np.random.default_rng(seed)
    for _ in range(fit.epochs):
        for i in rng.permutation(len(y)):
            r, v = rows[i], values[i]
            slope = y[i] * (w[r] @ v + bias) - 1
            new = min(max(alpha[i] - slope / size[i], 0.0), most[i])
            if step := (new - alpha[i]) * y[i]:
                w[r] += step * v
                bias += step
                alpha[i] = new
    return w, bias, alpha


def ratios(rows: list[np.ndarray], y: np.ndarray, smooth: float) -> np.ndarray:
    """Log-count ratio of each n-gram between the classes."""
    n = 1 << BITS
    p, q = np.full(n, smooth), np.full(n, smooth)
    for r, label in zip(rows, y):
        (p if label > 0 else q)[r] += 1
    return np.log((p / p.sum()) / (q / q.sum()))


def learn(rows: list[np.ndarray], labels: np.ndarray, fit: Fit = Fit()) -> Model:
    y = np.where(labels == 1, 1.0, -1.0)
    share = float((y > 0).mean()) if len(y) else 0.5
    if len(set(y)) < 2:
        share = min(max(share, 1e-6), 1 - 1e-6)
        return Model(np.zeros(1 << BITS), np.zeros(1 << BITS), 0.0, 0.0, float(np.log(share / (1 - share))))

    def fitted(some: list[np.ndarray], labels: np.ndarray) -> Model:
        scale = ratios(some, labels, fit.smooth)
        w, bias, _ = descend(some, labels, scale, fit)
        return Model(w, scale, bias, 1.0, 0.0)

    model = fitted(rows, y)
    hold = np.arange(len(y)) % 4 == 0
    if len(set(y[~hold])) == 2 and len(set(y[hold])) == 2:
        part = fitted([x for x, h in zip(rows, hold) if not h], y[~hold])
        model.slope, model.shift = logistic(np.array([part.margin(x) for x, h in zip(rows, hold) if h]), y[hold])
    else:
        model.slope, model.shift = logistic(np.array([model.margin(x) for x in rows]), y)
    return model


def logistic(m: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and shift of the curve, by Newton's steps with smoothed aims."""
    pos, neg = (y > 0).sum(), (y < 0).sum()
    aim = np.where(y > 0, (pos + 1) / (pos + 2), 1 / (neg + 2))
    weight = np.where(y > 0, 0.5 / pos, 0.5 / neg) * len(y)
    a, b = 1.0, 0.0
    for _ in range(100):
        p = 1 / (1 + np.exp(-np.clip(a * m + b, -30, 30)))
        g, h = weight * (p - aim), weight * np.maximum(p * (1 - p), 1e-9)
        ga, gb, haa, hab, hbb = (g * m).sum() + 1e-6 * a, g.sum(), (h * m * m).sum() + 1e-6, (h * m).sum(), h.sum() + 1e-6
        det = haa * hbb - hab * hab
        if abs(det) < 1e-12:
            break
        da, db = (hbb * ga - hab * gb) / det, (haa * gb - hab * ga) / det
        step = min(1.0, 5.0 / max(abs(da), abs(db), 1e-9))
        a, b = a - step * da, b - step * db
        if max(abs(da), abs(db)) < 1e-8:
            break
    return max(float(a), 0.0), float(b)


def train(docs: DataFrame, labels: DataFrame, fit: Fit = Fit(), where=None) -> Model:
    """docs (doc_id, text) joined with labels (doc_id, quality); where: rows that may teach."""
    import pyarrow as pa

    told = labels.select("doc_id", "quality").filter(F.col("doc_id").isNotNull() & F.col("quality").isin(0, 1))
    if where is not None:
        told = told.filter(where)
    told = told.distinct()  # repeated labels teach once
    # a bounded sample of ids by hash; it then picks its texts
    pick = None
    for q in (0, 1):
        part = told.filter(F.col("quality") == q).orderBy(F.xxhash64("doc_id"), "doc_id").limit(fit.rows)
        pick = part if pick is None else pick.unionAll(part)
    key = ["doc_id", "quality", "tie"]
    texts = docs.select("doc_id", "text").join(F.broadcast(pick), "doc_id")  # 2 * rows ids at most, each with any number of rows
    texts = texts.select(F.col("doc_id").cast("long"), F.col("quality").cast("int"), F.xxhash64("text").alias("tie"), "text")
    sizes = stored(texts.select(*key, F.coalesce(F.octet_length("text"), F.lit(0)).alias("n")).distinct(), "sizes")
    chosen = []
    for q in (0, 1):
        listed = sizes.filter(F.col("quality") == q).orderBy(F.xxhash64("doc_id"), "doc_id", "tie").limit(fit.rows).collect()
        upto = np.cumsum([r["n"] for r in listed])
        chosen += [r[:3] for k, r in enumerate(listed) if not k or upto[k] <= fit.size // 2]
    taken = F.broadcast(docs.sparkSession.createDataFrame(chosen, "doc_id long, quality int, tie long"))

    def run(batches):
        for b in batches:
            for at in range(0, b.num_rows, 64):
                part = b.slice(at, 64)
                f = [features(t).astype("<i4").tobytes() for t in part.column(3).to_pylist()]
                yield pa.RecordBatch.from_arrays([*part.columns[:3], pa.array(f, pa.binary())], names=[*key, "f"])

    one = texts.join(taken, key, "left_semi").groupBy(*key).agg(F.first("text").alias("text"))
    got = one.mapInArrow(run, "doc_id long, quality int, tie long, f binary").toArrow()
    order = sorted(zip(*[got.column(c).to_pylist() for c in range(3)], range(got.num_rows)), key=lambda r: (zlib.crc32(str(r[0]).encode()), r))
    lists = [np.frombuffer(got.column(3)[r[3]].as_buffer(), "<i4") for r in order]
    return learn(lists, np.array([r[1] for r in order]), fit)


def scored(docs: DataFrame, model: Model, keep: list[str] | None = None) -> DataFrame:
    """The columns to keep (all by default) as struct `row`, and score, of every row's whole text."""
    import pyarrow as pa

    row = F.struct(*[F.col(ident(c)) for c in (docs.columns if keep is None else keep)]).alias("row")
    df = docs.select(row, F.col("text").alias("t"))
    shared = docs.sparkSession.sparkContext.broadcast(model)  # 2 ** BITS weights

    def run(batches):
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(shared.value.scores(part.column(1).to_pylist()))], names=["row", "score"])
        _KNOWN.clear()  # the worker lives on, and later stages need its memory

    return df.mapInArrow(run, df.select("row", F.lit(0.0).alias("score")).schema)

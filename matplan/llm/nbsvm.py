r"""Quality classifier: naive Bayes support vectors.

Features are indicators of hashed n-grams (words, word pairs, pairs of word shapes). Each is scaled by the log ratio
of its smoothed counts in the two classes; a linear hinge-loss model is fitted by dual coordinate descent, and its
margin is mapped to a probability on part of the sample held back for that. Training takes at most `max_train`
labelled documents (chosen by hash of the id); every document is scored over its whole text.
"""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_or_empty

BITS = 20
MAX_TRAIN = 6000
TOKEN = re.compile(r"\w+|[^\w\s]+")
#: Shapes: other, lower, capitalised, upper, digits, marks.
_MIX = np.uint64(0x9E3779B97F4A7C15)


class Features:
    """Distinct hashed n-grams of a text, with a bounded cache of word hashes."""

    def __init__(self, bits: int = BITS, bound: int = 300_000):
        self.shift, self.bound, self.known = np.uint64(64 - bits), bound, {}

    def _word(self, w: str) -> int:
        shape = 5 if not (w[0].isalnum() or w[0] == "_") else 4 if w.isdigit() else 3 if w.isupper() and len(w) > 1 else 2 if w[0].isupper() else 1 if w.islower() else 0
        return zlib.crc32(w.lower().encode()) << 3 | shape

    def __call__(self, text: str) -> np.ndarray:
        known, words = self.known, TOKEN.findall(text)
        if len(known) > self.bound:
            known.clear()
        for w in set(words).difference(known):
            known[w] = self._word(w)
        codes = np.fromiter(map(known.__getitem__, words), np.uint64, len(words))
        if not len(codes):
            return np.zeros(0, np.int32)
        ids, shapes = codes >> np.uint64(3), codes & np.uint64(7)
        triple = shapes[:-2] * np.uint64(64) + shapes[1:-1] * np.uint64(8) + shapes[2:] if len(shapes) > 2 else shapes[:0]
        grams = np.concatenate([ids * np.uint64(4), (ids[:-1] * np.uint64(0x85EBCA6B) ^ ids[1:]) * np.uint64(4) + np.uint64(1), triple * np.uint64(4) + np.uint64(2)])
        return np.unique(((grams * _MIX) >> self.shift).astype(np.int32))


@dataclass
class Model:
    weights: np.ndarray  # float32 by hashed n-gram: log-count ratio times fitted weight
    bias: float
    slope: float
    offset: float
    bits: int = BITS

    def score(self, feats: np.ndarray) -> float:
        margin = float(self.weights[feats].sum()) / max(1.0, len(feats)) ** 0.5 + self.bias
        return float(1 / (1 + np.exp(-np.clip(self.slope * margin + self.offset, -30, 30))))


def fit(feats: list[np.ndarray], labels: np.ndarray, bits: int = BITS, c: float = 1.0, epochs: int = 12, alpha: float = 1.0, seed: int = 5) -> Model:
    """Fit on lists of feature ids with labels 0/1. One class only, or no rows: a constant score (that class's rate)."""
    y01 = np.asarray(labels, np.int64)
    if len(set(y01.tolist())) < 2:
        rate = float(np.clip(y01.mean() if len(y01) else 0.5, 0.01, 0.99))
        return Model(np.zeros(1 << bits, np.float32), 0.0, 1.0, float(np.log(rate / (1 - rate))), bits)
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(feats))
    held, train = order[: len(order) // 5], order[len(order) // 5 :]
    if len(set(y01[train].tolist())) < 2 or len(set(y01[held].tolist())) < 2:
        held = train = order
    pos, neg = np.full(1 << bits, alpha), np.full(1 << bits, alpha)
    for i in train:
        (pos if y01[i] else neg)[feats[i]] += 1
    ratio = np.log(pos / pos.sum()) - np.log(neg / neg.sum())
    # Dual coordinate descent for the hinge loss; rows x = ratio[f] / sqrt(len f), plus a constant for the bias.
    w, bias, dual, y = np.zeros(1 << bits), 0.0, np.zeros(len(feats)), 2.0 * y01 - 1
    share = y01[train].mean()
    upper = {1: c * 0.5 / share, 0: c * 0.5 / (1 - share)}  # both classes weigh the same
    xs = {int(i): ratio[feats[i]] / max(1.0, len(feats[i])) ** 0.5 for i in train}
    norm = {i: float(x @ x) + 1.0 for i, x in xs.items()}
    for _ in range(epochs):
        for i in rng.permutation(train):
            i = int(i)
            f, x = feats[i], xs[i]
            grad = y[i] * (float(w[f] @ x) + bias) - 1
            new = min(max(dual[i] - grad / norm[i], 0.0), upper[int(y01[i])])
            step = (new - dual[i]) * y[i]
            if step:
                dual[i] = new
                w[f] += step * x
                bias += step
    scaled = (w * ratio).astype(np.float32)
    margin = np.array([scaled[feats[i]].sum() / max(1.0, len(feats[i])) ** 0.5 + bias for i in held])
    slope, offset = _logistic(margin, y01[held])
    return Model(scaled, bias, slope, offset, bits)


def _logistic(m: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope (positive) and offset of the probability of y = 1 given the margin, by damped Newton steps."""
    a, b = 1.0, 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * m + b, -30, 30)))
        g = np.array([((p - y) * m).sum() + 1e-3 * a, (p - y).sum() + 1e-3 * b])
        s = p * (1 - p) + 1e-6
        h = np.array([[(s * m * m).sum() + 1e-3, (s * m).sum()], [(s * m).sum(), s.sum() + 1e-3]])
        d = np.linalg.solve(h, g)
        d *= min(1.0, 2.0 / max(1e-9, np.abs(d).max()))
        a, b = a - d[0], b - d[1]
        if np.abs(d).max() < 1e-6:
            break
    return max(a, 1e-3), b


def fold(id_col: str | Column) -> Column:
    """crc32 of the id as text, mod 3; null for a null id."""
    c = F.col(id_col) if isinstance(id_col, str) else id_col
    return F.crc32(c.cast("string").cast("binary")) % 3


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", id_col: str = "doc_id", text_col: str = "text", max_train: int = MAX_TRAIN, bits: int = BITS) -> Model:
    """Fit on labelled rows outside the held-out fold. Rows with null id or label are left out. One row per id takes part,
    however often it is repeated: that of the least label (of repeated labels), then the least text hash; so the features
    that reach the driver are those of at most `max_train` rows. No labelled rows: a constant score."""
    picked = labels.where(F.col(id_col).isNotNull() & F.col(label).isin(0, 1) & (fold(id_col) != 1)).select(F.col(id_col).cast("long").alias("__id"), F.col(label).cast("int").alias("__y"))
    picked = picked.groupBy("__id").agg(F.min("__y").alias("__y")).orderBy(F.xxhash64("__id"), "__id").limit(max_train)  # bounded, hence broadcast below

    def feats(batches):
        import xxhash

        f, best = Features(bits), {}  # an entry per labelled id at most
        for batch in batches:
            for i, y, t in zip(*(batch.column(c).to_pylist() for c in ("id", "y", "text"))):
                h = xxhash.xxh64_intdigest(t.encode(), 0) >> 1
                if i not in best or h < best[i][0]:
                    best[i] = (h, y, f(t))
        ids = list(best)
        for k in range(0, len(ids), 256):
            part = ids[k : k + 256]
            yield pa.RecordBatch.from_pydict({"id": pa.array(part, pa.int64()), "h": pa.array([best[i][0] for i in part], pa.int64()), "y": pa.array([best[i][1] for i in part], pa.int32()), "f": pa.array([best[i][2] for i in part], pa.list_(pa.int32()))})

    rows = docs.select(F.col(id_col).cast("long").alias("id"), text_or_empty(text_col).alias("text")).join(F.broadcast(picked), F.col("id") == F.col("__id"))
    found = rows.select("id", F.col("__y").alias("y"), "text").mapInArrow(feats, "id long, h long, y int, f array<int>")
    got = found.groupBy("id").agg(F.min(F.struct("h", "y", "f")).alias("r")).select("id", "r.y", "r.f").toArrow().sort_by("id")  # the order is no cluster's
    fs = [np.asarray(c.as_py(), np.int32) for c in got.column("f")]
    return fit(fs, np.asarray(got.column("y").to_pylist(), np.int64), bits)


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, score, predicted for every row; null text is empty and scores what no n-gram gives. Repeated rows
    each have their score, null ids are not held out, other columns are left out, an empty table gives an empty one."""
    held = docs.sparkSession.sparkContext.broadcast(model)  # 2^bits floats

    def run(batches):
        m = held.value
        f = Features(m.bits)
        for batch in batches:
            for i in range(0, batch.num_rows, 512):
                part = batch.slice(i, 512)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("held_out"), pa.array([m.score(f(t)) for t in part.column("text").to_pylist()], pa.float64())], names=["doc_id", "held_out", "score"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(fold(id_col) == 1, F.lit(False)).alias("held_out"), text_or_empty(text_col).alias("text"))
    out = rows.mapInArrow(run, "doc_id long, held_out boolean, score double")
    return out.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))

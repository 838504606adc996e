"""Quality classifier: hinge-loss linear model over n-gram indicators scaled by class log-count ratios.

Fitting takes a bounded sample (``max_labelled`` rows, those of the smallest id hash) of the labelled rows outside
the held-out fold; every whole text is scored. Indicators are words and word pairs, the shapes of words and of word
pairs (runs of one character class folded), and "same word again", hashed to ``2**BITS`` slots. Each is multiplied by
log((p/|p|)/(q/|q|)), p and q the smoothed class counts; rows are scaled to length 1; the model comes from dual
coordinate descent on the L1 hinge loss, and a logistic curve fitted on out-of-fold margins turns margins to scores.

Null and empty texts get the score of no indicators at all. Without labels of both classes every score is the
smoothed share of label 1. Labels other than 0 and 1 count as missing; each labelled row of a repeated id counts.
"""
from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .base import STEP_SETTINGS, Words, give_back, held_out, mix, powers, prefix_hash, runs_of, settings

BITS = 18
_shape = np.arange(256, dtype=np.uint64) + 1
_shape[65:91], _shape[97:123], _shape[128:], _shape[48:58] = 65, 97, 97, 48


def indicators(texts: pa.Array) -> list[np.ndarray]:
    """Sorted distinct slots of each text."""
    out: list[np.ndarray] = []
    top = np.uint64(64 - BITS)
    for _, buf, start, sizes in runs_of(texts):
        w = Words(buf, start, lower=False)
        h = w.hashes()
        cls = _shape[buf]
        new = np.ones(len(buf), bool)
        new[1:] = cls[1:] != cls[:-1]
        new[w.s] = True
        rank = np.cumsum(new) - 1
        c = prefix_hash(cls[new])
        first, last = rank[w.s], rank[np.maximum(w.e - 1, 0)] + 1
        shape = mix((c[last] - c[first]) * powers(len(buf) + 1)[1][first])
        pair = np.flatnonzero(w.doc[1:] == w.doc[:-1])
        two = lambda x, k: mix(x[pair] * np.uint64(k) + x[pair + 1])
        again = pair[h[pair] == h[pair + 1]]
        slots = np.concatenate((h, mix(shape + np.uint64(11)), two(h, 0x10001), two(shape, 0x30003), np.full(len(again), 7 << 50, np.uint64))) >> top
        docs = np.concatenate((w.doc, w.doc, w.doc[pair], w.doc[pair], w.doc[again]))
        key = np.unique((docs.astype(np.int64) << BITS) | slots.astype(np.int64))
        out += np.split((key & ((1 << BITS) - 1)).astype(np.int32), np.searchsorted(key >> BITS, np.arange(1, len(sizes))))
    return out


@dataclass
class NbSvm:
    weights: np.ndarray  # per slot, with the log-count ratio folded in
    ratio: np.ndarray
    bias: float
    slope: float
    offset: float

    def margins(self, rows: list[np.ndarray]) -> np.ndarray:
        m = np.empty(len(rows))
        for i, r in enumerate(rows):
            norm = np.sqrt(np.square(self.ratio[r], dtype=np.float64).sum())
            m[i] = self.bias + (self.weights[r].sum(dtype=np.float64) / norm if norm > 0 else 0.0)
        return m

    def scores(self, rows: list[np.ndarray]) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * self.margins(rows) + self.offset, -30, 30)))


def log_ratio(rows: list[np.ndarray], y: np.ndarray, alpha: float = 1.0) -> np.ndarray:
    p, q = (np.full(1 << BITS, alpha) for _ in range(2))
    for r, label in zip(rows, y):
        (p if label else q)[r] += 1
    return np.log((p / p.sum()) / (q / q.sum()))


def dual_descent(rows, ratio, y, cost: float, epochs: int, seed: int) -> tuple[np.ndarray, float]:
    """min |w|^2/2 + C * sum of hinge losses, one dual variable at a time; a constant feature of 1 is the bias."""
    sign, w, b = np.where(y, 1.0, -1.0), np.zeros(1 << BITS), 0.0
    values = []
    for r in rows:
        v = ratio[r]
        n = np.sqrt((v * v).sum())
        values.append(v / n if n > 0 else v)
    # Classes of unequal size weigh the same in total.
    share = y.mean()
    upper = np.where(y, cost * 0.5 / share, cost * 0.5 / (1 - share))
    a, rng = np.zeros(len(rows)), np.random.default_rng(seed)
    square = np.array([(v * v).sum() + 1.0 for v in values])
    for _ in range(epochs):
        moved = 0.0
        for i in rng.permutation(len(rows)):
            r, v = rows[i], values[i]
            g = sign[i] * (w[r] @ v + b) - 1
            new = min(max(a[i] - g / square[i], 0.0), upper[i])
            if step := (new - a[i]) * sign[i]:
                w[r] += step * v
                b += step
                moved = max(moved, abs(step))
            a[i] = new
        if moved < 1e-3:
            break
    return w, b


def logistic_curve(m: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and offset by Newton steps on smoothed targets."""
    t = np.where(y, (y.sum() + 1) / (y.sum() + 2), 1 / ((~y).sum() + 2))
    x, beta = np.column_stack((m, np.ones_like(m))), np.array([1.0, 0.0])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + 1e-6 * np.eye(2), x.T @ (p - t) + 1e-6 * beta)
        beta -= step
        if abs(step).max() < 1e-6:
            break
    return float(beta[0]), float(beta[1])


def fit(rows: list[np.ndarray], labels, cost: float = 1.0, epochs: int = 12, folds: int = 3, seed: int = 7) -> NbSvm:
    y = np.asarray(labels, dtype=bool)
    zero = np.zeros(1 << BITS)
    if not len(y) or y.all() or not y.any():
        p = (y.sum() + 1) / (len(y) + 2)
        return NbSvm(zero, zero, 0.0, 0.0, float(np.log(p / (1 - p))))

    def one(use: np.ndarray) -> NbSvm:
        own, lab = [rows[i] for i in use], y[use]
        ratio = log_ratio(own, lab)
        w, b = dual_descent(own, ratio, lab, cost, epochs, seed)
        return NbSvm((w * ratio).astype(np.float32), ratio.astype(np.float32), float(b), 1.0, 0.0)

    model, out = one(np.arange(len(y))), np.zeros(len(y))
    part = np.random.default_rng(seed).integers(0, folds, len(y))
    for k in range(folds):
        use = np.flatnonzero(part != k)
        sub = one(use) if y[use].any() and not y[use].all() else model
        out[part == k] = sub.margins([rows[i] for i in np.flatnonzero(part == k)])
    model.slope, model.offset = logistic_curve(out, y)
    return model


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, max_labelled: int) -> DataFrame:
    """(text, label) of at most ``max_labelled`` labelled documents outside the held-out fold, by smallest id hash."""
    keys = (
        labels.select(F.col("doc_id").cast("long").alias("_id"), F.col(label).cast("int").alias("_y"))
        .where(F.col("_id").isNotNull() & F.col("_y").isin(0, 1) & ~held_out(F.col("_id")))
    )
    # Ids of the documents at hand only: a stage may see fewer than the labels name.
    keys = keys.join(docs.select(F.col("doc_id").cast("long").alias("_id")).distinct(), "_id", "left_semi")
    keys = keys.orderBy(F.xxhash64(F.lit(17), "_id"), "_id", "_y").limit(max_labelled)
    return docs.select(F.col("doc_id").cast("long").alias("_id"), "text").join(F.broadcast(keys), "_id").select("_id", "_y", "text")


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", max_labelled: int = 6000) -> NbSvm:
    def slots(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("_id"), b.column("_y"), pa.array(indicators(b.column("text")), pa.list_(pa.int32()))], ["_id", "_y", "slots"])
            give_back()

    with settings(docs.sparkSession, STEP_SETTINGS):
        got = labelled_sample(docs, labels, label, max_labelled).mapInArrow(slots, "_id long, _y int, slots array<int>").toArrow()
    got = got.sort_by([("_id", "ascending"), ("_y", "ascending")])
    flat = got.column("slots").combine_chunks()
    return fit([np.asarray(x.values) for x in flat] if got.num_rows else [], got.column("_y").to_pylist())


def with_score(docs: DataFrame, model: NbSvm, name: str = "score") -> DataFrame:
    """``docs`` with a score from 0 to 1 for each whole text."""
    # Plain values: a class would be looked up by name, and executors have no copy of this package.
    sent = docs.sparkSession.sparkContext.broadcast((model.weights, model.ratio, model.bias, model.slope, model.offset))

    @F.arrow_udf(T.DoubleType())
    def score(text: pa.Array) -> pa.Array:
        got = pa.array(NbSvm(*sent.value).scores(indicators(text)), pa.float64())
        give_back()
        return got

    return docs.withColumn(name, score(F.col("text")))


def classify(docs: DataFrame, labels: DataFrame, label: str = "quality", cut: float = 0.5, max_labelled: int = 6000) -> DataFrame:
    """Digest of every document: fold, score and prediction."""
    scored = with_score(docs.select("doc_id", "text"), train(docs, labels, label, max_labelled))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= cut).cast("int").alias("predicted"))

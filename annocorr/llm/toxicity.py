"""Toxicity: gradient-boosted trees over dense features of whole texts, with isotonic calibration.

Features are densities of lexicon words and stems, their peak in a window, their nearness to second-person words, and
rates of capitals, punctuation, digits, stretched letters and obfuscated words. The lexicon joins a short fixed list
with words and word stems (first 4 to 6 bytes) that the training rows show mostly under label 1. Letters written as
digits or signs are read as letters. Training takes at most ``max_labelled`` labelled rows outside the held-out fold
(smallest id hash); lexicon, trees and calibration are fitted across folds, so that no row judges itself. Every
whole text is scored.

Null and empty texts get the score of their (zero) features. Without labels of both classes every score is the
smoothed share of label 1.
"""
from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .base import Words, held_out, mix, powers, prefix_hash, runs_of
from .nbsvm import labelled_sample

#: Insults and second-person words.
INSULTS = "idiot moron stupid dumb loser trash scum pathetic worthless disgusting clown ugly fool garbage hate shut idiota estúpido basura imbécile abruti crétin dumm blöd abschaum trottel".split()
SECOND_PERSON = "you your yours yourself u ur tu te toi ton ta tes vous votre vos du dich dir dein deine euch ihr sie usted ustedes ti tuyo vosotros".split()
STEMS, SLOTS, WINDOW, NEAR = (4, 5, 6), 22, 20, 5
_leet = np.arange(256, dtype=np.uint64) + 1
_leet[65:91] += 32
for _from, _to in zip(b"01345$@7", b"oieassat"):
    _leet[_from] = _to + 1
_letter = np.zeros(256, bool)
_letter[65:91] = _letter[97:123] = _letter[128:] = True
_digit = np.zeros(256, bool)
_digit[48:58] = True
_sign = np.zeros(256, bool)
_sign[33:127] = True
_sign &= ~_letter & ~_digit


class Tokens(Words):
    """Words without signs at their ends, hashed with obfuscating characters read as letters."""

    def __init__(self, buf, start):
        super().__init__(buf, start)
        self.full_s, self.full_e = self.s, self.e
        s, e = self.s.copy(), self.e.copy()
        for _ in range(6):
            s += (s < e) & _sign[buf[np.minimum(s, len(buf) - 1)]] & ~np.isin(buf[np.minimum(s, len(buf) - 1)], (36, 64))
            e -= (s < e) & _sign[buf[np.maximum(e - 1, 0)]]
        self.s, self.e = s, e
        self.c = prefix_hash(_leet[buf])

    def slots(self) -> tuple[np.ndarray, list[np.ndarray]]:
        """Slot of each word, and of each stem (-1 where the word is too short)."""
        h = (self.hashes() >> np.uint64(64 - SLOTS)).astype(np.int32)
        stems = []
        for n in STEMS:
            t = (mix(self.span_hash(self.s, np.minimum(self.s + n, self.e)) + np.uint64(n)) >> np.uint64(64 - SLOTS)).astype(np.int32)
            stems.append(np.where(self.e - self.s > n, t, -1))
        return h, stems


def _word_slots(words: list[str]) -> np.ndarray:
    buf = np.frombuffer(("\n".join(words) + "\n").encode(), np.uint8)
    return Tokens(buf, np.array([0])).slots()[0]


def vocabulary(texts: pa.Array) -> list[np.ndarray]:
    """Distinct word and stem slots of each text."""
    out: list[np.ndarray] = []
    for _, buf, start, sizes in runs_of(texts):
        w = Tokens(buf, start)
        h, stems = w.slots()
        docs = np.concatenate([w.doc] * (1 + len(STEMS)))
        slot = np.concatenate((h, *stems)).astype(np.int64)
        key = np.unique((docs[slot >= 0] << SLOTS) | slot[slot >= 0])
        out += np.split((key & ((1 << SLOTS) - 1)).astype(np.int32), np.searchsorted(key >> SLOTS, np.arange(1, len(sizes))))
    return out


def lexicon(vocab: list[np.ndarray], y: np.ndarray, least: int = 4, ratio: float = 8.0) -> np.ndarray:
    """Weight per slot: log odds of the slot's document rates where at least ``ratio``, else 0."""
    t = np.bincount(np.concatenate([v for v, k in zip(vocab, y) if k] or [np.zeros(0, int)]), minlength=1 << SLOTS)
    n = np.bincount(np.concatenate([v for v, k in zip(vocab, y) if not k] or [np.zeros(0, int)]), minlength=1 << SLOTS)
    odds = np.log((t + 0.5) / (y.sum() + 1)) - np.log((n + 0.5) / ((~y).sum() + 1))
    return np.where((t >= least) & (odds >= np.log(ratio)), np.minimum(odds, 6), 0).astype(np.float32)


def features(texts: pa.Array, lex: np.ndarray) -> np.ndarray:
    """A row of dense features for each text."""
    insults, second = _word_slots(INSULTS), _word_slots(SECOND_PERSON)
    out = []
    for _, buf, start, sizes in runs_of(texts):
        n, w = len(sizes), Tokens(buf, start)
        h, stems = w.slots()
        count = lambda mask: np.bincount(w.doc, mask, n)  # noqa: B023,E731
        words = np.maximum(count(np.ones(len(h))), 1)
        weight = lex[h]
        stem = np.max([np.where(x >= 0, lex[x], 0) for x in stems], axis=0) if len(h) else weight
        hit = np.maximum(weight, stem) > 0
        you = np.isin(h, second)
        run = np.concatenate(([0], np.cumsum(hit)))
        at = np.arange(len(h))
        last = np.searchsorted(w.doc, w.doc, side="right") if len(h) else at
        first = np.searchsorted(w.doc, w.doc, side="left") if len(h) else at
        peak = np.zeros(n)
        np.maximum.at(peak, w.doc, run[np.minimum(at + WINDOW, last)] - run[at])
        near = np.concatenate(([0], np.cumsum(you)))
        by_you = hit & (near[np.minimum(at + NEAR + 1, last)] - near[np.maximum(at - NEAR, first)] > 0)
        key = np.unique((w.doc[hit] << SLOTS) | h[hit])
        char_doc = np.repeat(np.arange(n), sizes + 1)
        chars = np.maximum(sizes, 1)
        rate = lambda mask: np.bincount(char_doc, mask, n) / chars  # noqa: B023,E731
        upper = (buf >= 65) & (buf <= 90)
        cum = lambda mask: np.concatenate(([0], np.cumsum(mask)))
        inside = lambda mask: (c := cum(mask))[w.e] - c[w.s]  # noqa: B023,E731
        letters, others = inside(_letter[buf]), inside(_digit[buf] | _sign[buf])
        masked = (letters >= 2) & (others >= 1) & (others <= letters)
        same = np.zeros(len(buf), bool)
        same[2:] = (buf[2:] == buf[1:-1]) & (buf[2:] == buf[:-2]) & _letter[buf[2:]]
        out.append(np.column_stack((
            np.log1p(words), np.log1p(count(hit)), count(hit) / words, count(weight > 0) / words, count(stem > 0) / words,
            count(np.maximum(weight, stem)) / words, np.log1p(count(np.maximum(weight, stem))), peak, np.log1p(np.bincount(key >> SLOTS, minlength=n)),
            count(np.isin(h, insults)) / words, np.log1p(count(np.isin(h, insults))), count(you) / words, count(by_you) / words, np.log1p(count(by_you)),
            rate(upper), count((inside(upper) == w.e - w.s) & (letters >= 2)) / words, rate(_sign[buf]), rate(buf == 33), rate(buf == 63), rate(_digit[buf]),
            count(masked) / words, count(masked & hit) / words, rate(same), count(w.e - w.s) / words,
        )))
    return np.concatenate(out) if out else np.zeros((0, 24))


# ---------------------------------------------------------------- trees
@dataclass
class Trees:
    """Boosted trees of one depth; node arrays in heap order."""

    base: float = 0.0
    split: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=list)

    def margin(self, x: np.ndarray) -> np.ndarray:
        m = np.full(len(x), self.base)
        for feat, cut, leaf in self.split:
            node = np.zeros(len(x), int)
            for _ in range(int(np.log2(len(leaf)))):
                node = 2 * node + 1 + (x[np.arange(len(x)), feat[node]] > cut[node])
            m += leaf[node - len(feat)]
        return m


def boost(x: np.ndarray, y: np.ndarray, trees: int = 80, depth: int = 3, rate: float = 0.15, bins: int = 32, penalty: float = 1.0, least: float = 1.0) -> Trees:
    """Newton boosting of the logistic loss on quantile histograms."""
    p = (y.sum() + 0.5) / (len(y) + 1)
    model = Trees(float(np.log(p / (1 - p))))
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(x.shape[1])]
    # A rare signal hides between quantiles: zero is a cut of its own.
    cuts = [np.unique(np.append(c, 0.0)) for c in cuts]
    code = np.column_stack([np.searchsorted(c, x[:, j], side="left") for j, c in enumerate(cuts)])
    wide = bins + 2
    m = np.full(len(y), model.base)
    for _ in range(trees):
        q = 1 / (1 + np.exp(-m))
        g, h = q - y, q * (1 - q)
        inner = 2**depth - 1
        feat, cut, node = np.zeros(inner, int), np.full(inner, np.inf), np.zeros(len(y), int)
        for level in range(depth):
            lo, k = 2**level - 1, 2**level
            best = np.zeros(k)
            for j, c in enumerate(cuts):
                key = (node - lo) * wide + code[:, j]
                gl, hl = (np.bincount(key, v, k * wide).reshape(k, wide).cumsum(1) for v in (g, h))
                gt, ht = gl[:, -1:], hl[:, -1:]
                gain = gl**2 / (hl + penalty) + (gt - gl) ** 2 / (ht - hl + penalty) - gt**2 / (ht + penalty)
                gain[(hl < least) | (ht - hl < least)] = 0
                gain = gain[:, : len(c)]
                at = gain.argmax(1)
                top = gain[np.arange(k), at]
                for i in np.flatnonzero(top > best + 1e-9):
                    best[i], feat[lo + i], cut[lo + i] = top[i], j, c[at[i]]
            node = 2 * node + 1 + (x[np.arange(len(y)), feat[node]] > cut[node])
        leaf = node - inner
        value = -rate * np.bincount(leaf, g, inner + 1) / (np.bincount(leaf, h, inner + 1) + penalty)
        model.split.append((feat, cut, value))
        m += value[leaf]
    return model


def isotonic(m: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators: knots of margin and rate, rates not falling."""
    knots, where = np.unique(m, return_inverse=True)
    rate, mass = np.bincount(where, y) / np.bincount(where), np.bincount(where).astype(float)
    blocks: list[list[float]] = []  # rate, mass, number of knots
    for r, w in zip(rate, mass):
        blocks.append([r, w, 1])
        while len(blocks) > 1 and blocks[-2][0] >= blocks[-1][0]:
            b = blocks.pop()
            a = blocks[-1]
            a[0], a[1], a[2] = (a[0] * a[1] + b[0] * b[1]) / (a[1] + b[1]), a[1] + b[1], a[2] + b[2]
    return knots, np.repeat([b[0] for b in blocks], [b[2] for b in blocks])


@dataclass
class Toxicity:
    lex: np.ndarray
    trees: Trees
    knots: np.ndarray
    rates: np.ndarray

    def scores(self, texts: pa.Array) -> np.ndarray:
        return np.interp(self.trees.margin(features(texts, self.lex)), self.knots, self.rates)


def fit(texts: pa.Array, labels, folds: int = 4, seed: int = 5) -> Toxicity:
    y = np.asarray(labels, dtype=bool)
    if not len(y) or y.all() or not y.any():
        return Toxicity(np.zeros(1 << SLOTS, np.float32), Trees(), np.zeros(1), np.array([(y.sum() + 1) / (len(y) + 2)]))
    vocab = vocabulary(texts)
    part = np.random.default_rng(seed).permutation(len(y)) % folds
    x = np.zeros((len(y), 24))
    for k in range(folds):
        own = np.flatnonzero(part == k)
        x[own] = features(texts.take(pa.array(own)), lexicon([v for v, q in zip(vocab, part) if q != k], y[part != k]))
    m = np.zeros(len(y))
    for k in range(folds):
        m[part == k] = boost(x[part != k], y[part != k]).margin(x[part == k])
    knots, rates = isotonic(m, y)
    return Toxicity(lexicon(vocab, y), boost(x, y), knots, rates)


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", max_labelled: int = 6000) -> Toxicity:
    """The fit runs in one task over the bounded sample; the driver gets the model alone."""
    import pickle

    sample = labelled_sample(docs, labels, label, max_labelled)

    def one(t: pa.Table) -> pa.Table:
        t = t.sort_by([("_id", "ascending"), ("_y", "ascending")])
        m = fit(t.column("text").combine_chunks().cast(pa.large_string()), t.column("_y").to_pylist())
        used = np.flatnonzero(m.lex).astype(np.int32)
        return pa.table({"model": [pickle.dumps((used, m.lex[used], m.trees.base, m.trees.split, m.knots, m.rates))]})

    got = sample.groupBy(F.lit(1).alias("_all")).applyInArrow(one, "model binary").collect()
    lex = np.zeros(1 << SLOTS, np.float32)
    if not got:
        return fit(pa.array([], pa.string()), [])
    used, weight, base, split, knots, rates = pickle.loads(got[0].model)
    lex[used] = weight
    return Toxicity(lex, Trees(base, split), knots, rates)


def with_score(docs: DataFrame, model: Toxicity, name: str = "toxicity") -> DataFrame:
    used = np.flatnonzero(model.lex).astype(np.int32)
    sent = docs.sparkSession.sparkContext.broadcast((used, model.lex[used], model.trees.base, model.trees.split, model.knots, model.rates))
    held: dict[str, Toxicity] = {}

    @F.arrow_udf(T.DoubleType())
    def score(text: pa.Array) -> pa.Array:
        if not held:
            used, weight, base, split, knots, rates = sent.value
            lex = np.zeros(1 << SLOTS, np.float32)
            lex[used] = weight
            held["m"] = Toxicity(lex, Trees(base, split), knots, rates)
        return pa.array(held["m"].scores(text), pa.float64())

    return docs.withColumn(name, score(F.col("text")))


def classify(docs: DataFrame, labels: DataFrame, label: str = "toxic", cut: float = 0.7, max_labelled: int = 6000) -> DataFrame:
    scored = with_score(docs.select("doc_id", "text"), train(docs, labels, label, max_labelled), "score")
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= cut).cast("int").alias("predicted"))

"""Hashed n-gram features and logistic regression, shared by the text classifiers.

A feature is the presence of an n-gram in a text: of characters (code points, A-Z folded on request) or of words, hashed into 2 ** ``bits`` slots.
Slots whose log-count ratio between the classes is under ``z`` standard errors are left out, and of the others the ``most`` most
significant stay, and so a model is a short list of slots and weights, whatever the corpus. Scoring looks every n-gram of every text up in a bitmap of those slots.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cubeforge.llm.shared import pieces
from cubeforge.llm.words import LOWER, mixed, word_hashes, words

_A = np.uint32(0x01000193)


@dataclass(frozen=True)
class Features:
    chars: tuple[int, ...] = (4, 5)
    words: tuple[int, ...] = ()
    bits: int = 20
    fold: bool = True  # A-Z to a-z


def characters(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where each code point of UTF-8 begins, and its bytes as one number."""
    if not len(raw) or raw.max() < 0x80:
        return np.arange(len(raw)), raw.astype(np.uint32)
    goes_on = (raw & 0xC0) == 0x80
    start = np.flatnonzero(~goes_on)
    value, more = raw[start].astype(np.uint32), np.ones(len(start), bool)
    for k in range(1, 4):
        more &= (start + k < len(raw)) & goes_on[np.minimum(start + k, len(raw) - 1)]
        value[more] = value[more] << np.uint32(8) | raw[start[more] + k]
    return start, value


def _slots(raw: np.ndarray, offsets: np.ndarray, f: Features):
    """(first, last, slots) for each kind of n-gram: bytes where its first and its last character or word begin; some cross texts."""
    if f.chars:
        start, x = characters(LOWER[raw] if f.fold else raw)
        shift = np.uint32(32 - f.bits)
        h = x + np.uint32(1)
        for n in range(2, max(f.chars) + 1):
            if len(x) < n:
                break
            h = h[: len(x) - n + 1] * _A + x[n - 1 :] + np.uint32(1)
            if n in f.chars:
                yield start[: len(h)], start[n - 1 :], ((h ^ (h >> np.uint32(15))) * np.uint32(0x9E3779B1 + 2 * n)) >> shift
    if f.words:
        w = words(raw, offsets)
        one = word_hashes(LOWER[raw] if f.fold else raw, w)
        h = one
        for n in range(1, max(f.words) + 1):
            if n > 1:
                h = mixed(h[:-1] * np.uint64(0x9E3779B97F4A7C15) + one[n - 1 :])
            if n in f.words:
                yield w.start[: len(h)], w.start[n - 1 :], (mixed(h + np.uint64(n)) >> np.uint64(64 - f.bits)).astype(np.uint32)


def present(text: bytes, f: Features) -> np.ndarray:
    """The distinct slots of one text."""
    raw = np.frombuffer(text, np.uint8)
    found = [s for *_, s in _slots(raw, np.array([0, len(raw)]), f)]
    return np.unique(np.concatenate(found)) if found else np.zeros(0, np.uint32)


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -500, 500)))


def fit_logistic(x: np.ndarray, y: np.ndarray, l2: float = 0.0, l1: float = 0.0, steps: int = 300) -> tuple[np.ndarray, float]:
    """Weights and bias by accelerated proximal gradient; mean log loss + l2 / 2 |w|^2 + l1 |w|, the bias free."""
    n, m = x.shape
    z = np.concatenate([x, np.ones((n, 1), x.dtype)], axis=1).astype(np.float32)
    v = np.ones(m + 1, np.float32)
    for _ in range(20):
        v = z.T @ (z @ v)
        norm = np.linalg.norm(v) or 1.0
        v /= norm
    step = 1 / (0.26 * norm / n + l2 + 1e-9)
    free = np.append(np.ones(m), 0)
    w = np.zeros(m + 1)
    w[-1] = np.log((y.sum() + 0.5) / (n - y.sum() + 0.5))
    at, t = w.copy(), 1.0
    for _ in range(steps):
        g = z.T @ (sigmoid(z @ at.astype(np.float32)) - y).astype(np.float32) / n + l2 * free * at
        new = at - step * g
        new = np.sign(new) * np.maximum(np.abs(new) - step * l1 * free, 0)
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        at = new + (t - 1) / t2 * (new - w)
        w, t = new, t2
    return w[:-1], float(w[-1])


def fit_platt(score: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """a, b of sigmoid(a * score + b), with smoothed targets, by Newton's method with halved steps."""
    pos, neg = y.sum(), len(y) - y.sum()
    target = np.where(y > 0, (pos + 1) / (pos + 2), 1 / (neg + 2))
    scale = max(float(np.abs(score).mean()), 1e-9)
    x = np.stack([score / scale, np.ones(len(score))], axis=1)

    def loss(w: np.ndarray) -> float:
        m = x @ w
        return float((np.logaddexp(0, m) - target * m).sum() + 5e-4 * w @ w)

    w = np.array([0.0, np.log((pos + 1) / (neg + 1))])
    for _ in range(100):
        p = sigmoid(x @ w)
        g = x.T @ (p - target) + 1e-3 * w
        move = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + 1e-3 * np.eye(2), g)
        step = 1.0
        while step > 1e-10 and loss(w - step * move) > loss(w):
            step /= 2
        w = w - step * move
        if np.abs(step * move).max() < 1e-8:
            break
    return float(w[0] / scale), float(w[1])


@dataclass
class Linear:
    """Weights by slot; probability sigmoid(a * score + b)."""

    features: Features
    slots: np.ndarray = field(default_factory=lambda: np.zeros(0, np.uint32))
    weights: np.ndarray = field(default_factory=lambda: np.zeros(0))
    bias: float = 0.0
    a: float = 1.0
    b: float = 0.0

    def __post_init__(self) -> None:
        self._at = np.full(1, -1, np.int32)

    def scores(self, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Uncalibrated, one per text."""
        if len(self._at) == 1:
            self._at = np.full(1 << self.features.bits, -1, np.int32)
            self._at[self.slots] = np.arange(len(self.slots))
            self._has = self._at >= 0
        out, m = np.full(len(offsets) - 1, self.bias), max(1, len(self.slots))
        seen = []
        for first, last, slot in _slots(raw, offsets, self.features):
            hit = np.flatnonzero(self._has[slot])
            doc = np.searchsorted(offsets, first[hit], "right") - 1
            inside = last[hit] < offsets[doc + 1]
            hit, doc = hit[inside], doc[inside]
            seen.append(doc * m + self._at[slot[hit]])
        both = np.unique(np.concatenate(seen)) if seen else np.zeros(0, np.int64)
        np.add.at(out, both // m, self.weights[both % m] if len(self.weights) else 0)
        return out

    def probability(self, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        return sigmoid(self.a * self.scores(raw, offsets) + self.b)

    def of_column(self, column) -> np.ndarray:
        done = [self.probability(raw, offsets) for _, _, raw, offsets in pieces(column)]
        return np.concatenate(done) if done else np.zeros(0)


def train(texts: list[bytes], y: np.ndarray, f: Features, *, ratio_scaled: bool, z: float = 3.0, most: int = 2000, l2: float = 1e-3, folds: int = 3) -> Linear:
    """Fit, and calibrate on scores of texts that the scoring model has not seen.

    ratio_scaled: a feature is worth its naive Bayes log-count ratio, otherwise 1. most: slots kept, by significance.
    One class or no rows: a model that says the smoothed share of 1 for every text.
    """
    y = np.asarray(y, float)
    rows = [present(t, f) for t in texts]

    def fit(use: np.ndarray) -> Linear:
        yes, no = (np.bincount(np.concatenate([rows[i] for i in use if y[i] == c] or [np.zeros(0, np.int64)]).astype(np.int64), minlength=1 << f.bits) for c in (1, 0))
        n1, n0 = y[use].sum(), len(use) - y[use].sum()
        r = np.log((yes + 1) / (n1 + 2)) - np.log((no + 1) / (n0 + 2))
        sure = np.abs(r) / np.sqrt(1 / (yes + 1) + 1 / (no + 1))
        kept = np.flatnonzero((sure >= z) & (yes + no >= 3))
        kept = np.sort(kept[np.argsort(-sure[kept], kind="stable")[:most]]).astype(np.uint32)
        at = np.full(1 << f.bits, -1, np.int32)
        at[kept] = np.arange(len(kept))
        x = np.zeros((len(use), len(kept)), np.float32)
        for k, i in enumerate(use):
            j = at[rows[i]]
            x[k, j[j >= 0]] = 1
        scale = r[kept] if ratio_scaled else np.ones(len(kept))
        w, bias = fit_logistic(x * scale.astype(np.float32), y[use], l2)
        return Linear(f, kept, w * scale, bias)

    everything = np.arange(len(rows))
    if len(rows) < 2 * folds or y.min() == y.max():
        share = (y.sum() + 1) / (len(y) + 2)
        return Linear(f, bias=float(np.log(share / (1 - share))))
    unseen = np.zeros(len(rows))
    for k in range(folds):
        model = fit(everything[everything % folds != k])
        for i in everything[everything % folds == k]:
            raw = np.frombuffer(texts[i], np.uint8)
            unseen[i] = model.scores(raw, np.array([0, len(raw)]))[0]
    whole = fit(everything)
    whole.a, whole.b = fit_platt(unseen, y)
    return whole


def labelled(docs: DataFrame, labels: DataFrame, label: str, rows: int, train_on: Column | None = None) -> tuple[list[bytes], np.ndarray]:
    """At most ``rows`` labelled texts and their labels, the same ones on each run: those least by a hash of doc_id.

    The labels are chosen before the texts are read, so that what is broadcast and what comes to the driver is bounded.
    Null texts are empty; labels other than 0 and 1 and rows without doc_id are left out.
    """
    chosen = labels.where(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull())
    if train_on is not None:
        chosen = chosen.where(train_on)
    chosen = chosen.groupBy(F.col("doc_id").cast("long").alias("__id")).agg(F.max(label).alias("y"))
    chosen = chosen.orderBy(F.xxhash64("__id"), "__id").limit(rows)
    got = docs.select(F.col("doc_id").cast("long").alias("__id"), F.coalesce("text", F.lit("")).alias("t")).join(F.broadcast(chosen), "__id")
    found = sorted(((r["__id"], r["t"], r["y"]) for r in got.toLocalIterator()), key=lambda r: (hash_order(r[0]), r[0], r[1]))[:rows]
    return [t.encode() for _, t, _ in found], np.array([y for _, _, y in found], float)


def hash_order(i: int) -> int:
    return (i * 0x9E3779B97F4A7C15) & 0xFFFFFFFFFFFFFFFF

"""Quality classifier as a sparse ensemble of rules.

Small boosted trees are grown on statistics of labelled texts. Every path from a root to a node is a conjunction of limits on
statistics, a rule. A logistic regression with a lasso penalty keeps few of them, and these are compiled to one Spark column
expression over the columns of statistics. Statistics come from one Arrow pass over the whole texts.

Trained on at most ``ROWS`` labelled texts outside the held-out quarter; neither labels nor lang, source or doc_id are inputs.
Defined cases: null text is empty; an empty text's rates are 0; without usable labels every score is the smoothed share of
label 1; repeated rows score alike; an empty table gives an empty table.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.llm.linear import fit_logistic, labelled, sigmoid
from cubeforge.llm.quality_rules import measures, per_text
from cubeforge.llm.shared import pieces
from cubeforge.llm.words import word_hashes, words

ROWS = 4000
TREES, DEPTH, BINS, LEAST, RATE = 40, 3, 32, 5, 0.3
LASSO = 2e-3
THRESHOLD = 0.7
STATISTICS = ("words", "word_length", "symbol_rate", "upper_rate", "digit_rate", "mark_rate", "duplicate_line_rate", "repeat_rate", "distinct_rate", "line_words", "bare_rate")


def _table(chars: bytes) -> np.ndarray:
    return np.isin(np.arange(256), np.frombuffer(chars, np.uint8))


_UPPER = _table(bytes(range(65, 91)))
_DIGIT = _table(b"0123456789")
_MARK = _table(b".,;:!?")
_LETTER = _table(bytes([*range(65, 91), *range(97, 123), *range(128, 256)]))


def statistics(raw: np.ndarray, offsets: np.ndarray) -> dict[str, np.ndarray]:
    m, w = measures(raw, offsets), words(raw, offsets)
    chars, n = np.maximum(m["word_chars"], 1), np.maximum(m["n_words"], 1)
    text = np.repeat(np.arange(len(offsets) - 1), w.per_text)
    pair = np.stack([text.astype(np.uint64), word_hashes(raw, w)])
    order = np.lexsort((pair[1], pair[0]))
    new = np.ones(len(order), bool)
    new[1:] = (pair[:, order[1:]] != pair[:, order[:-1]]).any(axis=0)
    lines = per_text(raw == 10, offsets) + 1
    letters = per_text(_LETTER[raw], offsets)
    has = np.concatenate([[0], np.cumsum(_LETTER[raw])])
    bare = per_text(has[w.end] == has[w.start], w.first)
    return {
        "words": m["n_words"].astype(float),
        "word_length": m["word_chars"] / n,
        "symbol_rate": m["n_symbols"] / chars,
        "upper_rate": per_text(_UPPER[raw], offsets) / np.maximum(letters, 1),
        "digit_rate": per_text(_DIGIT[raw], offsets) / chars,
        "mark_rate": per_text(_MARK[raw], offsets) / n,
        "duplicate_line_rate": m["n_dup_lines"] / lines,
        "repeat_rate": m["n_repeat_words"] / n,
        "distinct_rate": per_text(new, w.first) / n,
        "line_words": m["n_words"] / lines,
        "bare_rate": bare / n,
    }


def with_statistics(docs: DataFrame) -> DataFrame:
    """docs (doc_id, text) -> doc_id and the statistics, doubles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo, hi, raw, offsets in pieces(b.column(1)):
                s = statistics(raw, offsets)
                yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), *[pa.array(s[k].astype(float)) for k in STATISTICS]], ["doc_id", *STATISTICS])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, " + ", ".join(f"{k} double" for k in STATISTICS))


#: (statistic, limit, above): the statistic is over the limit, or else it isn't.
Condition = tuple[str, float, bool]
Rule = tuple[Condition, ...]


def _simplified(path: list[Condition]) -> Rule:
    """One lower and one upper limit a statistic, in a fixed order."""
    low: dict[str, float] = {}
    high: dict[str, float] = {}
    for name, limit, above in path:
        if above:
            low[name] = max(low.get(name, -np.inf), limit)
        else:
            high[name] = min(high.get(name, np.inf), limit)
    return tuple(sorted([(n, x, True) for n, x in low.items()] + [(n, x, False) for n, x in high.items()]))


def grow_rules(x: np.ndarray, y: np.ndarray, names: tuple[str, ...] = STATISTICS, trees: int = TREES, depth: int = DEPTH) -> list[Rule]:
    """The distinct paths of boosted trees on (rows, statistics) and labels."""
    marks = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, BINS + 1))) for j in range(x.shape[1])]
    limits = [(m[1:] + m[:-1]) / 2 for m in marks]  # halfway, so that values near a mark fall on its side
    binned = np.stack([np.searchsorted(limits[j], x[:, j], "left") for j in range(x.shape[1])], axis=1)
    margin, rules = np.zeros(len(y)), {}

    def split(rows: np.ndarray, g: np.ndarray, h: np.ndarray) -> tuple[float, int, int]:
        best = (1e-6, -1, -1)
        for j in range(x.shape[1]):
            k = len(limits[j]) + 1
            gs, hs, ns = (np.cumsum(np.bincount(binned[rows, j], v, k))[:-1] for v in (g[rows], h[rows], np.ones(len(rows))))
            if not len(gs):
                continue
            total_g, total_h = g[rows].sum(), h[rows].sum()
            gain = gs**2 / (hs + 1) + (total_g - gs) ** 2 / (total_h - hs + 1) - total_g**2 / (total_h + 1)
            gain[(ns < LEAST) | (len(rows) - ns < LEAST)] = 0
            if gain.max() > best[0]:
                best = (float(gain.max()), j, int(gain.argmax()))
        return best

    def node(rows: np.ndarray, path: list[Condition], g: np.ndarray, h: np.ndarray) -> None:
        if path:
            rules.setdefault(_simplified(path))
        gain, j, k = split(rows, g, h) if len(path) < depth else (0, -1, -1)
        if j < 0:
            margin[rows] -= RATE * g[rows].sum() / (h[rows].sum() + 1)
            return
        above = binned[rows, j] > k
        for side in (True, False):
            node(rows[above == side], [*path, (names[j], float(limits[j][k]), side)], g, h)

    for _ in range(trees):
        p = sigmoid(margin)
        node(np.arange(len(y)), [], p - y, p * (1 - p))
    return list(rules)


@dataclass
class RuleEnsemble:
    rules: list[Rule]
    weights: list[float]
    bias: float

    def score(self) -> Column:
        """The probability of label 1 as a column expression over the statistics."""
        total = F.lit(self.bias)
        for rule, weight in zip(self.rules, self.weights, strict=True):
            total = total + F.when(_holds(rule), F.lit(weight)).otherwise(F.lit(0.0))
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-total))

    def described(self) -> list[str]:
        return [f"{w:+.3f}: " + " and ".join(f"{n} {'>' if above else '<='} {x:.6g}" for n, x, above in r) for r, w in zip(self.rules, self.weights, strict=True)]


def _holds(rule: Rule) -> Column:
    parts = [F.col(n) > F.lit(x) if above else F.col(n) <= F.lit(x) for n, x, above in rule]
    out = parts[0]
    for p in parts[1:]:
        out = out & p
    return out


def fit_statistics(x: np.ndarray, y: np.ndarray, lasso: float = LASSO) -> RuleEnsemble:
    if len(y) < 2 * LEAST or y.min() == y.max():
        share = (y.sum() + 1) / (len(y) + 2)
        return RuleEnsemble([], [], float(np.log(share / (1 - share))))
    rules = grow_rules(x, y)
    at = {n: j for j, n in enumerate(STATISTICS)}
    on = np.stack([np.all([x[:, at[n]] > c if above else x[:, at[n]] <= c for n, c, above in r], axis=0) for r in rules], axis=1)
    w, bias = fit_logistic(on.astype(np.float32), y, l1=lasso, steps=500)
    kept = np.flatnonzero(np.abs(w) > 1e-6)
    return RuleEnsemble([rules[i] for i in kept], [float(w[i]) for i in kept], bias)


def fit(docs: DataFrame, labels: DataFrame, rows: int = ROWS) -> RuleEnsemble:
    texts, y = labelled(docs, labels, "quality", rows, F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 != 2)
    found = [np.stack([statistics(raw, offsets)[k] for k in STATISTICS], axis=1) for _, _, raw, offsets in pieces(pa.array(texts, pa.binary()))]
    return fit_statistics(np.concatenate(found) if found else np.zeros((0, len(STATISTICS))), y)


def op6_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    model = fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality"))
    held_out = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2
    scored = with_statistics(docs).withColumn("score", model.score())
    return scored.select("doc_id", F.coalesce(held_out, F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))

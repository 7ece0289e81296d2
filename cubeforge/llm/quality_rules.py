"""Quality rules: fixed base limits, then a calibrated logistic regression over hashed word and character n-grams.

Measures per text: n_words; word_chars, code points in words; n_symbols, characters of ``SYMBOLS``; n_dup_lines, lines with a
word that equal an earlier line; n_repeat_words, words inside 3-word windows that occur twice or more. The base fails under
``MIN_WORDS`` words or where more than half of the words are repeated. What passes is kept if the model's probability
of good quality is ``THRESHOLD`` or more; the limit is low because a rejected clean document is the worse mistake.

The model is trained on at most ``ROWS`` labelled texts. Null text is empty: no words, base failed. Without usable labels the
probability is 0.5 for all and only the base rejects. Repeated rows fare alike; an empty table gives an empty table.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cubeforge.llm.linear import Features, Linear, labelled, train
from cubeforge.llm.shared import pieces
from cubeforge.llm.words import SPACE, mixed, word_hashes, words

FEATURES = Features(chars=(3, 4), words=(1, 2), bits=18, fold=False)
ROWS = 4000
THRESHOLD = 0.3
MIN_WORDS = 50
SYMBOLS = b"#*$%&|<>"
_SYMBOL = np.isin(np.arange(256), np.frombuffer(SYMBOLS, np.uint8))
MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def per_text(flags: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Sums of ``flags`` over the ranges that ``offsets`` bound."""
    total = np.concatenate([[0], np.cumsum(flags, dtype=np.int64)])
    return total[offsets[1:]] - total[offsets[:-1]]


def repeated_words(hashes: np.ndarray, first: np.ndarray, window: int = 3) -> np.ndarray:
    """Per text, the words covered by windows that occur twice or more in it."""
    n = len(hashes)
    covered = np.zeros(n, bool)
    if n >= window:
        text = np.repeat(np.arange(len(first) - 1), np.diff(first))
        h = mixed(text[: n - window + 1].astype(np.uint64) + np.uint64(1))
        for i in range(window):
            h = mixed(h * np.uint64(0x9E3779B97F4A7C15) + hashes[i : n - window + 1 + i])
        at = np.flatnonzero(text[: n - window + 1] == text[window - 1 :])
        _, back, count = np.unique(h[at], return_inverse=True, return_counts=True)
        twice = at[count[back] > 1]
        for i in range(window):
            covered[twice + i] = True
    return per_text(covered, first)


def measures(raw: np.ndarray, offsets: np.ndarray) -> dict[str, np.ndarray]:
    w = words(raw, offsets)
    blob, dup = raw.tobytes(), []
    for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
        lines = [x for x in blob[a:b].split(b"\n") if x and not x.isspace()]
        dup.append(len(lines) - len(set(lines)))
    return {
        "n_words": w.per_text,
        "word_chars": per_text(~SPACE[raw] & ((raw & 0xC0) != 0x80), offsets),
        "n_symbols": per_text(_SYMBOL[raw], offsets),
        "n_dup_lines": np.array(dup, np.int64),
        "n_repeat_words": repeated_words(word_hashes(raw, w), w.first),
    }


def fit(docs: DataFrame, labels: DataFrame, rows: int = ROWS) -> Linear:
    texts, y = labelled(docs, labels, "quality", rows)
    return train(texts, y, FEATURES, ratio_scaled=False, l2=1e-3)


def judged(docs: DataFrame, model: Linear, threshold: float = THRESHOLD) -> DataFrame:
    """``docs`` with the measures, base_failed, probability and kept; input columns of these names are replaced."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    made = T.StructType([*[T.StructField(m, T.LongType()) for m in MEASURES], T.StructField("base_failed", T.BooleanType()), T.StructField("probability", T.DoubleType()), T.StructField("kept", T.BooleanType())])
    own = [f for f in docs.schema.fields if f.name not in made.names]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            column = b.column(b.schema.get_field_index("text"))
            for lo, hi, raw, offsets in pieces(column):
                m = measures(raw, offsets)
                failed = (m["n_words"] < MIN_WORDS) | (100 * m["n_repeat_words"] > 50 * m["n_words"])
                p = sent.value.probability(raw, offsets)
                out = {f.name: b.column(b.schema.get_field_index(f.name)).slice(lo, hi - lo) for f in own}
                out |= {k: pa.array(v) for k, v in m.items()} | {"base_failed": pa.array(failed), "probability": pa.array(p.astype(float)), "kept": pa.array(~failed & (p >= threshold))}
                yield pa.RecordBatch.from_arrays(list(out.values()), list(out))

    return docs.mapInArrow(run, T.StructType([*own, *made.fields]))


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    model = fit(docs, labels)
    slim = docs.select(F.col("doc_id").cast("long"), "text")
    return judged(slim, model).select("doc_id", *MEASURES, "base_failed", "kept")

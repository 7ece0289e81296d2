"""Toxicity: a linear classifier over character n-grams scaled by naive Bayes log-count ratios.

Trained on at most ``ROWS`` labelled texts outside the held-out third; calibrated by cross-fitting. Scores every whole text
in Arrow batches. Null and empty texts are scored like any other (no n-grams: the model's bias); repeated rows score
alike; without usable labels every score is 0.5; an empty table gives an empty table.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.llm.linear import Features, Linear, labelled, train

FEATURES = Features(chars=(4, 6, 8), bits=20, fold=True)
ROWS = 4000
THRESHOLD = 0.7


def remainder(n: int):
    return F.crc32(F.col("doc_id").cast("string").cast("binary")) % n


def fit(docs: DataFrame, labels: DataFrame, rows: int = ROWS) -> Linear:
    texts, y = labelled(docs, labels, "toxic", rows, remainder(3) != 1)
    return train(texts, y, FEATURES, ratio_scaled=True, z=2.0, l2=1e-4)


def scored(docs: DataFrame, model: Linear) -> DataFrame:
    """docs (doc_id, text) -> (doc_id, score)."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sent.value.of_column(b.column(1)).astype(np.float64))], ["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, score double")


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    out = scored(docs, fit(docs, labels))
    return out.select("doc_id", F.coalesce(remainder(3) == 1, F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))

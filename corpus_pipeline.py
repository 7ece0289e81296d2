"""A training corpus from raw documents: quality rules, line dedup, near-dedup, mixing, token ids.

Each stage takes (spark, docs, sf_dir) and works on every row that the stage before it kept. Between stages the rows are
written as Parquet to the shared folder and read again, so that an executor lost later repeats one stage at most.

Defined cases, for every stage: an empty table gives an empty table; other columns than those of documents are dropped, whatever their names; null lang,
source and n_chars are kept as they are. Null, empty and short texts fail the quality rules' base limits and go; in the stages behind them a null
text is empty. Rows with a null doc_id pass line dedup and near-dedup as they are and are mixed and encoded like others. Repeated
rows are one document for line dedup and near-dedup, which keep or drop them together; mixing and encoding take each row by itself.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.llm import bpe, lines, mixing, quality_rules, simhash
from cubeforge.llm.shared import bounded_batches, stored

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that fail the base limits or the classifier go."""
    bounded_batches(spark)
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    docs = docs.select(*COLUMNS)
    return quality_rules.judged(docs, quality_rules.fit(docs, labels)).where("kept").select(*COLUMNS)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A line that several documents share stays in the first one; n_chars follows the text."""
    bounded_batches(spark)
    kept = lines.drop_repeated_lines(docs.select(*COLUMNS)).withColumn("n_chars", F.length("text").cast("long"))
    return kept.select(*COLUMNS)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays, the one of the smallest doc_id."""
    bounded_batches(spark)
    return simhash.one_of_each(docs.select(*COLUMNS))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as its source's target asks for: 0 to 3 times."""
    bounded_batches(spark)
    return mixing.mix(docs.select(*COLUMNS))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids (little-endian unsigned 32-bit integers) and the digests of ids and of the decoded text."""
    bounded_batches(spark)
    return bpe.round_trip(docs, bpe.default_path(), with_ids=True)


STAGES = [("quality rules", quality), ("line dedup", line_dedup), ("simhash near-dedup", near_dedup), ("mixing", mix), ("bpe", encode)]

#: Fingerprints, a trained model and token ids are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        rows = stored(stage(spark, rows, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, rows, sf_dir)

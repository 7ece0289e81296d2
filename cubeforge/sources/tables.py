"""Reading tables and fragments of tables, and generating uniform relations."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# Multipliers of the hashed-key recipe for uniform independent dimensions.
MULTIPLIERS = (1103515245, 1566083941, 1812433253, 69069069, 1664525121, 214013777, 1140671485, 1220703125, 1977326743)
MODULUS = (1 << 31) - 1


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fragments(frames: list[DataFrame]) -> DataFrame:
    """A relation in horizontal fragments."""
    return reduce(lambda a, b: a.unionByName(b), frames)


def read(spark: SparkSession, kind: str, path, schema=None, **options) -> DataFrame:
    """csv, json, orc, text or parquet, with a declared schema where the format has none."""
    if kind not in ("csv", "json", "orc", "text", "parquet"):
        raise ValueError(f"unknown source {kind}")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema is not None else reader).format(kind).load(path)


def cents(column: str) -> Column:
    return F.round(F.col(column) * 100).cast("long")


def hashed_dims(key: Column, k: int, cards) -> list[Column]:
    """d1..dk: near-uniform and independent, in 1..card, by integer arithmetic on a key under 2**31 - 1."""
    cards = [cards] * k if isinstance(cards, int) else list(cards)
    return [(F.floor(((key * F.lit(q)) % F.lit(MODULUS)) / 1021) % c + 1).cast("int").alias(f"d{i + 1}") for i, (q, c) in enumerate(zip(MULTIPLIERS[:k], cards, strict=True))]


def keyed_lines(lineitem: DataFrame) -> DataFrame:
    key = (F.col("l_orderkey") * 1000003 + F.col("l_partkey") * 10007 + F.col("l_suppkey") * 101 + F.col("l_linenumber")) % MODULUS
    return lineitem.select(key.alias("h"), cents("l_extendedprice").alias("m"))


def uniform_from_lineitem(lineitem: DataFrame, k: int, cards) -> DataFrame:
    return keyed_lines(lineitem).select(*hashed_dims(F.col("h"), k, cards), "m")


def suppress(df: DataFrame) -> None:
    """Compute everything, write nothing: for timing without output."""
    df.write.format("noop").mode("overwrite").save()


def write_cube(cube: DataFrame, path: str, by_gid: bool = False, rows_per_file: int = 5_000_000) -> None:
    """by_gid: a directory a cuboid, for small k; otherwise files as the tasks make them, gid a plain column."""
    writer = cube.write.mode("overwrite").option("maxRecordsPerFile", rows_per_file)
    (writer.partitionBy("gid") if by_gid else writer).parquet(path)

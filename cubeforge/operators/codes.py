"""Integer codes for dimensions: cube over the codes, restore the values at the end."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cubeforge.sources.store import kept


def dictionary(df: DataFrame, dim: str) -> DataFrame:
    """(value, code): codes 1.. without gaps; NULL has no row, its code is 0.

    Numbers are dealt out per range of values and then shifted by the ranges' counts, so a dictionary of any size is
    never numbered in one task.
    """
    values = df.select(F.col(dim).alias("value")).where("value is not null").distinct()
    parts = kept(values.repartitionByRange("value").sortWithinPartitions("value").withColumn("part", F.spark_partition_id()), "values")
    own = parts.withColumn("n", F.row_number().over(Window.partitionBy("part").orderBy("value")))
    counts = parts.groupBy("part").count()
    shift = counts.select(
        "part",
        (F.coalesce(F.sum("count").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).alias("shift"),
    )
    return kept(own.join(F.broadcast(shift), "part").select("value", (F.col("n") + F.col("shift")).cast("long").alias("code")), "dictionary")


def encode_dims(df: DataFrame, dims) -> tuple[DataFrame, dict[str, DataFrame]]:
    """``df`` with __c_<dim> in place of each dimension, and the dictionaries; Spark picks the joins by the dictionaries' sizes."""
    words = {}
    for d in dims:
        words[d] = dictionary(df, d)
        df = df.join(words[d].select(F.col("value").alias(f"__v_{d}"), F.col("code").alias(f"__c_{d}")), F.col(d) == F.col(f"__v_{d}"), "left")
        df = df.withColumn(f"__c_{d}", F.coalesce(f"__c_{d}", F.lit(0).cast("long"))).drop(f"__v_{d}", d)
    return df, words


def decode_dims(rows: DataFrame, dims, words: dict[str, DataFrame]) -> DataFrame:
    """Values back for codes; code 0 and ALL are both NULL and differ by gid."""
    for d in dims:
        w = words[d].select(F.col("value").alias(d), F.col("code").alias("__code"))
        rows = rows.join(w, F.col(f"__c_{d}") == F.col("__code"), "left").drop("__code", f"__c_{d}")
    return rows

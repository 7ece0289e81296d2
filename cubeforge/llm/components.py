"""Connected components of an edge table of any size, by rounds of star contraction.

Every round first hangs each node's larger neighbours on its least neighbour and then the node and its smaller
neighbours on the least of those. Both keep the components, never add edges in bulk, and turn each component into
a star around its least node within a logarithmic number of rounds. All of it is joins and map-side combined
aggregates; no node's neighbours meet in one task, and nothing but one checksum row per round comes to the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubeforge.llm.shared import discard, stored


def _sum_of(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())


def components(edges: DataFrame, rounds: int = 60, parts: int | None = None) -> DataFrame:
    """edges (a, b bigint) -> (node, component): each node of an edge with the least node that it reaches.

    Loops and repeated edges do no harm; an empty table gives an empty table; edges with a null end are ignored.
    A round's edges are stored in ``parts`` partitions at most, if given.
    """
    kept = lambda df: stored(df.coalesce(parts) if parts else df, "edges")
    now = edges.where("a is not null and b is not null and a <> b")
    now = kept(now.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    before = _sum_of(now)
    for _ in range(rounds):
        if not before[0]:
            break
        both = now.select(F.col("a").alias("u"), F.col("b").alias("v")).union(now.select(F.col("b"), F.col("a")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct()
        small = large.groupBy("a").agg(F.min("b").alias("m"))
        moved = large.join(small, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        then = kept(moved.union(small.select("a", F.col("m").alias("b"))).distinct())
        after = _sum_of(then)
        discard(now)
        now, same, before = then, after == before, after
        if same:
            break
    else:
        raise RuntimeError("components did not settle")
    heads = now.select(F.col("b").alias("node")).distinct().select("node", F.col("node").alias("component"))
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).union(heads)

"""The lattice of groupings over k dimensions, on gids (bit 1: the dimension is ALL)."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Lattice:
    k: int

    @property
    def nodes(self) -> range:
        return range(1 << self.k)

    def width(self, g: int) -> int:
        """How many dimensions a node groups by."""
        return self.k - g.bit_count()

    def parents(self, g: int) -> list[int]:
        """One dimension more."""
        return [g & ~(1 << i) for i in range(self.k) if g >> i & 1]

    def children(self, g: int) -> list[int]:
        return [g | 1 << i for i in range(self.k) if not g >> i & 1]

    def edges(self) -> list[tuple[int, int]]:
        return [(g, c) for g in self.nodes for c in self.children(g)]

    def derivable(self, finer: int, coarser: int) -> bool:
        return finer & coarser == finer

    def finer(self, g: int) -> list[int]:
        return [f for f in self.nodes if f != g and self.derivable(f, g)]

    def coarser(self, g: int) -> list[int]:
        return [c for c in self.nodes if c != g and self.derivable(g, c)]

    def level(self, width: int) -> list[int]:
        return [g for g in self.nodes if self.width(g) == width]


def lattice_df(spark: SparkSession, k: int) -> DataFrame:
    """(gid, width): the nodes, made by Spark."""
    return spark.range(1 << k).select(F.col("id").alias("gid"), (F.lit(k) - F.bit_count("id")).cast("int").alias("width"))


def edges_df(spark: SparkSession, k: int) -> DataFrame:
    """(parent, child): edges from finer to coarser."""
    g = F.col("gid")
    bits = lattice_df(spark, k).select(g, F.explode(F.array(*[F.lit(1 << i).cast("long") for i in range(k)])).alias("bit"))
    return bits.where(g.bitwiseAND(F.col("bit")) == 0).select(g.alias("parent"), g.bitwiseOR(F.col("bit")).alias("child"))

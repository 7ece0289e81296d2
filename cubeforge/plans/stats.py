"""What the planner knows of a relation: rows, cardinalities, heavy values; and sparsity."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Stats:
    rows: int
    cards: dict[str, int]

    def sparsity(self) -> float:
        return sparsity(list(self.cards.values()), self.rows)


def profile(df: DataFrame, dims, exact: bool = False) -> Stats:
    """One job; a NULL is a value. exact: for small inputs and tests, otherwise sketches of 2^12 registers, off by some 1.6 %."""

    def count(d: str):
        if exact:
            return F.countDistinct(d) + F.max(F.col(d).isNull().cast("int"))
        return F.hll_sketch_estimate(F.hll_sketch_agg(F.xxhash64(d), 12))

    row = df.agg(F.count(F.lit(1)).alias("n"), *[count(d).alias(f"c{i}") for i, d in enumerate(dims)]).first()
    return Stats(row["n"], {d: max(1, min(row[f"c{i}"] or 1, max(1, row["n"]))) for i, d in enumerate(dims)})


def choose_order(stats: Stats, dims, order="card_desc", heaviest: dict[str, int] | None = None) -> tuple[str, ...]:
    """The order of dividing: as given, by falling cardinality, or by rising size of the largest group."""
    if isinstance(order, (tuple, list)):
        if sorted(order) != sorted(dims):
            raise ValueError("order must name every dimension once")
        return tuple(order)
    if order == "given":
        return tuple(dims)
    if order == "card_desc":
        return tuple(sorted(dims, key=lambda d: (-stats.cards[d], dims.index(d))))
    if order == "min_max_group":
        if heaviest is None:
            raise ValueError("min_max_group needs the size of each dimension's largest group")
        return tuple(sorted(dims, key=lambda d: (heaviest[d], dims.index(d))))
    raise ValueError(f"unknown order {order}")


def largest_groups(df: DataFrame, dims) -> dict[str, int]:
    """Rows of each dimension's most frequent value."""
    return {d: (df.groupBy(d).count().agg(F.max("count")).first()[0] or 0) for d in dims}


def heavy_values(df: DataFrame, keys, budget: int) -> DataFrame | None:
    """Values of ``keys`` with more rows than a task holds: at most rows / budget of them; None if there are none."""
    heavy = df.groupBy(*keys).count().where(F.col("count") > budget)
    return heavy if heavy.take(1) else None


def sparsity(cards, rows: int) -> float:
    """Rows over the product of the domains."""
    return rows / math.prod(cards)


def regime(cards, rows: int, limit: float = 1.0) -> str:
    """Sparse if the domains' product exceeds the rows by more than 1 / limit."""
    return "sparse" if sparsity(cards, rows) < limit else "dense"


def transition(card: int, rows: int, most: int = 20) -> int:
    """The least k at which k dimensions of this cardinality are sparse."""
    return next(k for k in range(1, most + 1) if regime([card] * k, rows) == "sparse")

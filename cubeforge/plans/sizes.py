"""How large a cube will be: expected distinct groups of T rows thrown uniformly and independently into the cells."""

from __future__ import annotations

import math
from itertools import combinations

from pyspark.sql import Column
from pyspark.sql import functions as F


def occupied(rows: float, cells: float) -> float:
    """Expected number of occupied cells; exact also where cells is huge."""
    if cells <= 1:
        return float(min(rows, 1, cells))
    return -cells * math.expm1(rows * math.log1p(-1 / cells))


def occupied_column(rows: Column, cells: Column) -> Column:
    """The same as a column expression."""
    return F.when(cells <= 1, F.least(rows, F.lit(1.0))).otherwise(-cells * F.expm1(rows * F.log1p(-1 / cells)))


def expected_rows(cards, rows: float) -> float:
    """Of one cuboid over dimensions of these cardinalities."""
    return occupied(rows, math.prod(cards))


def expected_cube_rows(cards, rows: float) -> float:
    return sum(expected_rows(c, rows) for n in range(len(cards) + 1) for c in combinations(cards, n))


def expected_cube_rows_uniform(k: int, card: int, rows: float) -> float:
    """Equal cardinalities: one term a level of the lattice."""
    return sum(math.comb(k, i) * occupied(rows, float(card) ** i) for i in range(k + 1))


def cube_ratio(cards, rows: float) -> float:
    return expected_cube_rows(cards, rows) / rows


def budget_rows(memory_bytes: float, columns: int, value_bytes: int = 8, copies: float = 3.0) -> int:
    """Rows that fit in a task: values in memory over columns, with ``copies`` of the data alive at once."""
    return max(1, int(memory_bytes / value_bytes / columns / copies))


def values_in(memory_bytes: float, value_bytes: int = 4) -> float:
    return memory_bytes / value_bytes

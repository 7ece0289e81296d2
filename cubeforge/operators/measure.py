"""CPU, sort work and estimated I/O of the array kernel, measured inside tasks."""

from __future__ import annotations

import time
from collections.abc import Iterator
from itertools import product

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.operators.kernel import Counters, load, scan
from cubeforge.plans.chains import sort_plan
from cubeforge.plans.iomodel import cpu_share, io_seconds
from cubeforge.sources.tables import MODULUS, MULTIPLIERS

COST = "k long, card long, share boolean, t long, sorts long, positions long, skipped long, moved long, cube_rows long, cpu_s double, wall_s double, io_s double, cpu_share double"


def _cost(
    data: pa.Table,
    dims: tuple[str, ...],
    card: int,
    share: bool,
    how: str = "lex",
    value_bytes: int = 4,
    rate: float = 1.5e6,
    repeat: int = 1,
) -> tuple:
    """One row of ``COST`` for the cube of a sum over ``m``: the least CPU of ``repeat`` runs; I/O of input and output at ``rate``."""
    best = None
    for _ in range(repeat):
        codes, cards, _, states = load(data, dims, [("m", "sum")])
        counters, began = Counters(), time.perf_counter()
        for _ in scan(sort_plan(dims, how=how), codes, cards, states, share, counters):
            pass
        wall = time.perf_counter() - began
        if best is None or counters.cpu_s < best[0].cpu_s:
            best = counters, wall
    c, wall = best
    io = io_seconds((c.rows + c.out_rows) * (len(dims) + 1) * value_bytes, rate)
    return len(dims), card, share, c.rows, c.sorts, c.positions, c.skipped, c.moved, c.out_rows, c.cpu_s, wall, io, cpu_share(c.cpu_s, io)


def kernel_cost(df: DataFrame, dims, shares=(True, False), card: int = 0, how: str = "lex") -> DataFrame:
    """``COST`` rows for ``df`` as one piece: its rows meet in one task, as a piece's do, none come to the driver."""
    dims = tuple(dims)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pd.DataFrame]:
        held = [b for b in batches if b.num_rows]
        if held:
            data = pa.Table.from_batches(held)
            rows = [_cost(data, dims, card, share, how) for share in shares]
            yield pa.RecordBatch.from_pandas(pd.DataFrame(rows, columns=[f.split()[0] for f in COST.split(", ")]), preserve_index=False)

    return df.select(*dims, "m").coalesce(1).mapInArrow(run, COST)


def kernel_series(spark: SparkSession, sizes, ks, cards, shares=(True,), repeat: int = 1) -> DataFrame:
    """``COST`` rows over a grid of rows, dimensions and cardinalities: uniform inputs, made and measured in a task each."""
    grid = [(int(t), int(k), int(c), bool(x)) for t, k, c, x in product(sizes, ks, cards, shares)]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import numpy as np

        for f in frames:
            for t, k, card, share in f.itertuples(index=False):
                draw = np.random.default_rng(t * 31 + k * 7 + card)
                dims = tuple(f"d{i + 1}" for i in range(k))
                data = pa.table({**{d: draw.integers(1, card + 1, t) for d in dims}, "m": draw.integers(0, 1000, t)})
                yield pd.DataFrame([_cost(data, dims, card, share, repeat=repeat)], columns=[x.split()[0] for x in COST.split(", ")])

    cells = spark.createDataFrame(grid, "t long, k long, card long, share boolean")
    return cells.repartition(len(grid), F.col("t"), "k", "card", "share").mapInPandas(run, COST)


SHARES = (1, 3, 10)  # of a table's rows, by size of piece


def table_series(keyed: DataFrame, rows: int, ks, cards, slot_rows: int = 10_000) -> DataFrame:
    """``COST`` rows over pieces of a table (h: a key under 2**31 - 1, m), each row in one piece: for every k and cardinality pieces of 1, 3 and 10 slots.

    A slot has ``slot_rows`` rows, fewer in a table that is too small for one piece of each kind. Dimensions are made of the key in the task.
    """
    grid, wide = [(int(k), int(c)) for k, c in product(ks, cards)], sum(SHARES)
    repeats = max(1, rows // (slot_rows * wide * len(grid)))
    size = sum((F.col("at") >= F.lit(sum(SHARES[: i + 1]))).cast("int") for i in range(len(SHARES) - 1))
    slot = F.pmod(F.xxhash64("h", "m"), F.lit(repeats * len(grid) * wide)).cast("int")
    pieces = keyed.select("h", "m", slot.alias("slot")).select("h", "m", F.expr(f"slot div {wide}").alias("piece"), (F.col("slot") % wide).alias("at")).select("h", "m", "piece", size.alias("size"))

    def run(data: pa.Table) -> pa.Table:
        k, card = grid[data.column("piece")[0].as_py() % len(grid)]
        h = data.column("h").to_numpy()
        made = {f"d{i + 1}": h * q % MODULUS // 1021 % card + 1 for i, q in enumerate(MULTIPLIERS[:k])}
        row = _cost(pa.table({**made, "m": data.column("m")}), tuple(made), card, True)
        return pa.Table.from_pandas(pd.DataFrame([row], columns=[f.split()[0] for f in COST.split(", ")]), preserve_index=False)

    return pieces.groupBy("piece", "size").applyInArrow(run, COST)


def exponents(series: DataFrame, by=("k", "card")) -> DataFrame:
    """The exponent of CPU seconds in the rows: least squares on logarithms, per ``by``."""
    x, y = F.log("t"), F.log(F.greatest("cpu_s", F.lit(1e-6)))
    return series.groupBy(*by).agg(F.regr_slope(y, x).alias("exponent"), F.count("*").alias("points"))


def sharing_ratio(series: DataFrame) -> DataFrame:
    """CPU seconds and sorted rows with sharing over those without."""
    cpu = lambda on: F.max(F.when(F.col("share") == F.lit(on), F.col("cpu_s")))
    moved = lambda on: F.max(F.when(F.col("share") == F.lit(on), F.col("moved")))
    return series.groupBy("t", "k", "card").agg((cpu(True) / cpu(False)).alias("cpu_ratio"), (moved(True) / moved(False)).alias("sorted_ratio"))

"""Plans and models as tables."""

from __future__ import annotations

from math import comb, prod

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from cubeforge.functions.tabled import register_udtfs
from cubeforge.operators.cube import cube, measure_rows
from cubeforge.operators.measure import exponents, kernel_cost, kernel_series, sharing_ratio, table_series
from cubeforge.plans import iomodel
from cubeforge.plans.chains import chain_cover, chain_order, sort_plan
from cubeforge.plans.lattice import Lattice, edges_df, lattice_df
from cubeforge.plans.matching import EdgeCost, matched_tree, paths_of
from cubeforge.plans.sizes import cube_ratio, expected_cube_rows_uniform, occupied_column
from cubeforge.plans.spec import CubeSpec
from cubeforge.plans.staged import prefix_tree
from cubeforge.plans.stats import profile, regime, transition
from cubeforge.sources.tables import keyed_lines, table
from cubeforge.workloads import FOUR, SIX, cube_sql, uniform

#: The published example: seven dimensions of 100 values, 2e8 rows, memory for 2.4e7 values.
CARDS, ROWS, MEMORY = [100] * 7, 2e8, 2.4e7
PIECE_SECONDS = {6: 508.0, 5: 317.0, 4: 189.0, 3: 37.0}


def _values(rows: list[tuple], names: str) -> str:
    text = lambda v: "null" if v is None else f"'{v}'" if isinstance(v, str) else str(v).lower() if isinstance(v, bool) else f"cast({v} as bigint)" if isinstance(v, int) else f"cast({v!r} as double)"
    return f"select * from (values {', '.join('(' + ', '.join(map(text, row)) + ')' for row in rows)}) t({names})"


def _nodes_sql(k: int) -> str:
    return f"select gid, count(*)::bigint as n_cells from ({cube_sql(SIX, 'count(*) as n', [f'\"{c}\"' for c in SIX.dims[:k]])}) group by gid"


def _chains_rows() -> list[tuple]:
    rows = []
    for i, c in enumerate(chain_cover("ABCD")):
        rows.append((i, ">".join("".join(sorted(n)) or "-" for n in c), "".join(chain_order(c, "ABCD"))))
    return rows


def register(r) -> None:
    r.add("lattice_nodes", lambda spark, d: lattice_df(spark, 6).join(_nodes(spark, d, 6), "gid"), f"select gid, cast(6 - bit_count(gid) as int) as width, n_cells from ({_nodes_sql(6)})")
    r.add(
        "lattice_edges",
        lambda spark, d: _with_cells(spark, d, edges_df(spark, 6), 6, "parent", "child"),
        f"with n as ({_nodes_sql(6)}) select p.gid as parent, c.gid as child, p.n_cells as parent_cells, c.n_cells as child_cells from n p join n c on p.gid & c.gid = p.gid and bit_count(c.gid) = bit_count(p.gid) + 1",
    )
    r.add(
        "jn_theta_lattice",
        lambda spark, d: _with_cells(spark, d, _derivable(spark, 5), 5, "finer", "coarser"),
        f"with n as ({_nodes_sql(5)}) select a.gid as finer, b.gid as coarser, a.n_cells as finer_cells, b.n_cells as coarser_cells from n a join n b on a.gid & b.gid = a.gid and a.gid <> b.gid",
    )
    chains = [
        (0, "ABCD>ABC>AB>A>-", "ABCD"),
        (1, "ABD>AD>D", "DAB"),
        (2, "ACD>AC>C", "CAD"),
        (3, "BCD>BC>B", "BCD"),
        (4, "BD", "BD"),
        (5, "CD", "CD"),
    ]
    r.add(
        "chains_k4",
        _chains_of_table,
        f"select c.n, c.chain, c.sort_order, n.n_cells from ({_values([(*c, sum(1 << i for i, x in enumerate('DCBA') if x not in c[1].split('>')[0])) for c in chains], 'n, chain, sort_order, gid')}) c join ({_nodes_sql(4)}) n on c.gid = n.gid",
    )
    r.add(
        "chain_counts",
        _chain_counts,
        f"select c.k, c.n_chains, n.n_rows from ({_values([(k, comb(k, k // 2)) for k in range(1, 11)], 'k, n_chains')}) c join (select l_orderkey % 10 + 1 as k, count(*) as n_rows from lineitem group by 1) n on c.k = n.k",
    )
    steps = [(0, "ABCD", 0), (1, "BCD", 0), (2, "BD", 1), (3, "CAD", 0), (4, "CD", 1), (5, "DAB", 0)]
    r.add(
        "sort_plan_k4",
        lambda spark, d: spark.createDataFrame(
            [(i, "".join(s.order), s.shared) for i, s in enumerate(sort_plan("ABCD"))],
            "n long, sort_order string, shared long",
        ),
        _values(steps, "n, sort_order, shared"),
    )
    r.add("matched_tree_k4", _matched_tree)
    r.add("matched_levels_k4", _matched_levels, "select cast(15 as bigint) as n_edges, true as one_sorted_edge_a_parent, true as enough_paths")
    r.add("prefix_tree_k4", lambda spark, d: spark.createDataFrame(sorted(prefix_tree(4).items()), "child long, parent long"), _PREFIX_SQL)
    r.add(
        "piece_census_ex",
        lambda spark, d: spark.createDataFrame(sorted(iomodel.piece_census(CARDS, ROWS, MEMORY).items()), "dims long, pieces long"),
        _values([(3, 101), (4, 100), (5, 100), (6, 100)], "dims, pieces"),
    )
    r.add("model_cuboid_rows", _cuboid_rows, _CUBOID_ROWS_OF_TABLE)
    r.add("model_cube_ratio", _cube_ratio, _RATIO_SQL)
    r.add("model_cube_ratio_whole", lambda spark, d: _cube_ratio(spark, d, range(1, 10), (4, 16, 64, 256, 1024, 4096)))
    r.add(
        "model_io_three_methods",
        _three_methods,
        _values(
            [("divide", 10.4, 11.5), ("matched", 104.9, 105.1), ("staged", 21.0, 21.6)],
            "method, at_least, at_most",
        ).replace("select *", "select method, true as within"),
    )
    r.add("model_io_growth", _io_growth, "select true as divide_is_linear, true as matched_is_exponential")
    r.add(
        "model_cpu_pieces",
        _cpu_pieces,
        "select count(l_extendedprice) as n_rows, cast(100 * 508 + 100 * 317 + 100 * 189 + 101 * 37 as double) as cpu_s, round(105137 / (count(l_extendedprice) * 32 / 1.5e6::double), 1) as passes from lineitem",
    )
    r.add("model_regimes", _regimes, _values([(16, 5), (64, 4), (1024, 2), (4096, 2)], "card, first_sparse_k"))
    r.add(
        "sparsity_stats",
        _sparsity,
        "select count(*)::bigint as n_rows, count(distinct l_partkey)::bigint as parts, count(distinct l_suppkey)::bigint as supps, count(*) < count(distinct l_partkey) * count(distinct l_suppkey) as sparse from lineitem",
    )
    r.add(
        "sharing_counters",
        _sharing,
        _values([(6, 20, 82, 19), (7, 35, 169, 42), (8, 70, 373, 118), (9, 126, 760, 249)], "k, sorts, positions, shared"),
    )
    r.add("kernel_cost_sharing", _kernel_cost)
    r.add("kernel_cost_growth", _kernel_growth)
    r.add("w_cost_series", lambda spark, d: _series(spark, (10_000, 100_000), (1, 3, 5, 7)))
    r.add("w_sharing_ratio", lambda spark, d: sharing_ratio(_series(spark, (100_000,), (3, 5, 7), shares=(True, False), repeat=3)))
    r.add("w_piece_seconds", _piece_seconds)
    r.add("model_io_passes", _io_passes, _IO_PASSES)
    r.add("model_io_series", _io_series)
    r.add("ud_udtf_chains", _udtf_chains, _values([(chain, order) for _, chain, order in chains], "chain, sort_order"))
    r.add("ud_udtf_lattice", _udtf_lattice, "select range as gid, cast(5 - bit_count(range) as bigint) as width from range(32)")
    r.add("ud_pandas_scalar_expected_rows", _pandas_scalar, _CUBOID_ROWS_SQL)


_PREFIX_SQL = """
with n as (select range as g from range(16)), o as (
  select g, list_filter([1, 2, 3, 4], lambda i: (g >> (4 - i)) & 1 = 0) as dims from n
), p as (
  select c.g as child, f.g as parent, list_count(list_filter(range(1, len(c.dims) + 1), lambda i: f.dims[1:i] = c.dims[1:i])) as shared
  from o c join o f on f.g & c.g = f.g and bit_count(xor(f.g, c.g)) = 1
)
select child, arg_max(parent, shared * 100 - parent) as parent from p group by child
"""
_CUBOID_ROWS_SQL = """
select l.gid, cast(round(case when s <= 1 then 1 else s * (1 - pow(1 - 1.0 / s, 60000)) end) as bigint) as expected from (
  select range as gid, pow(20.0, 4 - bit_count(range)) as s from range(16)) l
"""
_CUBOID_ROWS_OF_TABLE = f"""
with c as (select count(l_extendedprice) as t, count(distinct l_linenumber) as a, count(distinct l_returnflag) as b, count(distinct l_linestatus) as c, count(distinct year(l_shipdate)) as d from lineitem),
s as (select range as gid, t, cast(case when range & 8 = 0 then a else 1 end * case when range & 4 = 0 then b else 1 end * case when range & 2 = 0 then c else 1 end * case when range & 1 = 0 then d else 1 end as double) as s from range(16), c)
select s.gid, cast(round(case when s <= 1 then least(t, 1) else s * (1 - pow(1 - 1 / s, t)) end) as bigint) as expected, n.n_cells as actual from s join ({_nodes_sql(4)}) n on s.gid = n.gid
"""
_RATIO_SQL = "select k.range as k, c.card, cast(round((select sum(x.ways * (case when pow(c.card, x.i) <= 1 then 1 else pow(c.card, x.i) * (1 - pow(1 - 1.0 / pow(c.card, x.i), (select count(l_extendedprice) from lineitem))) end)) from (values (1, 0, 1), (1, 1, 1), (2, 0, 1), (2, 1, 2), (2, 2, 1), (3, 0, 1), (3, 1, 3), (3, 2, 3), (3, 3, 1)) x(k, i, ways) where x.k = k.range) / 1000.0) as bigint) as kilo_rows from range(1, 4) k, (values (cast(4 as bigint)), (16), (64), (256)) c(card)"


def _derivable(spark, k):
    a, b = lattice_df(spark, k).select(F.col("gid").alias("finer")), lattice_df(spark, k).select(F.col("gid").alias("coarser"))
    return a.join(F.broadcast(b), (F.col("finer").bitwiseAND(F.col("coarser")) == F.col("finer")) & (F.col("finer") != F.col("coarser")))  # 2^k rows


def _four_cost(spark, d) -> EdgeCost:
    stats = profile(FOUR(spark, d), FOUR.dims)
    return EdgeCost([stats.cards[x] for x in FOUR.dims], stats.rows)


def _matched_tree(spark, d):
    return spark.createDataFrame(
        [(e.parent, e.child, e.sorted) for e in matched_tree(4, _four_cost(spark, d))],
        "parent long, child long, is_sorted boolean",
    )


def _matched_levels(spark, d):
    tree = matched_tree(4, _four_cost(spark, d))
    used = [e.parent for e in tree if e.sorted]
    return spark.createDataFrame(
        [(len(tree), len(used) == len(set(used)), len(paths_of(tree)) >= comb(4, 2))],
        "n_edges long, one_sorted_edge_a_parent boolean, enough_paths boolean",
    )


def _nodes(spark, d, k):
    """Cells of each node of the lattice over the first k of six dimensions of lineitem."""
    spec = CubeSpec(SIX.dims[:k], [("count", "*", "n")])
    return measure_rows(cube(SIX(spark, d), spec, "chain")).withColumnRenamed("n_rows", "n_cells")


def _with_cells(spark, d, pairs, k, left, right):
    nodes = _nodes(spark, d, k)
    for side in (left, right):
        pairs = pairs.join(F.broadcast(nodes.select(F.col("gid").alias(side), F.col("n_cells").alias(f"{side}_cells"))), side)  # 2^k rows
    return pairs.select(left, right, f"{left}_cells", f"{right}_cells")


def _chains_of_table(spark, d):
    """The chains over four dimensions, and the cells of each chain's finest node."""
    spec = CubeSpec("ABCD", [])
    rows = [(*row, spec.gid(row[1].split(">")[0])) for row in _chains_rows()]
    chains = spark.createDataFrame(rows, "n long, chain string, sort_order string, gid long")
    return chains.join(_nodes(spark, d, 4), "gid").select("n", "chain", "sort_order", "n_cells")


def _chain_counts(spark, d):
    """Lines by a number of dimensions, 1 to 10, and the chains that it takes."""
    chains = F.udf(lambda k: len(chain_cover(range(k))), "long")
    lines = table(spark, d, "lineitem").groupBy((F.col("l_orderkey") % 10 + 1).alias("k")).agg(F.count("*").alias("n_rows"))
    return lines.select("k", chains("k").alias("n_chains"), "n_rows")


def _lines(spark, d) -> int:
    return table(spark, d, "lineitem").agg(F.count("l_extendedprice")).first()[0]


def _cpu_pieces(spark, d):
    """CPU of the published example's pieces, as passes over lineitem at the published rate."""
    cpu = iomodel.cpu_divide(iomodel.piece_census(CARDS, ROWS, MEMORY), PIECE_SECONDS)
    n = table(spark, d, "lineitem").agg(F.count("l_extendedprice").alias("n_rows"))
    passes = F.lit(cpu) / (F.col("n_rows") * 32 / F.lit(1.5e6))
    return n.select("n_rows", F.lit(float(cpu)).alias("cpu_s"), F.round(passes, 1).alias("passes"))


def _cuboid_rows(spark, d):
    """Cells that the size model expects from the rows and cardinalities of lineitem, and those that there are: its dimensions are not independent."""
    stats = profile(SIX(spark, d), SIX.dims[:4], exact=True)
    spec = CubeSpec(SIX.dims[:4], [])
    cells = spark.createDataFrame([(g, float(prod(stats.cards[c] for c in spec.present(g)))) for g in range(16)], "gid long, cells double")
    expected = F.round(occupied_column(F.lit(float(stats.rows)), F.col("cells"))).cast("long")
    return cells.select("gid", expected.alias("expected")).join(_nodes(spark, d, 4).withColumnRenamed("n_cells", "actual"), "gid")


def _pandas_scalar(spark, d):
    @F.pandas_udf("double")
    def expected(cells: pd.Series) -> pd.Series:
        return pd.Series(np.where(cells <= 1, 1.0, -cells * np.expm1(60000 * np.log1p(-1 / np.maximum(cells, 1.5)))))

    return lattice_df(spark, 4).select(
        "gid",
        F.round(expected(F.pow(F.lit(20.0), (F.lit(4) - F.bit_count("gid")).cast("double")))).cast("long").alias("expected"),
    )


def _cube_ratio(spark, d, ks=range(1, 4), cards=(4, 16, 64, 256)):
    """Thousands of cube rows that as many rows as lineitem has make over k uniform dimensions."""
    t = _lines(spark, d)
    rows = [(k, c, round(expected_cube_rows_uniform(k, c, t) / 1000)) for k in ks for c in cards]
    return spark.createDataFrame(rows, "k long, card long, kilo_rows long")


def _three_methods(spark, d):
    got = {
        "divide": (iomodel.io_divide(CARDS, ROWS, MEMORY).total, 10.4, 11.5),
        "matched": (iomodel.io_matched(7).total, 104.9, 105.1),
        "staged": (iomodel.io_staged(CARDS, ROWS, MEMORY).total, 21.0, 21.6),
    }
    return spark.createDataFrame([(m, lo <= x <= hi) for m, (x, lo, hi) in got.items()], "method string, within boolean")


def _io_growth(spark, d):
    """Passes against k while pieces fit memory: at most three a dimension against C(k, k / 2) sorts."""
    ks = range(3, 13)
    divide = [iomodel.io_divide([1000] * k, 1e9, 2e9).total for k in ks]
    matched = [iomodel.io_matched(k).total for k in ks]
    return spark.createDataFrame(
        [(all(a <= 3 * k for a, k in zip(divide, ks, strict=True)), all(b / a > 1.3 for a, b in zip(matched, matched[2:], strict=False)))],
        "divide_is_linear boolean, matched_is_exponential boolean",
    )


def _regimes(spark, d):
    return spark.createDataFrame([(c, transition(c, 1_000_000)) for c in (16, 64, 1024, 4096)], "card long, first_sparse_k long")


def _sparsity(spark, d):
    row = table(spark, d, "lineitem").agg(
        F.count("*").alias("n_rows"),
        F.countDistinct("l_partkey").alias("parts"),
        F.countDistinct("l_suppkey").alias("supps"),
    )
    return row.withColumn("sparse", F.col("n_rows") < F.col("parts") * F.col("supps"))


def _sharing(spark, d):
    rows = []
    for k in range(6, 10):
        steps = sort_plan(tuple(range(k)))
        rows.append((k, len(steps), sum(len(s.order) for s in steps), sum(s.shared for s in steps)))
    return spark.createDataFrame(rows, "k long, sorts long, positions long, shared long")


def _kernel_cost(spark, d):
    """Cost of the array kernel with and without sharing, over the whole input as one piece."""
    from functools import reduce

    rows = [kernel_cost(uniform(k, 64)(spark, d), uniform(k, 64).dims, card=64) for k in (3, 5)]
    return reduce(lambda a, b: a.unionByName(b), rows)


def _kernel_growth(spark, d, ks=(1, 3, 5), cards=(16, 64, 1024, 4096)):
    """Exponents of CPU seconds in the rows of a piece, over all of lineitem."""
    return exponents(table_series(keyed_lines(table(spark, d, "lineitem")), _lines(spark, d), ks, cards))


def _series(spark, sizes, ks, cards=(16, 64, 1024, 4096), **options):
    return kernel_series(spark, sizes, ks, cards, **options)


def _piece_seconds(spark, d):
    """CPU of pieces of 3 to 6 free dimensions as the published example has them, at 20,000 rows, and what its census costs with that."""
    census = spark.createDataFrame(sorted(iomodel.piece_census(CARDS, ROWS, MEMORY).items()), "k long, pieces long")
    cost = kernel_series(spark, (20_000,), (3, 4, 5, 6), (100,), repeat=2).select("k", "t", "cube_rows", "cpu_s")
    return census.join(F.broadcast(cost), "k").withColumn("total_s", F.col("pieces") * F.col("cpu_s"))


def _io_passes(spark, d):
    """Passes of the three methods on the published example, in tenths."""
    got = {"divide": iomodel.io_divide(CARDS, ROWS, MEMORY), "matched": iomodel.io_matched(7), "staged": iomodel.io_staged(CARDS, ROWS, MEMORY)}
    return spark.createDataFrame([(m, round(10 * x.total)) for m, x in got.items()], "method string, tenths long")


#: Sizes over the relation's rows of suffixes of 5, 4 and 3 dimensions; those of 6 and 7 are full. Staged: five passes each, and two for two groupings as runs.
_IO_PASSES = """
with s as (select 1e10 * (1 - exp(-2e8 / 1e10)) / 2e8 as s5, 1e8 * (1 - exp(-2e8 / 1e8)) / 2e8 as s4)
select 'divide' as method, cast(round(10 * (2 + 3 + 3 + 3 * s5 + s4)) as bigint) as tenths from s
union all select 'matched', cast(10 * 3 * 35 as bigint)
union all select 'staged', cast(round(10 * (5 + 5 + 5 * s5 + 5 * s4 + 2 + 2 * s5)) as bigint) from s
"""


def _io_series(spark, d):
    """Passes against k where any one partition fits memory and hardly anything beside it: linear, quadratic, exponential."""
    rows = []
    for k in range(4, 13):
        cards, t = [1000] * k, 1e9
        memory = 1.05 * t / 1000 * (k + 1)
        rows.append((k, iomodel.io_divide(cards, t, memory).total, iomodel.io_staged(cards, t, memory).total, iomodel.io_matched(k).total))
    return spark.createDataFrame(rows, "k long, divide double, staged double, matched double")


def _udtf_chains(spark, d):
    register_udtfs(spark)
    return spark.sql("select chain, sort_order from cube_chains('A,B,C,D')")


def _udtf_lattice(spark, d):
    register_udtfs(spark)
    return spark.sql("select gid, width from cube_lattice(5)")


__all__ = ["Lattice", "cube_ratio", "regime", "register"]

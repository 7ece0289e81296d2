"""Registered queries against their SQL on the smallest tables, and the entry points."""

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from cubeforge.queries import everything
from tests.conftest import SMALL

#: One of each kind here; the others differ in options that test_cubes covers. All of them run in the driver's comparison.
PICKED = (
    "cube_intro_sales", "cube_divide_value", "cube_divide_unfold2", "cube_divide_all_phases", "cube_divide_skew", "cube_multi_agg", "cube_null_dims", "cube_string_dims_coded", "cube_zero_dims",
    "cube_avg_ext", "cube_matched_sort", "cube_staged_prefix", "cube_dense_array", "lattice_nodes", "lattice_edges", "chains_k4", "chain_counts", "prefix_tree_k4", "piece_census_ex", "model_cube_ratio",
    "model_io_three_methods", "sharing_counters", "w_cards_k3_c16", "w_text_meta", "sl_share_of_parent", "sl_render_all", "sl_null_point", "gs_grouping_sets", "gs_partial_cube", "ag_pivot", "jn_asof", "jn_interval",
    "jn_null_safe", "wd_topk_per_cuboid", "wd_running", "so_nulls_last", "st_union_fragments", "fn_dates", "fn_json_props", "io_csv", "io_partitioned_by_gid", "sm_complete_cube", "sm_tumbling_cube", "sm_incremental_merge", "ud_udtf_chains",
    "sm_session", "sm_late_data", "sm_static_join", "model_io_passes", "measure_cube_ratio",
)


@pytest.mark.parametrize("name", PICKED)
def test_against_sql(spark, same, name):
    found = everything()
    same(found.queries[name](spark, SMALL), found.sql[name])


def test_names_agree():
    found = everything()
    assert set(found.sql) <= set(found.queries) and set(found.queries) <= set(entry.queries()) and set(entry.oracle_sql()) <= set(entry.queries())


def test_names_need_no_session():
    """The driver lists queries and SQL before it starts Spark."""
    import subprocess
    import sys
    from pathlib import Path

    code = "import __spark_entry__ as e; assert e.queries() and e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], cwd=Path(__file__).resolve().parent.parent, check=True)


def test_entry(spark):
    rows = entry.entry(spark)
    assert rows.columns == ["supp", "part", "month", "gid", "sum_m"] and rows.count() > 0


def test_estimate_near_actual(spark):
    from cubeforge.operators.cube import cube, measure_rows
    from cubeforge.plans.sizes import expected_rows
    from cubeforge.plans.spec import CubeSpec
    from cubeforge.workloads import uniform

    relation = uniform(4, 16)
    spec = CubeSpec(relation.dims, [("sum", "m", "s")])
    actual = {r["gid"]: r["n_rows"] for r in measure_rows(cube(relation(spark, SMALL), spec)).collect()}
    for g, n in actual.items():
        assert abs(expected_rows([16] * len(spec.present(g)), 6000) - n) <= max(3, 0.02 * n)


def test_late_rows_are_dropped(spark, tmp_path):
    import datetime as dt

    from pyspark.sql import functions as F

    from cubeforge.streaming.cubes import drained, windowed_cube

    at = dt.datetime(2024, 1, 1)
    schema = "ts timestamp, k long, m long"
    for i, rows in enumerate([[(at + dt.timedelta(hours=h), 1, 1) for h in range(30)], [(at + dt.timedelta(hours=40), 1, 1)], [(at, 1, 100), (at + dt.timedelta(hours=80), 1, 1)]]):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        assert i < 3
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("latestFirst", "false").parquet(str(tmp_path / "in"))
    out = drained(windowed_cube(stream, ("k",), "m", "1 day", "1 hour")).where("gid = 0").select(F.col("window.start").alias("s"), "n").orderBy("s").collect()
    assert out[0]["n"] == 24


def test_bench9_covers_all_orders(spark, same):
    found = everything()
    same(found.queries["w_bench9"](spark, SMALL), found.sql["w_bench9"])
    total = spark.read.parquet(f"{SMALL}/lineitem.parquet").agg(F.sum(F.round(F.col("l_extendedprice") * 100).cast("long"))).first()[0]
    assert found.queries["w_bench9"](spark, SMALL).where("gid = 511").first()["total"] == total


@pytest.mark.parametrize("how", ["left", "right", "full", "semi", "anti"])
def test_joins_read_all_orders(spark, same, how):
    found = everything()
    rows = found.queries[f"jn_{how}"](spark, SMALL)
    same(rows, found.sql[f"jn_{how}"])
    if how in ("left", "right", "full"):
        assert rows.where("o_orderkey is not null").count() == spark.read.parquet(f"{SMALL}/orders.parquet").count()


@pytest.mark.parametrize("name", ["w_cards_k1_c4096", "w_cards_k7_c16", "w_cards_k9_c4096"])
def test_whole_grid_of_cards(spark, same, name):
    found = everything()
    assert {f"w_cards_k{k}_c{c}" for k in (1, 3, 5, 7, 9) for c in (16, 64, 1024, 4096)} <= set(found.queries)
    same(found.queries[name](spark, SMALL), found.sql[name])


def test_whole_ratio_model(spark):
    """Against 80-digit arithmetic."""
    from decimal import Decimal, localcontext
    from math import comb

    rows = everything().queries["model_cube_ratio_whole"](spark, SMALL).collect()
    rows_in = spark.read.parquet(f"{SMALL}/lineitem.parquet").count()
    assert len(rows) == 54
    with localcontext() as c:
        c.prec = 80
        for r in rows:
            cells = [Decimal(r["card"]) ** i for i in range(r["k"] + 1)]
            exact = sum(comb(r["k"], i) * n * (1 - (1 - 1 / n) ** rows_in) for i, n in enumerate(cells)) / 1000
            assert abs(r["kilo_rows"] - exact) <= Decimal("0.51")


def test_approximate_queries_are_near_the_exact(spark):
    from cubeforge.workloads import FOUR, SALES

    run = lambda name: everything().queries[name](spark, SMALL)
    exact = {r["flag"]: r for r in FOUR(spark, SMALL).groupBy("flag").agg(F.countDistinct("part").alias("parts"), F.sort_array(F.collect_list("m")).alias("m")).collect()}
    for r in run("ag_approx_distinct").collect():
        assert abs(r["parts"] - exact[r["flag"]]["parts"]) <= 0.15 * exact[r["flag"]]["parts"]
    for r in run("ag_percentile_approx").collect():
        m = exact[r["flag"]]["m"]
        assert m[int(0.49 * len(m))] <= r["median"] <= m[int(0.51 * len(m))]
    for name, relation, dims, column in (("ag_hll_cube", FOUR, ("supp", "flag"), "part"), ("cube_approx_distinct_ext", SALES, SALES.dims, "m"), ("cube_theta_ext", SALES, SALES.dims, "m")):
        true = relation(spark, SMALL).cube(*dims).agg(F.grouping_id().alias("gid"), F.countDistinct(column).alias("exact"))
        got = run(name)
        value = got.columns[-1]
        on = [got["gid"] == true["gid"], *[got[d].eqNullSafe(true[d]) for d in dims]]
        rows = got.join(true, on).select(value, "exact").collect()
        assert len(rows) == got.count() == true.count()
        assert all(abs(r[0] - r[1]) <= max(1, 0.1 * r[1]) for r in rows)


def test_approximate_medians(spark):
    from cubeforge.workloads import NULLED

    got = everything().queries["cube_kll_ext"](spark, SMALL)
    true = NULLED(spark, SMALL).cube(*NULLED.dims).agg(F.grouping_id().alias("gid"), F.sort_array(F.array_compact(F.collect_list("m"))).alias("m"))
    on = [got["gid"] == true["gid"], *[got[d].eqNullSafe(true[d]) for d in NULLED.dims]]
    rows = got.join(true, on).select("median", "n", true["m"]).collect()
    assert len(rows) == got.count()
    for median, n, m in rows:
        assert n == len(m) and (median is None) == (not m)
        if m:
            assert m[max(0, int(0.45 * n) - 2)] <= median <= m[min(n - 1, int(0.55 * n) + 2)]


def test_streams_without_input(spark, tmp_path):
    from cubeforge.plans.spec import CubeSpec
    from cubeforge.streaming.cubes import complete_cube, drained, maintained_cube

    (tmp_path / "in").mkdir()
    stream = lambda: spark.readStream.schema("ts timestamp, k long, m long").parquet(str(tmp_path / "in"))
    assert drained(complete_cube(stream(), ("k",), "m"), "complete").count() == 0
    assert drained(stream().select("k")).count() == 0
    spec = CubeSpec(("k",), [("sum", "m", "s")])
    assert maintained_cube(stream(), spec).count() == 0
    with pytest.raises(ValueError, match="maintained"):
        maintained_cube(stream(), CubeSpec(("k",), [("avg", "m", "s")]))


def test_a_maintained_cube_goes_on_and_counts_no_batch_twice(spark, tmp_path):
    import shutil

    from cubeforge.plans.spec import CubeSpec
    from cubeforge.streaming.cubes import maintained_cube

    spec = CubeSpec(("k",), [("sum", "m", "s"), ("count", "*", "n")])
    stream = lambda: spark.readStream.schema("k long, m long").parquet(str(tmp_path / "in"))
    at = str(tmp_path / "cube")
    spark.createDataFrame([(1, 5), (2, 7)], "k long, m long").write.mode("append").parquet(str(tmp_path / "in"))
    maintained_cube(stream(), spec, at)
    spark.createDataFrame([(1, 1)], "k long, m long").write.mode("append").parquet(str(tmp_path / "in"))
    rows = lambda df: {(r["k"], r["gid"]): (r["s"], r["n"]) for r in df.collect()}
    want = {(1, 0): (6, 2), (2, 0): (7, 1), (None, 1): (13, 3)}
    assert rows(maintained_cube(stream(), spec, at)) == want  # a restarted stream goes on from its last version
    (tmp_path / "cube/checkpoint/commits/1").unlink()  # the batch was merged, but the stream has not noted that
    for crc in (tmp_path / "cube/checkpoint/commits").glob(".1.crc"):
        crc.unlink()
    assert rows(maintained_cube(stream(), spec, at)) == want
    shutil.rmtree(at)


def test_model_io_series_on_whole_numbers(spark):
    """The matched method counts whole sorts: its passes are a double like the others."""
    from math import comb

    rows = {r["k"]: r for r in everything().queries["model_io_series"](spark, SMALL).collect()}
    assert sorted(rows) == list(range(4, 13))
    assert all(r["matched"] == 3.0 * comb(k, k // 2) and 0 < r["divide"] < r["staged"] < r["matched"] for k, r in rows.items() if k > 6)


OF_TABLE = ("chain_counts", "chains_k4", "io_range_source", "jn_theta_lattice", "lattice_edges", "lattice_nodes", "model_cpu_pieces", "model_cube_ratio", "model_cuboid_rows")


@pytest.mark.parametrize("name", OF_TABLE)
def test_plans_are_of_the_given_table(spark, same, name, tmp_path):
    """They were made up: without a table they gave the same rows."""
    found = everything()
    same(found.queries[name](spark, SMALL), found.sql[name])
    with pytest.raises(Exception, match="(?i)path"):
        found.queries[name](spark, str(tmp_path)).collect()


def test_growth_of_kernel_cost_is_of_the_given_table(spark, tmp_path):
    """Every line is in one piece; the pieces of each kind are of three sizes."""
    from cubeforge.operators.measure import table_series
    from cubeforge.sources.tables import keyed_lines

    lines = keyed_lines(spark.read.parquet(f"{SMALL}/lineitem.parquet"))
    series = table_series(lines, lines.count(), (1, 3), (16, 64), slot_rows=50).collect()
    assert sum(r["t"] for r in series) == lines.count() and len(series) == 3 * 4 * (lines.count() // (50 * 14 * 4))
    rows = everything().queries["kernel_cost_growth"](spark, SMALL).collect()
    assert len(rows) == 12 and all(r["points"] == 3 for r in rows)
    with pytest.raises(Exception, match="(?i)path"):
        everything().queries["kernel_cost_growth"](spark, str(tmp_path)).collect()

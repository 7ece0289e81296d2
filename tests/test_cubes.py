"""Every method against brute force on hand-made inputs; laws of the cube; plans of the queries."""

import datetime as dt
from collections import defaultdict
from decimal import Decimal

import pytest
from pyspark.sql import functions as F

from cubeforge.operators.baselines import OverBudget, rollup_from
from cubeforge.operators.cube import METHODS, coded_cube, cube, cuboid, digest
from cubeforge.operators.divide import bound_parts, divide_cube, partition
from cubeforge.operators.kernel import Counters, load, scan
from cubeforge.plans.chains import sort_plan
from cubeforge.plans.spec import CubeSpec
from tests.conftest import bag

DIMS = ("a", "b", "c")
AGGS = [("sum", "m", "s"), ("count", "m", "n"), ("min", "m", "lo"), ("max", "m", "hi"), ("count", "*", "rows")]


def brute(rows, k):
    """rows: k dims and a measure."""
    groups = defaultdict(list)
    for r in rows:
        for g in range(1 << k):
            key = tuple(None if g >> (k - 1 - i) & 1 else r[i] for i in range(k))
            groups[(*key, g)].append(r[k])
    out = []
    for key, ms in groups.items():
        own = [m for m in ms if m is not None]
        out.append((*key, sum(own) if own else None, len(own), min(own, default=None), max(own, default=None), len(ms)))
    return out


def rows_of(kind):
    if kind == "plain":
        return [(i % 3, "xyz"[i % 2], i % 5, i * 7 % 11) for i in range(40)]
    if kind == "one":
        return [(1, "x", 2, 5)]
    if kind == "equal":
        return [(1, "x", 2, 5)] * 9
    if kind == "nulls":
        return [(None, "x", 1, 1), (1, None, 1, None), (1, "x", None, 3), (None, None, None, 4), (None, "x", 1, None), (1, "é", 1, 2)]
    if kind == "constant":
        return [(7, "x", i % 2, i) for i in range(30)]
    return []


KINDS = ("plain", "one", "equal", "nulls", "constant", "empty")


def frame(spark, kind):
    return spark.createDataFrame(rows_of(kind), "a long, b string, c int, m long")


@pytest.mark.parametrize("kind", KINDS)
@pytest.mark.parametrize("method", METHODS)
def test_methods(spark, kind, method):
    got = cube(frame(spark, kind), CubeSpec(DIMS, AGGS), method)
    assert got.columns == [*DIMS, "gid", "s", "n", "lo", "hi", "rows"]
    assert bag(got.collect()) == bag(brute(rows_of(kind), 3))


@pytest.mark.parametrize("kind", ("plain", "nulls", "constant"))
@pytest.mark.parametrize("options", [{}, {"scheme": "hash", "n_parts": 2}, {"scheme": "range"}, {"unfold": 2}, {"unfold": 3}, {"unfold": "all_phases"}, {"kernel": "native"}, {"order": ("c", "a", "b")}, {"share": False}, {"skew": False}])
def test_divided(spark, kind, options):
    got = divide_cube(frame(spark, kind), CubeSpec(DIMS, AGGS), budget_rows=3, **options)
    assert bag(got.all().collect()) == bag(brute(rows_of(kind), 3))
    assert got.finest.where("gid <> 0").isEmpty() and got.rest.where("gid = 0").isEmpty()


def test_phases_emit_each_grouping_once(spark):
    got = divide_cube(frame(spark, "plain"), CubeSpec(DIMS, AGGS), budget_rows=3, order=DIMS, skew=False)
    sizes = [len(p.gids) for p in got.trace.phases]
    assert sizes == [4, 2, 1] and {g for p in got.trace.phases for g in p.gids} == set(range(7))


def test_only_heavy_values_divide_again(spark):
    rows = [(0 if i < 60 else i, "xy"[i % 2], i % 10, i) for i in range(100)]
    got = divide_cube(spark.createDataFrame(rows, "a long, b string, c int, m long"), CubeSpec(DIMS, AGGS), budget_rows=20, order=DIMS)
    assert got.trace.phases[0].heavy == 1 and got.trace.phases[1].pinned == ("a", "c")[:1] + got.trace.phases[1].pinned[1:]
    assert bag(got.all().collect()) == bag(brute(rows, 3))


def test_types_of_dimensions(spark):
    rows = [(dt.date(2024, 1, i % 3 + 1), dt.datetime(2024, 1, 1, i % 2), Decimal(f"{i % 2}.50"), i % 2 == 0, float("nan") if i % 3 else -0.0 if i % 2 else 0.0, i) for i in range(12)]
    df = spark.createDataFrame(rows, "d date, t timestamp, e decimal(6,2), f boolean, g double, m long")
    spec = CubeSpec(("d", "t", "e", "f", "g"), [("sum", "m", "s")])
    want = bag(cube(df, spec, "expand").collect())
    for options in ({"budget_rows": 2}, {"budget_rows": 2, "kernel": "native"}, {}):
        assert bag(cube(df, spec, **options).collect()) == want
    assert bag(coded_cube(df, CubeSpec(("d", "e", "f"), [("sum", "m", "s")])).collect()) == bag(cube(df, CubeSpec(("d", "e", "f"), [("sum", "m", "s")]), "expand").collect())


def test_measures(spark):
    df = spark.createDataFrame([(1, Decimal("1.25"), 0.5, True, 6), (1, Decimal("2.25"), 1.5, False, 3), (2, None, None, None, None)], "a long, d decimal(10,2), x double, f boolean, i long")
    spec = CubeSpec(("a",), [("sum", "d", "sd"), ("sum", "x", "sx"), ("bool_or", "f", "any_f"), ("bool_and", "f", "all_f"), ("bit_and", "i", "ba"), ("bit_or", "i", "bo"), ("bit_xor", "i", "bx"), ("avg", "x", "av"), ("stddev_pop", "x", "sdv")])
    want = bag(cube(df, spec, "expand").collect())
    assert bag(cube(df, spec, budget_rows=1).collect()) == want and bag(cube(df, spec, "chain").collect()) == want
    plain = CubeSpec(("a",), [("sum", "x", "sx"), ("bool_or", "f", "any_f"), ("bool_and", "f", "all_f"), ("bit_and", "i", "ba"), ("min", "x", "lo")])
    assert bag(cube(df, plain, budget_rows=1).collect()) == bag(cube(df, plain, "expand").collect())


def test_overflow_is_an_error(spark):
    df = spark.createDataFrame([(1, 2**62), (1, 2**62), (2, 5)], "a long, m long")
    with pytest.raises(Exception, match="overflow|exceeds|OVERFLOW"):
        cube(df, CubeSpec(("a",), [("sum", "m", "s")]), "chain").collect()
    wide = df.withColumn("m", F.col("m").cast("decimal(38,0)"))
    assert cube(wide, CubeSpec(("a",), [("sum", "m", "s")])).where("a = 1").first()["s"] == 2**63


def test_refusals(spark):
    df = frame(spark, "plain")
    with pytest.raises(ValueError):
        cube(df, CubeSpec(DIMS, [("median", "m", "x")]))
    with pytest.raises(ValueError):
        cube(df, CubeSpec(("nope",), AGGS))
    with pytest.raises(ValueError):
        divide_cube(df, CubeSpec(DIMS, AGGS), max_output_rows=10)
    with pytest.raises(OverBudget):
        cube(df, CubeSpec(DIMS, [("sum", "m", "s")]), "dense", max_cells=10)
    with pytest.raises(ValueError):
        cube(spark.sql("select map('a', 1) as a, 1 as m"), CubeSpec(("a",), [("sum", "m", "s")]))
    assert cube(df, CubeSpec(DIMS, [("count_distinct", "m", "x")]), "independent").count() > 0


def test_coarser_from_any_finer(spark):
    spec = CubeSpec(DIMS, AGGS)
    df = frame(spark, "nulls")
    want = bag(cuboid(cube(df, spec, "expand"), spec, ("b",)).select("b", "s", "n", "lo", "hi", "rows").collect())
    for finer in (("a", "b"), ("b", "c"), DIMS):
        states = spec.partials(spec.project(df), finer)
        got = rollup_from(states, spec, spec.gid(("b",)))
        assert bag(got.select("b", *[a.final() for a in spec.aggs]).collect()) == want


def test_each_cuboid_adds_up(spark):
    totals = cube(frame(spark, "nulls"), CubeSpec(DIMS, AGGS)).groupBy("gid").agg(F.sum("s"), F.sum("rows")).collect()
    assert {tuple(t)[1:] for t in totals} == {(10, 6)}


def test_kernel_sharing_changes_nothing(spark):
    import pyarrow as pa

    rows = [(i * 7919 % 13, i * 104729 % 7, i % 5, i % 3, i % 2, i) for i in range(2000)]
    names = list("abcde")
    table = pa.table({n: [r[i] for r in rows] for i, n in enumerate([*names, "m"])})
    out = []
    for share in (True, False):
        codes, cards, _, states = load(table, tuple(names), [("m", "sum")])
        c = Counters()
        found = {frozenset(d): sorted(zip(*[x.tolist() for _, x in sorted(cols.items())], s[0][1].tolist(), strict=True)) for d, cols, s in scan(sort_plan(tuple(names)), codes, cards, states, share, c)}
        out.append(found)
        assert c.sorts == 10 and (c.skipped > 0) == share
    assert out[0] == out[1] and len(out[0]) == 32


def test_one_shuffle_a_phase(spark):
    from cubeforge.operators.chain import layout, native_pieces

    spec = CubeSpec(DIMS, [("sum", "m", "s")])
    states = spec.as_states(spec.project(frame(spark, "plain")))
    dealt = partition(states, ["a"], "hash", 4)
    rows = native_pieces(dealt, spec, layout(spec, states), [0, 1, 2, 3])
    text = rows._jdf.queryExecution().executedPlan().toString()
    assert text.count("Exchange") == 1


def test_partition_count():
    assert bound_parts(1000, 10, 10) == 10 and bound_parts(1000, 10**6, 10) == 200 and bound_parts(5, 100, 10) == 1 and bound_parts(10**9, 10**9, 10, 500) == 500


def test_digest(spark):
    spec = CubeSpec(DIMS, [("sum", "m", "s")])
    a, b = (digest(cube(frame(spark, "plain"), spec, m), spec, [F.col("a"), F.ascii("b"), F.col("c")], "s") for m in ("divide", "expand"))
    assert bag(a.collect()) == bag(b.select(*a.columns).collect())


def plan_of(df):
    text = df._jdf.queryExecution().executedPlan().toString()
    return text.split("== Initial Plan ==")[-1]


def nodes(df, name):
    import re

    return len(re.findall(rf"[+:-] {name}\b", plan_of(df)))


def test_each_phase_runs_once(spark):
    got = divide_cube(frame(spark, "plain"), CubeSpec(DIMS, AGGS), budget_rows=3, order=DIMS, skew=False)
    assert nodes(got.all(), "MapInArrow") == 2 and len(got.trace.phases) == 3  # the last phase is a plain aggregate
    whole = divide_cube(frame(spark, "plain"), CubeSpec(DIMS, AGGS), budget_rows=1000)
    assert nodes(whole.all(), "MapInArrow") == 1


def test_trace_by_hand(spark):
    """40 rows, 30 of them distinct; b and c have 10 distinct pairs, c has 5 values."""
    got = divide_cube(frame(spark, "plain"), CubeSpec(DIMS, AGGS), budget_rows=3, order=DIMS, skew=False).trace
    assert [n for kind, n in got.moves if kind == "write"] == [30, 10, 5]
    assert [n for kind, n in got.moves if kind == "deal"] == [40, 11, 6]  # bounds by cardinality, a tenth above it
    assert got.rows_read == 2 * (40 + 11 + 6) + 45 and got.rows_written == 40 + 11 + 6 + 45
    assert got.passes(40) == (2 * 57 + 45 + 57 + 45) / 40
    assert sum(got.pieces.values()) == sum(p.parts for p in got.phases)


@pytest.mark.parametrize("options", [{"unfold": 2}, {"scheme": "hash"}, {"scheme": "range"}, {"unfold": "all_phases", "n_parts": 2}, {"kernel": "native"}])
def test_heavy_values_whatever_the_scheme(spark, options):
    rows = [(0 if i < 300 else i, (i * 7) % 40 if i % 3 else 5, i % 60, i) for i in range(500)]
    df = spark.createDataFrame(rows, "a long, b long, c int, m long")
    got = divide_cube(df, CubeSpec(DIMS, AGGS), budget_rows=50, order=DIMS, **options)
    assert any(p.heavy for p in got.trace.phases)
    assert bag(got.all().collect()) == bag(brute(rows, 3))


def test_no_crowded_task_in_one_shuffle_of_all_phases(spark):
    """A dimension of few values, the apex and a heavy value are aggregated on all dimensions, not dealt out."""
    df = spark.range(4000).select((F.col("id") % 3).alias("few"), F.when(F.col("id") < 2000, 0).otherwise(F.col("id")).cast("long").alias("a"), (F.col("id") * 7919 % 4001).alias("b"), F.col("id").alias("m"))
    spec = CubeSpec(("few", "a", "b"), [("sum", "m", "s")])
    got = divide_cube(df, spec, budget_rows=200, unfold="all_phases", n_parts=16)
    assert got.trace.phases[0].heavy == 1 and bag(got.all().collect()) == bag(cube(df, spec, "expand").collect())
    assert nodes(got.all(), "Exchange") >= 3


def test_changes_across_batches():
    import numpy as np
    import pyarrow as pa

    from cubeforge.operators.kernel import changes

    a = pa.record_batch({"x": pa.array([None, None, 1.0]), "y": ["p", "p", "q"]})
    b = pa.record_batch({"x": pa.array([1.0, float("nan"), float("nan")]), "y": ["q", "q", "r"]})
    assert changes(None, a, ("x", "y")).tolist() == [2] and changes(a.slice(2), b, ("x", "y")).tolist() == [1, 2]
    assert changes(b.slice(1, 1), b.slice(1), ("x",)).tolist() == [] and np.all(changes(a.slice(2), b, ("y",)) == [2])


def test_long_runs_in_linear_time():
    import time

    import numpy as np
    import pyarrow as pa

    from cubeforge.operators.kernel import piece_mapper

    schema = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("gid", pa.int64()), ("m", pa.int64())])
    took = []
    for n in (250_000, 1_000_000):
        t = pa.table({"a": np.zeros(n, np.int64), "b": np.arange(n) % 1000, "m": np.ones(n, np.int64)})
        run = piece_mapper(schema, ("a", "b"), [("m", "sum")], sort_plan(("a", "b"), ("a",)), {("a",): 1, ("a", "b"): 0}, ("a", "b"), ("a",), 65536)
        began = time.process_time()
        assert sum(b.num_rows for b in run(iter(t.to_batches(10_000)))) == 1001
        took.append(time.process_time() - began)
    assert took[1] < 9 * took[0]  # 16 times if quadratic


def test_budget_follows_memory_and_output(spark):
    df = frame(spark, "plain")
    assert divide_cube(df, CubeSpec(DIMS, AGGS)).trace.phases[0].scheme == "none"
    small = divide_cube(df, CubeSpec(DIMS, AGGS), task_bytes=8 * 8 * 4 * 5)  # five rows of eight values
    assert len(small.trace.phases) > 1 and bag(small.all().collect()) == bag(brute(rows_of("plain"), 3))


def test_one_sort_a_path_and_no_shuffle_a_resident(spark):
    from cubeforge.operators.baselines import matched_sort_cube, staged_prefix_cube

    rows = [(i * 7919 % 13, i * 104729 % 7, i % 5, i % 3, i) for i in range(400)]
    df = spark.createDataFrame(rows, "a long, b long, c long, d long, m long")
    spec = CubeSpec(("a", "b", "c", "d"), [("sum", "m", "s"), ("count", "*", "n")])
    want = bag(cube(df, spec, "expand").collect())
    matched = matched_sort_cube(df, spec)
    assert bag(matched.collect()) == want
    # of six paths those that hold no root of another are in this plan, the others stand stored: a sort and a pass each
    assert nodes(matched, "Sort") == nodes(matched, "MapInArrow") <= 6
    staged = staged_prefix_cube(df, spec)
    assert bag(staged.collect()) == want
    assert nodes(staged, "MapInArrow") == 1 and nodes(staged, "Exchange") <= 3  # leading dimension; all others together
    assert bag(staged_prefix_cube(df, spec, mem_rows=20, page_rows=5).collect()) == want


def test_names_of_the_engine_are_refused(spark):
    for bad in ("__phase", "__slot"):
        with pytest.raises(ValueError, match="underscores"):
            CubeSpec((bad, "a"), [("sum", "m", "s")])
    with pytest.raises(ValueError):
        CubeSpec(("a", "A"), [("sum", "m", "s")])


def test_cost_is_measured_in_tasks(spark):
    from cubeforge.operators.measure import exponents, kernel_cost, kernel_series, sharing_ratio

    rows = kernel_cost(frame(spark, "plain"), ("a", "c")).collect()
    assert {(r["share"], r["t"], r["cube_rows"]) for r in rows} == {(True, 40, 1 + 3 + 5 + 15), (False, 40, 24)}
    series = kernel_series(spark, (2000, 20_000), (2, 4), (16, 1024), shares=(True, False)).cache()
    found = {(r["t"], r["k"], r["card"], r["share"]): r for r in series.collect()}
    assert found[20_000, 2, 16, True]["cube_rows"] == 1 + 16 + 16 + 256
    for t in (2000, 20_000):
        for card in (16, 1024):
            assert found[t, 4, card, True]["cube_rows"] > 3 * found[t, 2, card, True]["cube_rows"] and found[t, 4, card, True]["io_s"] > found[t, 2, card, True]["io_s"]
    assert {r["points"] for r in exponents(series.where("share")).collect()} == {2}
    assert all(r["sorted_ratio"] <= 1 for r in sharing_ratio(series).collect())


@pytest.mark.parametrize("options", [{}, {"order": "best"}, {"share": False}, {"pinned": ("b",)}, {"pinned": ("c", "a")}])
def test_chains_over_pieces_of_what_no_task_holds(spark, options):
    """One task held all rows, whatever their number."""
    from cubeforge.operators.chain import chain_cube

    spec, pinned = CubeSpec(DIMS, AGGS), options.get("pinned", ())
    few = chain_cube(frame(spark, "plain"), spec, **options)
    dealt = chain_cube(frame(spark, "plain"), spec, task_bytes=8 * 8 * 4 * 5, **options)
    assert bag(few.collect()) == bag(dealt.collect()) == bag([r for r in brute(rows_of("plain"), 3) if all(not r[3] >> (2 - DIMS.index(d)) & 1 for d in pinned)])
    assert "Scan ExistingRDD[a" in plan_of(dealt) and len(plan_of(dealt)) != len(plan_of(few))


def test_a_named_budget_stays_within_what_a_task_holds(spark):
    spec = CubeSpec(DIMS, AGGS)
    got = divide_cube(frame(spark, "plain"), spec, budget_rows=10**9, task_bytes=8 * 8 * 4 * 5)
    assert got.trace.phases[0].scheme != "none" and bag(got.all().collect()) == bag(brute(rows_of("plain"), 3))


def test_a_piece_is_held_in_few_copies():
    """The input and its unsorted codes stayed beside every sort, and sums made copies of the states."""
    import tracemalloc

    import numpy as np
    import pyarrow as pa

    from cubeforge.operators.kernel import piece_mapper

    n, dims = 200_000, ("a", "b", "c", "d")
    spec = CubeSpec(dims, [("sum", "m", "s")])
    (state, _), = spec.states()

    def batches(n):
        rng = np.random.default_rng(5)
        for _ in range(0, n, 10_000):
            yield pa.RecordBatch.from_pydict({**{d: pa.array(rng.integers(0, card, 10_000)) for d, card in zip(dims, (40_000, 2000, 7, 3), strict=True)}, state: pa.array(rng.integers(0, 10**7, 10_000))})

    schema = pa.schema([(c, pa.int64()) for c in (*dims, "gid", state)])
    gid_of = {tuple(sorted(spec.present(g))): g for g in range(16)}
    plan = sort_plan(dims, (), "lex", [frozenset(spec.present(g)) for g in range(16)], follow=True)
    piece = piece_mapper(schema, dims, spec.states(), plan, gid_of, dims)
    assert sum(b.num_rows for b in piece(batches(10_000)))  # what is imported on the way does not count
    tracemalloc.start()
    try:
        rows = sum(b.num_rows for b in piece(batches(n)))
        most = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert rows > 3 * n
    assert most < 3 * 8 * (len(dims) + 1) * n, most / n  # with the rows that came in, which numpy owns here


@pytest.mark.parametrize("options", [{"budget_rows": 30}, {"budget_rows": 30, "skew": False}, {"task_bytes": 8 * 6 * 4 * 20}, {"unfold": 2, "budget_rows": 30}, {"kernel": "native", "budget_rows": 30}, {}])
def test_folded_digest(spark, options):
    """Sums made in the pieces are those of the cube's rows; no grouping's rows leave a task, nothing stays stored."""
    from cubeforge.operators.cube import digest_cube

    rows = [(None if i % 11 == 0 else 0 if i < 250 else i * 99991, "xyz é"[i % 5] if i % 7 else None, dt.date(1960, 1, 1) + dt.timedelta(days=i * 37 % 90), i % 2 == 0, -i if i % 3 else i * 10**9) for i in range(400)]
    df = spark.createDataFrame(rows, "a long, b string, c date, e boolean, m long")
    spec = CubeSpec(("a", "b", "c", "e"), [("sum", "m", "v")])
    codes = [F.col("a"), F.ascii("b"), F.unix_date("c"), F.col("e").cast("int")]
    want = digest(cube(df, spec, "expand"), spec, codes, "v")
    got = digest_cube(df, spec, ["int", "text", "date", "bool"], codes, **options)
    assert bag(got.select(*want.columns).collect()) == bag(want.collect())


@pytest.mark.parametrize("how", ["sum", "min", "max"])
@pytest.mark.parametrize("options", [{"budget_rows": 50}, {"task_bytes": 160 * 90}])
def test_sums_of_packed_rows(spark, how, options):
    """Lone rows, heavy values, merged dimensions of few values, remainders and empty states; every phase used to deal out and sort whole rows."""
    from cubeforge.operators.cube import digest_cube
    from cubeforge.operators.folded import folded_sums

    rows = [(i * 7919 % 400 if i % 3 else 5, i % 4, i * 104729 % 50_000, i % 2 == 0, None if i % 4 == 1 else i * 31 % 977 - 300) for i in range(600)]
    df = spark.createDataFrame(rows, "a long, b int, c long, e boolean, m long")
    spec = CubeSpec(("a", "b", "c", "e"), [(how, "m", "v")])
    kinds, codes = ["int", "int", "int", "bool"], [F.col("a"), F.col("b"), F.col("c"), F.col("e").cast("int")]
    weights = {d: 31 + 6 * i for i, d in enumerate(spec.dims)}
    assert folded_sums(spec.as_states(spec.project(df)), spec, dict(zip(spec.dims, kinds, strict=True)), weights, **options) is not None
    want = digest(cube(df, spec, "expand"), spec, codes, "v")
    assert bag(digest_cube(df, spec, kinds, codes, **options).select(*want.columns).collect()) == bag(want.collect())


def test_equal_values_of_a_short_dimension_do_not_divide_again(spark):
    """All values of a dimension over the budget, none over the others: it divided again on every pair of dimensions."""
    df = spark.range(3000).select((F.col("id") % 3).alias("a"), (F.col("id") * 7 % 1000).alias("b"), (F.col("id") * 31 % 900).alias("c"), F.col("id").alias("m"))
    spec = CubeSpec(DIMS, [("sum", "m", "s")])
    got = divide_cube(df, spec, budget_rows=500, order=DIMS)
    assert not any(p.heavy for p in got.trace.phases) and bag(got.all().collect()) == bag(cube(df, spec, "expand").collect())


def test_sorts_of_more_than_a_word():
    import numpy as np

    from cubeforge.operators.kernel import _sorted

    draw = np.random.default_rng(5)
    cols = [draw.integers(0, c, 3000) for c in (3, 1 << 40, 5, 1 << 30, 2)]
    cols[1] //= 1 << 37
    for cards in ([3, 1 << 40, 5, 1 << 30, 2], [1 << 62, 1 << 40, 5, 1 << 30, 2]):
        assert _sorted(cols, cards, np.arange(3000)[::-1]).tolist() == np.arange(3000)[::-1][np.lexsort([c[::-1] for c in reversed(cols)])].tolist()

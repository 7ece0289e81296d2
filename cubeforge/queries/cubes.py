"""Cube methods, variants, baselines and workloads."""

from __future__ import annotations

from itertools import product

from pyspark.sql import functions as F

from cubeforge.operators.chain import chain_cube
from cubeforge.operators.cube import coded_cube, cube, digest_cube, measure_rows, sql_cube
from cubeforge.operators.divide import divide_cube
from cubeforge.plans.spec import CubeSpec
from cubeforge.plans.stats import profile
from cubeforge.sources.tables import table
from cubeforge.workloads import BENCH5, EVENTS, FIVE, FOUR, NULLED, SALES, SKEWED, STAR, TEXT_META, Relation, bench9, cube_sql, observations, uniform

SUM = [("sum", "m", "sum_m")]
SUM_SQL = "cast(sum(m) as bigint) as sum_m"
BUDGET = 6000  # rows that count as fitting a task in the registered queries: small, so that all phases run


def _spec(relation: Relation, aggs=SUM) -> CubeSpec:
    return CubeSpec(relation.dims, aggs)


def sales_cube(spark, d):
    return divide_cube(SALES(spark, d), _spec(SALES), budget_rows=BUDGET).all()


def _divide(relation: Relation, aggs=SUM, **options):
    return lambda spark, d: divide_cube(relation(spark, d), _spec(relation, aggs), **({"budget_rows": BUDGET} | options)).all()


def _by(relation: Relation, method: str, aggs=SUM, **options):
    return lambda spark, d: cube(relation(spark, d), _spec(relation, aggs), method, **options)


_CODES = {
    "int": (lambda c: F.col(c), lambda c: f"coalesce(cast({c} as bigint), 0)"),
    "date": (lambda c: F.unix_date(c), lambda c: f"coalesce({c} - date '1970-01-01', 0)"),
    "text": (lambda c: F.ascii(c), lambda c: f"coalesce(ascii({c}), 0)"),
    "bool": (lambda c: F.col(c).cast("int"), lambda c: f"coalesce(cast({c} as int), 0)"),
}


def _digested(relation: Relation, kinds: list[str], agg: str = "sum", **options):
    spec = CubeSpec(relation.dims, [(agg, "m", "v")])

    def query(spark, d):
        codes = [_CODES[k][0](c) for c, k in zip(spec.dims, kinds, strict=True)]
        return digest_cube(relation(spark, d), spec, kinds, codes, **({"budget_rows": 20_000} | options))

    mix = " + ".join(f"{31 + 6 * i} * {_CODES[k][1](c)}" for i, (c, k) in enumerate(zip(spec.dims, kinds, strict=True)))
    inner = cube_sql(relation, f"cast({agg}(m) as bigint) as v")
    return query, f"select gid, count(*)::bigint as n_rows, cast(sum(v) as bigint) as total, min(v) as least, max(v) as greatest, cast(sum(({mix}) % 1000003) as bigint) as fingerprint from ({inner}) group by gid"


def register(r) -> None:
    full = cube_sql(FOUR, SUM_SQL)
    r.add("cube_intro_sales", sales_cube, cube_sql(SALES, SUM_SQL))
    for name, options in {
        "value": {},
        "hash": {"scheme": "hash"},
        "range": {"scheme": "range"},
        "unfold2": {"unfold": 2},
        "all_phases": {"unfold": "all_phases"},
        "fits": {"budget_rows": 10**9},
        "order_given": {"order": "given"},
        "native": {"kernel": "native"},
        "noshare": {"share": False},
    }.items():
        r.add(f"cube_divide_{name}", _divide(FOUR, **options), full)
    r.add("cube_divide_skew", _divide(SKEWED), cube_sql(SKEWED, SUM_SQL))
    r.add("cube_divide_min_max_group", _min_max_group, full)
    r.add("cube_divide_gids", _divide(FOUR, gids=[1, 6, 15]), f"select * from ({full}) where gid in (1, 6, 15)")
    r.add("cube_chain_share", _by(FOUR, "chain"), full)
    r.add("cube_chain_noshare", _by(FOUR, "chain", share=False), full)
    r.add("cube_chain_best_sequence", _by(FOUR, "chain", order="best"), full)
    r.add("cube_chain_pinned", lambda spark, d: chain_cube(FOUR(spark, d), _spec(FOUR), pinned=("part",)), f"select * from ({full}) where gid < 8")
    r.add(
        "cube_finest_fragment",
        lambda spark, d: divide_cube(FOUR(spark, d), _spec(FOUR), budget_rows=BUDGET).finest,
        f"select * from ({full}) where gid = 0",
    )
    r.add(
        "cube_rest_fragment",
        lambda spark, d: divide_cube(FOUR(spark, d), _spec(FOUR), budget_rows=BUDGET).rest,
        f"select * from ({full}) where gid <> 0",
    )
    r.add("cube_count", _divide(FOUR, [("count", "*", "n")]), cube_sql(FOUR, "count(*) as n"))
    r.add("cube_min", _divide(FOUR, [("min", "m", "lo")]), cube_sql(FOUR, "min(m) as lo"))
    r.add("cube_max", _divide(FOUR, [("max", "m", "hi")]), cube_sql(FOUR, "max(m) as hi"))
    several = [
        ("sum", "m", "s"),
        ("count", "m", "n"),
        ("min", "m", "lo"),
        ("max", "m", "hi"),
        ("bit_or", "q", "bits_or"),
        ("bit_and", "q", "bits_and"),
        ("bit_xor", "q", "bits_xor"),
    ]
    r.add(
        "cube_multi_agg",
        _divide(FOUR, several),
        cube_sql(
            FOUR,
            "cast(sum(m) as bigint) as s, count(m) as n, min(m) as lo, max(m) as hi, bit_or(q) as bits_or, bit_and(q) as bits_and, bit_xor(q) as bits_xor",
        ),
    )
    nulls = [("sum", "m", "s"), ("count", "m", "n"), ("min", "m", "lo"), ("count", "*", "rows")]
    nulls_sql = cube_sql(NULLED, 'cast(sum(m) as bigint) as s, count(m) as n, min(m) as lo, count(*) as "rows"')
    r.add("cube_null_dims", _divide(NULLED, nulls), nulls_sql)
    r.add("cube_null_dims_native", _divide(NULLED, nulls, kernel="native"), nulls_sql)
    r.add("cube_string_dims_coded", lambda spark, d: coded_cube(STAR(spark, d), _spec(STAR), budget_rows=BUDGET), cube_sql(STAR, SUM_SQL))
    r.add("cube_zero_dims", lambda spark, d: cube(FOUR(spark, d), CubeSpec((), SUM)), cube_sql(FOUR, SUM_SQL, ()))
    r.add("cube_one_dim", lambda spark, d: cube(FOUR(spark, d), CubeSpec(("supp",), SUM), budget_rows=BUDGET), cube_sql(FOUR, SUM_SQL, ("supp",)))
    r.add(
        "cube_avg_ext",
        lambda spark, d: _rounded(cube(NULLED(spark, d), _spec(NULLED, [("avg", "m", "a")]), budget_rows=BUDGET), "a"),
        f"select part, line, flag, gid, round(a, 4) as a from ({cube_sql(NULLED, 'avg(m) as a')})",
    )
    r.add(
        "cube_var_ext",
        lambda spark, d: _rounded(
            cube(NULLED(spark, d).withColumn("m", F.col("m") / 100000), _spec(NULLED, [("stddev_pop", "m", "a")]), budget_rows=BUDGET),
            "a",
            3,
        ),
        f"select part, line, flag, gid, round(a, 3) as a from ({cube_sql(NULLED, 'stddev_pop(m / 100000.0) as a')})",
    )
    r.add("cube_count_distinct_ext", _by(NULLED, "independent", [("count_distinct", "m", "n")]), cube_sql(NULLED, "count(distinct m) as n"))
    r.add("cube_approx_distinct_ext", _divide(SALES, [("approx_distinct", "m", "n")]))
    r.add("cube_theta_ext", _divide(SALES, [("approx_distinct_theta", "m", "n")]))
    r.add("cube_kll_ext", _divide(NULLED, [("approx_median", "m", "median"), ("count", "m", "n")]))
    r.add("cube_sql_source", _sql_source, cube_sql(SALES, SUM_SQL))
    r.add(
        "cube_filtered_spec",
        lambda spark, d: cube(FOUR(spark, d), CubeSpec(("supp", "flag"), SUM, where="line = 1"), budget_rows=BUDGET),
        cube_sql(FOUR, SUM_SQL, ("supp", "flag"), f"select * from ({FOUR.sql}) where line = 1"),
    )
    r.add("cube_independent", _by(SALES, "independent"), cube_sql(SALES, SUM_SQL))
    r.add("cube_matched_sort", _by(FOUR, "matched"), full)
    r.add("cube_staged_prefix", _by(FOUR, "staged", mem_rows=3000, page_rows=100), full)
    r.add("cube_dense_array", _by(STAR, "dense"), cube_sql(STAR, SUM_SQL))
    r.add("cube_chunked_array", _by(STAR, "chunked", chunk=4), cube_sql(STAR, SUM_SQL))
    r.add("cube_expand", _by(FOUR, "expand"), full)
    r.add(
        "measure_cuboid_rows",
        lambda spark, d: measure_rows(sales_cube(spark, d)),
        f"select gid, count(*)::bigint as n_rows from ({cube_sql(SALES, SUM_SQL)}) group by gid",
    )
    r.add("model_error", _model_error)
    r.add("measure_cube_ratio", _cube_ratio_measured, _RATIO_MEASURED)
    r.add("model_vs_actual", _model_vs_actual, "select cast(31 as bigint) as n_cuboids, true as within_3_percent")
    r.add("w_four_dims", _divide(FOUR, budget_rows=30_000, order="given"), full)
    r.add("w_uniform7", *_digested(uniform(7, 100), ["int"] * 7, budget_rows=30_000))
    for card, k in product((16, 64, 1024, 4096), (1, 3, 5, 7, 9)):
        r.add(f"w_cards_k{k}_c{card}", *_digested(uniform(k, card), ["int"] * k))
    r.add("w_bench9", *_digested(bench9(), ["int", "int", "int", "date", "date", "date", "int", "bool", "text"]))
    r.add("w_bench5", *_digested(BENCH5, ["int", "int", "date", "int", "bool"]))
    r.add("w_five_dims", *_digested(FIVE, ["int", "int", "date", "int", "text"]))
    weather = ["int", "int", "bool", "int", "int", "text", "int", "int", "int"]
    r.add("w_ocean", *_digested(observations("ocean"), weather, "max", budget_rows=10**6))
    r.add("w_land", *_digested(observations("land"), [*weather[:5], "int", *weather[6:]], "max", budget_rows=10**6))
    r.add("w_star", _divide(STAR), cube_sql(STAR, SUM_SQL))
    r.add("w_events", *_digested(EVENTS, ["int", "int", "int", "text", "text"]))
    r.add("w_text_meta", _divide(TEXT_META, [("count", "*", "n"), ("sum", "m", "sum_m")]), cube_sql(TEXT_META, "count(*) as n, " + SUM_SQL))
    turns = Relation(
        ("role", "turn"),
        lambda spark, d: table(spark, d, "conversations").select("role", "turn"),
        "select role, turn from conversations",
    )
    r.add("w_conversations", _divide(turns, [("count", "*", "n")]), cube_sql(turns, "count(*) as n"))
    kinds = Relation(("label",), lambda spark, d: table(spark, d, "embeddings").select("label"), "select label from embeddings")
    r.add("w_embeddings", _divide(kinds, [("count", "*", "n")]), cube_sql(kinds, "count(*) as n"))


def _rounded(rows, column: str, digits: int = 4):
    return rows.withColumn(column, F.round(column, digits))


def _min_max_group(spark, d):
    from cubeforge.plans.stats import choose_order, largest_groups

    base, spec = FOUR(spark, d), _spec(FOUR)
    stats = profile(base, spec.dims)
    order = choose_order(stats, spec.dims, "min_max_group", largest_groups(base, spec.dims))
    return divide_cube(base, spec, budget_rows=BUDGET, order=order, stats=stats).all()


def _sql_source(spark, d):
    table(spark, d, "lineitem").createOrReplaceTempView("cubeforge_lineitem")
    text = "select l_suppkey as supp, l_partkey as part, month(l_shipdate) as month, cast(round(l_extendedprice * 100) as bigint) as m from cubeforge_lineitem where year(l_shipdate) = 1996"
    return sql_cube(spark, text, _spec(SALES), view="cubeforge_sales", budget_rows=BUDGET)


def _model_vs_actual(spark, d):
    """Cuboids whose estimated rows are within 3 % (or 3 rows) of the actual, on uniform dimensions."""
    relation = uniform(5, 100)
    base = relation(spark, d).select(*relation.dims, "m")
    stats = profile(base, relation.dims, exact=True)
    spec = _spec(relation)
    actual = measure_rows(divide_cube(base, spec, budget_rows=20_000).all())
    from cubeforge.plans.sizes import expected_rows

    model = spark.createDataFrame(
        [(g, float(expected_rows([stats.cards[c] for c in spec.present(g)], stats.rows))) for g in range(1 << spec.k)],
        "gid long, expected double",
    )
    both = actual.join(F.broadcast(model), "gid").where("gid <> 31")
    close = F.abs(F.col("expected") - F.col("n_rows")) <= F.greatest(F.lit(3.0), 0.03 * F.col("n_rows"))
    return both.agg(F.count("*").alias("n_cuboids"), F.bool_and(close).alias("within_3_percent"))


def _estimated(spark, d):
    """Estimated and actual rows of each cuboid over uniform dimensions."""
    from cubeforge.plans.sizes import expected_rows

    relation = uniform(5, 100)
    base = relation(spark, d).select(*relation.dims, "m")
    stats = profile(base, relation.dims, exact=True)
    spec = _spec(relation)
    actual = measure_rows(divide_cube(base, spec, budget_rows=20_000).all())
    rows = [(g, float(expected_rows([stats.cards[c] for c in spec.present(g)], stats.rows))) for g in range(1 << spec.k)]
    return actual.join(F.broadcast(spark.createDataFrame(rows, "gid long, expected double")), "gid")


def _model_error(spark, d):
    """By number of dimensions: estimated and actual rows and the relative error of the size model."""
    found = _estimated(spark, d).withColumn("dims", F.lit(5) - F.bit_count("gid"))
    both = found.groupBy("dims").agg(F.sum("expected").alias("expected"), F.sum("n_rows").alias("actual"))
    return both.withColumn("error", F.abs(F.col("expected") - F.col("actual")) / F.col("actual"))


def _cube_ratio_measured(spark, d):
    """Rows of the cube over rows of the relation, measured for k uniform dimensions of card 16."""
    out = None
    for k in (1, 2, 3, 4):
        relation = uniform(k, 16)
        rows = measure_rows(divide_cube(relation(spark, d), _spec(relation), budget_rows=20_000).all())
        one = rows.agg(F.lit(k).cast("long").alias("k"), F.sum("n_rows").alias("cube_rows"))
        out = one if out is None else out.unionByName(one)
    return out


_RATIO_MEASURED = " union all ".join(
    f"select cast({k} as bigint) as k, cast(count(*) as bigint) as cube_rows from ({cube_sql(uniform(k, 16), SUM_SQL)})" for k in (1, 2, 3, 4)
)

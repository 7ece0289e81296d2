"""What a user of cubes does around them: slices, grouping sets, joins, windows, sorts, set operations, functions, sources."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cubeforge.functions.frames import last_before, top_cells, within
from cubeforge.operators.baselines import rollup_from
from cubeforge.operators.chain import chain_cube
from cubeforge.operators.cube import cell, cube, cuboid, is_all, min_support, render_all, share_of_parent
from cubeforge.plans.lattice import edges_df
from cubeforge.plans.spec import CubeSpec
from cubeforge.queries.cubes import SUM, SUM_SQL
from cubeforge.sources.store import kept, shared_dir
from cubeforge.sources.tables import cents, fragments, read, table, write_cube
from cubeforge.workloads import FOUR, M_SQL, NULLED, SALES, cube_sql, uniform

SPEC = CubeSpec(SALES.dims, [*SUM, ("count", "*", "n")])
C_SQL = cube_sql(SALES, SUM_SQL + ", count(*) as n")
MONTHS = "select month, sum_m from (" + cube_sql(SALES, SUM_SQL) + ") where gid = 6"


def _cube(spark, d):
    return cube(SALES(spark, d), SPEC, budget_rows=6000)


def _months(spark, d):
    return SALES(spark, d).groupBy("month").agg(F.sum("m").alias("sum_m"))


def _small(spark, d):
    """Supplier by month with margins: a cube of a few hundred rows."""
    return cube(SALES(spark, d), CubeSpec(("supp", "month"), SUM), "chain")


SMALL_SQL = cube_sql(SALES, SUM_SQL, ("supp", "month"))


def register(r) -> None:
    _slices(r)
    _groupings(r)
    _joins(r)
    _windows(r)
    _sets(r)
    _functions(r)
    _files(r)


def _slices(r) -> None:
    of = lambda where: f"select * from ({C_SQL}) where {where}"
    r.add("sl_slice_month", lambda s, d: _cube(s, d).where("month = 6"), of("month = 6"))
    r.add(
        "sl_dice",
        lambda s, d: _cube(s, d).where(F.col("supp").isin(1, 2, 3) & F.col("month").between(3, 5)),
        of("supp in (1, 2, 3) and month between 3 and 5"),
    )
    r.add("sl_cuboid", lambda s, d: cuboid(_cube(s, d), SPEC, ("supp", "month")), of("gid = 2"))
    r.add("sl_support", lambda s, d: min_support(_cube(s, d), "n", 20), of("n >= 20"))
    r.add("sl_point", lambda s, d: cell(_cube(s, d), SPEC, {"supp": 7, "month": 2}), of("gid = 2 and supp = 7 and month = 2"))
    r.add(
        "sl_null_point",
        lambda s, d: cell(cube(NULLED(s, d), CubeSpec(NULLED.dims, SUM), "chain"), CubeSpec(NULLED.dims, SUM), {"line": None, "flag": "A"}),
        f"select * from ({cube_sql(NULLED, SUM_SQL)}) where gid = 4 and line is null and flag = 'A'",
    )
    text = "case when {b} then 'ALL' else cast({c} as varchar) end as {c}"
    r.add(
        "sl_render_all",
        lambda s, d: render_all(_cube(s, d), SPEC),
        f"select {', '.join(text.format(b=f'gid & {4 >> i} <> 0', c=c) for i, c in enumerate(SALES.dims))}, gid, sum_m, n from ({C_SQL})",
    )
    r.add(
        "sl_is_all",
        lambda s, d: _cube(s, d).groupBy("gid").agg(F.bool_and(is_all(SPEC, "part")).alias("part_is_all")),
        "select range as gid, range & 2 <> 0 as part_is_all from range(8)",
    )
    r.add(
        "sl_share_of_parent",
        lambda s, d: share_of_parent(_cube(s, d), SPEC, ("supp", "month"), "month", "sum_m").select(
            "supp",
            "month",
            "parent",
            F.round("share", 6).alias("share"),
        ),
        f"select a.supp, a.month, b.sum_m as parent, round(a.sum_m::double / b.sum_m, 6) as share from (select * from ({C_SQL}) where gid = 2) a join (select * from ({C_SQL}) where gid = 3) b on a.supp = b.supp",
    )
    r.add(
        "sl_drill_down",
        lambda s, d: _neighbours(s, d, "parent"),
        f"with c as ({C_SQL}) select gid, count(*)::bigint as n_cells from c where gid in (1, 2) group by gid",
    )
    r.add(
        "sl_roll_up",
        lambda s, d: _neighbours(s, d, "child"),
        f"with c as ({C_SQL}) select gid, count(*)::bigint as n_cells from c where gid = 7 group by gid",
    )
    r.add(
        "sl_rollup_from",
        lambda s, d: SPEC.finished(SPEC.with_gid(rollup_from(SPEC.partials(SALES(s, d)), SPEC, 5), 5, dict(SALES(s, d).dtypes))),
        of("gid = 5"),
    )


def _neighbours(s, d, side: str):
    """Cells of the cuboids next to cuboid 3, finer ("parent") or coarser ("child")."""
    edges = edges_df(s, 3)
    other = "child" if side == "parent" else "parent"
    near = edges.where(F.col(other) == 3).select(F.col(side).alias("near"))
    return _cube(s, d).join(F.broadcast(near), F.col("gid") == F.col("near")).groupBy("gid").agg(F.count("*").alias("n_cells"))  # k edges at most


def _groupings(r) -> None:
    src = SALES.sql
    r.add(
        "gs_grouping_sets",
        lambda s, d: SALES(s, d).groupingSets(
            [("supp", "month"), ("part",), ()],
            "supp",
            "month",
            "part",
        ).agg(F.sum("m").alias("sum_m"), F.grouping_id().alias("gid")).select("supp", "month", "part", "gid", "sum_m"),
        f"select supp, month, part, cast(grouping_id(supp, month, part) as bigint) as gid, {SUM_SQL} from ({src}) group by grouping sets ((supp, month), (part), ())",
    )
    r.add(
        "gs_rollup",
        lambda s, d: SALES(s, d).rollup("supp", "month").agg(F.sum("m").alias("sum_m"), F.grouping_id().alias("gid")),
        f"select supp, month, {SUM_SQL}, cast(grouping_id(supp, month) as bigint) as gid from ({src}) group by rollup (supp, month)",
    )
    r.add("gs_partial_cube", _partial_cube, f"select supp, part, month, {SUM_SQL} from ({src}) group by supp, cube (part, month)")
    r.add(
        "gs_grouping_flags",
        lambda s, d: SALES(s, d).cube("supp", "month").agg(
            F.sum("m").alias("sum_m"),
            F.grouping("supp").cast("long").alias("g_supp"),
            F.grouping("month").cast("long").alias("g_month"),
        ),
        f"select supp, month, {SUM_SQL}, cast(grouping(supp) as bigint) as g_supp, cast(grouping(month) as bigint) as g_month from ({src}) group by cube (supp, month)",
    )
    r.add(
        "ag_hash",
        lambda s, d: FOUR(s, d).groupBy("supp", "flag").agg(F.sum("m").alias("sum_m"), F.count("*").alias("n")),
        f"select supp, flag, {SUM_SQL}, count(*) as n from ({FOUR.sql}) group by all",
    )
    r.add("ag_sorted_merge", _sorted_merge, f"select supp, {SUM_SQL} from ({FOUR.sql}) group by supp")
    r.add(
        "ag_global",
        lambda s, d: FOUR(s, d).agg(F.sum("m").alias("sum_m"), F.count("*").alias("n"), F.max("q").alias("hi")),
        f"select {SUM_SQL}, count(*) as n, max(q) as hi from ({FOUR.sql})",
    )
    r.add(
        "ag_distinct",
        lambda s, d: FOUR(s, d).groupBy("flag").agg(F.countDistinct("part").alias("parts"), F.countDistinct("supp", "line").alias("pairs")),
        f"select flag, count(distinct part) as parts, count(distinct (supp, line)) as pairs from ({FOUR.sql}) group by flag",
    )
    r.add(
        "ag_filtered",
        lambda s, d: FOUR(s, d).groupBy("supp").agg(
            F.sum(F.when(F.col("flag") == "R", F.col("m"))).alias("returned"),
            F.count(F.when(F.col("line") == 1, 1)).alias("first_lines"),
        ),
        f"select supp, cast(sum(m) filter (flag = 'R') as bigint) as returned, count(*) filter (line = 1) as first_lines from ({FOUR.sql}) group by supp",
    )
    r.add(
        "ag_pivot",
        lambda s, d: FOUR(s, d).groupBy("supp").pivot("flag", ["A", "N", "R"]).agg(F.sum("m")),
        f"select supp, cast(sum(m) filter (flag = 'A') as bigint) as \"A\", cast(sum(m) filter (flag = 'N') as bigint) as \"N\", cast(sum(m) filter (flag = 'R') as bigint) as \"R\" from ({FOUR.sql}) group by supp",
    )
    r.add(
        "ag_minmax_by",
        lambda s, d: table(s, d, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("latest")),
        "select o_custkey, arg_max(o_orderkey, (o_orderdate, o_orderkey)) as latest from orders group by 1",
    )
    r.add(
        "ag_bool",
        lambda s, d: FOUR(s, d).groupBy("supp").agg(F.bool_or(F.col("q") > 49).alias("any_large"), F.bool_and(F.col("q") > 0).alias("all_positive")),
        f"select supp, bool_or(q > 49) as any_large, bool_and(q > 0) as all_positive from ({FOUR.sql}) group by supp",
    )
    r.add(
        "ag_stats",
        lambda s, d: FOUR(s, d).groupBy("flag").agg(
            F.round(F.stddev_samp("q"), 5).alias("sd"),
            F.round(F.corr("q", "line"), 6).alias("corr"),
            F.round(F.avg("q"), 6).alias("mean"),
        ),
        f"select flag, round(stddev_samp(q), 5) as sd, round(corr(q, line), 6) as corr, round(avg(q), 6) as mean from ({FOUR.sql}) group by flag",
    )
    r.add("ag_approx_distinct", lambda s, d: FOUR(s, d).groupBy("flag").agg(F.approx_count_distinct("part").alias("parts")))
    r.add("ag_percentile_approx", lambda s, d: FOUR(s, d).groupBy("flag").agg(F.percentile_approx("m", 0.5).alias("median")))
    r.add("ag_hll_cube", lambda s, d: cube(FOUR(s, d), CubeSpec(("supp", "flag"), [("approx_distinct", "part", "parts")]), budget_rows=6000))


def _partial_cube(s, d):
    """Groupings that keep supp: one phase of the divide, one shuffle."""
    return chain_cube(SALES(s, d), CubeSpec(SALES.dims, SUM), pinned=("supp",)).select("supp", "part", "month", "sum_m")


def _sorted_merge(s, d):
    spec = CubeSpec(FOUR.dims, SUM)
    finer = spec.merged(spec.partials(FOUR(s, d)), ("supp", "line"))
    return spec.merged(finer, ("supp",)).select("supp", *[a.final() for a in spec.aggs])


def _joins(r) -> None:
    t = table
    star = "select r_name, cast(sum(round(l_extendedprice * 100)) as bigint) as total from lineitem join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by r_name"
    r.add(
        "jn_broadcast_star",
        lambda s, d: t(s, d, "lineitem").join(
            F.broadcast(
                t(s, d, "supplier").join(
                    t(s, d, "nation"),
                    F.col("s_nationkey") == F.col("n_nationkey"),
                ).join(t(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", "r_name")
            ) if _is_small(s, d, "supplier") else t(s, d, "supplier").join(t(s, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(t(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", "r_name"),
            F.col("l_suppkey") == F.col("s_suppkey"),
        ).groupBy("r_name").agg(F.sum(cents("l_extendedprice")).alias("total")),
        star,
    )
    lo = "select o_orderpriority, count(*) as n, cast(sum(round(l_extendedprice * 100)) as bigint) as total from lineitem join orders on l_orderkey = o_orderkey group by 1"
    for name, hint in (("jn_sort_merge", "merge"), ("jn_shuffle_hash", "shuffle_hash")):
        r.add(
            name,
            lambda s, d, hint=hint: t(s, d, "lineitem").join(
                t(s, d, "orders").hint(hint),
                F.col("l_orderkey") == F.col("o_orderkey"),
            ).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum(cents("l_extendedprice")).alias("total")),
            lo,
        )
    c = lambda s, d: t(s, d, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    o = lambda s, d: t(s, d, "orders").select("o_orderkey", "o_custkey")
    cs, os_ = "(select c_custkey, c_nationkey, c_mktsegment from customer)", "(select o_orderkey, o_custkey from orders)"
    on = "c_custkey = o_custkey"
    for name, how in (("jn_left", "left"), ("jn_right", "right"), ("jn_full", "full")):
        r.add(
            name,
            lambda s, d, how=how: c(s, d).join(o(s, d), F.expr(on), how),
            f"select * from {cs} {how} join {os_} on {on}",
        )
    r.add(
        "jn_semi",
        lambda s, d: c(s, d).join(o(s, d), F.expr(on), "left_semi"),
        f"select * from {cs} where c_custkey in (select o_custkey from {os_})",
    )
    r.add(
        "jn_anti",
        lambda s, d: c(s, d).join(o(s, d), F.expr(on), "left_anti"),
        f"select * from {cs} where c_custkey not in (select o_custkey from {os_} where o_custkey is not null)",
    )
    r.add("jn_cross", lambda s, d: t(s, d, "nation").select("n_name").crossJoin(F.broadcast(t(s, d, "region").select("r_name"))), "select n_name, r_name from nation, region")  # two fixed tables of 25 and 5 rows
    r.add(
        "jn_null_safe",
        lambda s, d: NULLED(s, d).groupBy("line").agg(F.sum("m").alias("a")).join(
            NULLED(s, d).groupBy(F.col("line").alias("l")).agg(F.count("*").alias("n")),
            F.col("line").eqNullSafe(F.col("l")),
        ).select("line", "a", "n"),
        f"select line, cast(sum(m) as bigint) as a, count(*) as n from ({NULLED.sql}) group by line",
    )
    bands = [(0, 1_000_000), (1_000_000, 3_000_000), (3_000_000, 5_000_000), (5_000_000, 1 << 40)]
    r.add(
        "jn_range_bucket",
        lambda s, d: FOUR(s, d).join(
            F.broadcast(s.createDataFrame([(i, a, b) for i, (a, b) in enumerate(bands)], "band int, low long, high long")),
            (F.col("m") >= F.col("low")) & (F.col("m") < F.col("high")),
        ).groupBy("band").agg(F.count("*").alias("n")),
        f"select band, count(*) as n from ({FOUR.sql}) join (values {', '.join(f'({i}, {a}, {b})' for i, (a, b) in enumerate(bands))}) b(band, low, high) on m >= low and m < high group by band",
    )
    r.add(
        "jn_interval",
        _interval,
        "select p.event_id, count(*) as n_near from events p join events e on p.user_id = e.user_id and e.ts between p.ts - interval 1 hour and p.ts + interval 1 hour where p.event_type = (select min(event_type) from events) group by 1",
    )
    r.add(
        "jn_asof",
        _asof,
        "select a.event_id, (select arg_max(b.event_id, (b.ts, b.event_id)) from events b where b.user_id = a.user_id and b.ts < a.ts and b.event_type <> a.event_type) as found from events a where a.event_type = (select min(event_type) from events)",
    )


def _is_small(s, d, name: str, most: int = 2_000_000) -> bool:
    """A broadcast side is checked first."""
    return table(s, d, name).limit(most + 1).count() <= most


def _kinds(s, d):
    e = table(s, d, "events")
    kind = e.agg(F.min("event_type")).first()[0]
    return e, e.where(F.col("event_type") == kind), kind


def _interval(s, d):
    e, picked, _ = _kinds(s, d)
    p = picked.select("event_id", F.col("user_id").alias("u"), F.col("ts").alias("at"))
    hour = F.expr("interval 1 hour")
    return within(
        p,
        e.select("user_id", "ts"),
        F.col("u") == F.col("user_id"),
        F.col("ts"),
        F.col("at") - hour,
        F.col("at") + hour,
    ).groupBy("event_id").agg(F.count("*").alias("n_near"))


def _asof(s, d):
    e, picked, kind = _kinds(s, d)
    left = picked.select("user_id", F.struct("ts", F.lit(-1).cast("long").alias("i")).alias("at"), "event_id")
    right = e.where(F.col("event_type") != kind).select(
        "user_id",
        F.struct("ts", F.col("event_id").alias("i")).alias("at"),
        F.col("event_id").alias("v"),
    )
    return last_before(left, right, "user_id", "at", "v").select("event_id", "found")


def _windows(r) -> None:
    # columns are made inside the queries: there may be no session when queries are registered
    w = lambda: Window.partitionBy("gid").orderBy(F.desc("sum_m"), F.asc_nulls_first("supp"), F.asc_nulls_first("month"))
    sql_w = "over (partition by gid order by sum_m desc, supp nulls first, month nulls first)"
    simple = {
        "wd_row_number": (F.row_number, "row_number()"),
        "wd_rank_cells": (F.rank, "rank()"),
        "wd_dense_rank": (F.dense_rank, "dense_rank()"),
        "wd_ntile": (lambda: F.ntile(4), "ntile(4)"),
    }
    for name, (f, text) in simple.items():
        r.add(
            name,
            lambda s, d, f=f: _small(s, d).withColumn("v", f().over(w()).cast("long")),
            f"select *, cast({text} {sql_w} as bigint) as v from ({SMALL_SQL})",
        )
    for name, f, text in (("wd_percent_rank", F.percent_rank, "percent_rank()"), ("wd_cume_dist", F.cume_dist, "cume_dist()")):
        r.add(
            name,
            lambda s, d, f=f: _small(s, d).withColumn("v", F.round(f().over(w()), 8)),
            f"select *, round({text} {sql_w}, 8) as v from ({SMALL_SQL})",
        )
    r.add(
        "wd_topk_per_cuboid",
        lambda s, d: top_cells(_small(s, d), "sum_m", 3, ["supp", "month"]),
        f"select * from (select *, cast(row_number() {sql_w} as int) as place from ({SMALL_SQL})) where place <= 3",
    )
    by = lambda: Window.partitionBy("supp").orderBy("month")
    m = lambda s, d: SALES(s, d).groupBy("supp", "month").agg(F.sum("m").alias("sum_m"))
    msql = f"select supp, month, {SUM_SQL} from ({SALES.sql}) group by supp, month"
    over = "over (partition by supp order by month"
    full = lambda: by().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    more = {
        "wd_lag_month": (lambda: F.lag("sum_m").over(by()), f"lag(sum_m) {over})"),
        "wd_lead_month": (lambda: F.lead("sum_m").over(by()), f"lead(sum_m) {over})"),
        "wd_first_last": (lambda: F.last_value("sum_m").over(full()) - F.first_value("sum_m").over(full()), f"last_value(sum_m) {over} rows between unbounded preceding and unbounded following) - first_value(sum_m) {over} rows between unbounded preceding and unbounded following)"),
        "wd_nth": (lambda: F.nth_value("sum_m", 2).over(full()), f"nth_value(sum_m, 2) {over} rows between unbounded preceding and unbounded following)"),
        "wd_running": (lambda: F.sum("sum_m").over(by().rowsBetween(Window.unboundedPreceding, 0)), f"cast(sum(sum_m) {over} rows unbounded preceding) as bigint)"),
        "wd_moving3_rows": (lambda: F.sum("sum_m").over(by().rowsBetween(-2, 0)), f"cast(sum(sum_m) {over} rows between 2 preceding and current row) as bigint)"),
        "wd_range_months": (lambda: F.count("*").over(by().rangeBetween(-1, 1)), f"count(*) {over} range between 1 preceding and 1 following)"),
    }
    for name, (f, text) in more.items():
        r.add(name, lambda s, d, f=f: m(s, d).withColumn("v", f()), f"select *, {text} as v from ({msql})")
    r.add(
        "so_topk",
        lambda s, d: _small(s, d).orderBy(F.desc("sum_m"), F.asc_nulls_first("supp"), F.asc_nulls_first("month")).limit(10),
        f"select * from ({SMALL_SQL}) order by sum_m desc, supp nulls first, month nulls first limit 10",
    )
    r.add(
        "so_limit_offset",
        lambda s, d: _small(s, d).orderBy("gid", F.asc_nulls_first("supp"), F.asc_nulls_first("month")).offset(5).limit(7),
        f"select * from ({SMALL_SQL}) order by gid, supp nulls first, month nulls first limit 7 offset 5",
    )
    r.add(
        "so_nulls_last",
        lambda s, d: _small(s, d).orderBy(F.asc_nulls_last("supp"), F.asc_nulls_last("month")).limit(20),
        f"select * from ({SMALL_SQL}) order by supp nulls last, month nulls last limit 20",
    )


def _sets(r) -> None:
    part = lambda s, d, g: _small(s, d).where(f"gid = {g}")
    r.add("st_union_fragments", lambda s, d: fragments([part(s, d, g) for g in range(4)]), SMALL_SQL)
    r.add(
        "st_intersect",
        lambda s, d: _small(s, d).select("month").intersect(_months(s, d).where("month > 6").select("month")),
        "select distinct month from (" + SMALL_SQL + ") where month > 6",
    )
    r.add(
        "st_intersect_all",
        lambda s, d: _small(s, d).select("month").intersectAll(part(s, d, 0).select("month")),
        "select month from (" + SMALL_SQL + ") where gid = 0",
    )
    r.add(
        "st_except",
        lambda s, d: _small(s, d).select("month").subtract(_months(s, d).where("month > 6").select("month")),
        "select distinct month from (" + SMALL_SQL + ") where month is null or month <= 6",
    )
    r.add("st_distinct", lambda s, d: FOUR(s, d).select("flag", "line").distinct(), f"select distinct flag, line from ({FOUR.sql})")
    r.add("st_except_all_methods", _methods_differ, "select cast(0 as bigint) as n_different")


def _methods_differ(s, d):
    """Rows by which any other method's cube differs from the divided one: none."""
    spec = CubeSpec(("supp", "month"), SUM)
    base = kept(cube(SALES(s, d), spec, budget_rows=3000), "base")
    others = [cube(SALES(s, d), spec, m) for m in ("chain", "independent", "matched", "staged", "dense", "chunked", "expand")]
    gaps = fragments([x.exceptAll(base).unionByName(base.exceptAll(x)) for x in others])
    return gaps.agg(F.count("*").alias("n_different"))


def _functions(r) -> None:
    li = lambda s, d: table(s, d, "lineitem")
    ship = lambda: F.col("l_shipdate")
    r.add(
        "fn_dates",
        lambda s, d: li(s, d).select(
            F.year(ship()).alias("y"),
            F.quarter(ship()).alias("q"),
            F.month(ship()).alias("m"),
            F.dayofmonth(ship()).alias("dd"),
            F.to_date(F.date_trunc("month", ship())).alias("first"),
            F.last_day(ship()).alias("last"),
            F.datediff(F.last_day(ship()), F.to_date(ship())).alias("left_days"),
            F.date_add(F.to_date(ship()), 10).alias("later"),
        ).groupBy("y", "q", "m", "dd", "first", "last", "left_days", "later").agg(F.count("*").alias("n")),
        "select cast(year(l_shipdate) as int) as y, cast(quarter(l_shipdate) as int) as q, cast(month(l_shipdate) as int) as m, cast(day(l_shipdate) as int) as dd, cast(date_trunc('month', l_shipdate) as date) as first, last_day(l_shipdate) as last, cast(last_day(l_shipdate) - cast(l_shipdate as date) as int) as left_days, cast(l_shipdate as date) + 10 as later, count(*) as n from lineitem group by all",
    )
    r.add(
        "fn_math",
        lambda s, d: FOUR(s, d).select(
            F.pmod("m", F.lit(7)).alias("a"),
            F.floor(F.col("m") / 1000).alias("b"),
            F.ceil(F.col("m") / 1000).alias("c"),
            F.abs(F.col("q") - 25).alias("e"),
            F.round(F.log10(F.col("m")), 6).alias("f"),
            F.pow("q", F.lit(2)).cast("long").alias("g"),
        ).groupBy("a", "e", "g").agg(F.sum("b").alias("sb"), F.sum("c").alias("sc"), F.round(F.sum("f"), 2).alias("sf")),
        f"select m % 7 as a, abs(q - 25) as e, cast(pow(q, 2) as bigint) as g, cast(sum(floor(m / 1000.0)) as bigint) as sb, cast(sum(ceil(m / 1000.0)) as bigint) as sc, round(sum(round(log10(m), 6)), 2) as sf from ({FOUR.sql}) group by all",
    )
    r.add(
        "fn_strings",
        lambda s, d: table(s, d, "part").select(
            "p_partkey",
            F.upper("p_type").alias("u"),
            F.lower("p_brand").alias("l"),
            F.length("p_type").alias("n"),
            F.substring("p_brand", 1, 3).alias("s3"),
            F.concat_ws("-", "p_brand", "p_type").alias("c"),
            F.lpad(F.col("p_size").cast("string"), 4, "0").alias("pad"),
            F.col("p_type").like("%A%").alias("has_a"),
            F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"),
            F.size(F.split("p_type", " ")).alias("parts"),
        ),
        "select p_partkey, upper(p_type) as u, lower(p_brand) as l, cast(length(p_type) as int) as n, substring(p_brand, 1, 3) as s3, p_brand || '-' || p_type as c, lpad(cast(p_size as varchar), 4, '0') as pad, p_type like '%A%' as has_a, regexp_extract(p_brand, '([0-9]+)', 1) as digits, cast(len(string_split(p_type, ' ')) as int) as parts from part",
    )
    r.add(
        "fn_json_props",
        lambda s, d: table(s, d, "events").select(
            F.get_json_object("props", "$.k").cast("int").alias("k"),
            F.from_json("props", "k int")["k"].alias("k2"),
        ).groupBy("k").agg(F.count("*").alias("n"), F.sum("k2").alias("total")),
        "select cast(json_extract_string(props, '$.k') as int) as k, count(*) as n, cast(sum(cast(json_extract_string(props, '$.k') as int)) as bigint) as total from events group by 1",
    )
    a = lambda: F.sequence(F.lit(1), F.col("line").cast("int"))
    r.add(
        "fn_arrays",
        lambda s, d: FOUR(s, d).select(
            "line",
            F.aggregate(F.transform(a(), lambda x: x * x), F.lit(0), lambda acc, x: acc + x).alias("squares"),
            F.size(F.filter(a(), lambda x: x % 2 == 1)).alias("odd"),
            F.array_contains(a(), 3).alias("has3"),
            F.element_at(a(), -1).alias("final"),
        ).distinct(),
        f"select distinct line, cast(list_sum(list_transform(range(1, line + 1), lambda x: x * x)) as int) as squares, cast(len(list_filter(range(1, line + 1), lambda x: x % 2 = 1)) as int) as odd, list_contains(range(1, line + 1), 3) as has3, cast(line as int) as final from ({FOUR.sql})",
    )
    r.add(
        "fn_maps",
        lambda s, d: FOUR(s, d).groupBy("flag").agg(
            F.map_from_entries(F.array_sort(F.collect_set(F.struct("line", (F.col("line") * 2).alias("twice"))))).alias("m")
        ).select("flag", F.size(F.map_keys("m")).alias("keys"), F.element_at("m", F.lit(3).cast("long")).alias("at3")) if dict(FOUR(s, d).dtypes)["line"] == "bigint" else FOUR(s, d).groupBy("flag").agg(F.map_from_entries(F.array_sort(F.collect_set(F.struct("line", (F.col("line") * 2).alias("twice"))))).alias("m")).select("flag", F.size(F.map_keys("m")).alias("keys"), F.element_at("m", 3).alias("at3")),
        f"select flag, cast(count(distinct line) as int) as keys, 6 as at3 from ({FOUR.sql}) group by flag",
    )
    r.add(
        "fn_cond",
        lambda s, d: NULLED(s, d).select(
            F.coalesce("line", F.lit(0)).alias("a"),
            F.when(F.col("flag").isNull(), "none").otherwise(F.col("flag")).alias("b"),
            F.nullif(F.col("part"), F.lit(1)).alias("c"),
        ).groupBy("a", "b", "c").count().withColumnRenamed("count", "n"),
        f"select coalesce(line, 0) as a, coalesce(flag, 'none') as b, nullif(part, 1) as c, count(*) as n from ({NULLED.sql}) group by all",
    )
    r.add(
        "fn_bits",
        lambda s, d: FOUR(s, d).select(
            F.col("q").bitwiseAND(F.lit(6)).alias("a"),
            F.col("q").bitwiseOR(F.lit(1)).alias("b"),
            F.col("q").bitwiseXOR(F.lit(5)).alias("c"),
            F.shiftright("q", 1).alias("e"),
            F.bit_count("q").alias("f"),
        ).distinct(),
        f"select distinct q & 6 as a, q | 1 as b, xor(q, 5) as c, q >> 1 as e, cast(bit_count(q) as int) as f from ({FOUR.sql})",
    )
    r.add("ud_arrow_kernel", lambda s, d: chain_cube(SALES(s, d), CubeSpec(SALES.dims, SUM), kernel="auto"), cube_sql(SALES, SUM_SQL))
    r.add("ud_pandas_grouped_agg", _grouped_agg, f"select flag, {SUM_SQL} from ({FOUR.sql}) group by flag")
    r.add("ud_sql_registered", _registered, f"select flag, count(*) as n from ({FOUR.sql}) where m % 100 < 50 group by flag")


def _grouped_agg(s, d):
    """A combine written by the user, over partial states and not over rows: each task sums first."""

    @F.pandas_udf("long")
    def combine(v: pd.Series) -> int:
        return int(v.sum())

    return FOUR(s, d).groupBy("flag", "line").agg(F.sum("m").alias("m")).groupBy("flag").agg(combine("m").alias("sum_m"))


def _registered(s, d):
    @F.pandas_udf("boolean")
    def low_cents(v: pd.Series) -> pd.Series:
        return v % 100 < 50

    s.udf.register("low_cents", low_cents)
    FOUR(s, d).createOrReplaceTempView("cubeforge_four")
    return s.sql("select flag, count(*) as n from cubeforge_four where low_cents(m) group by flag")


_SCHEMA = T.StructType(
    [
        T.StructField("supp", T.LongType()),
        T.StructField("month", T.IntegerType()),
        T.StructField("gid", T.LongType()),
        T.StructField("sum_m", T.LongType()),
    ]
)


def _files(r) -> None:
    for kind in ("parquet", "csv", "json", "orc"):
        r.add(f"io_{kind}", lambda s, d, kind=kind: _round_trip(s, d, kind), SMALL_SQL)
    r.add("io_partitioned_by_gid", _partitioned, f"select supp, month, sum_m, gid from ({SMALL_SQL}) where gid = 1")
    r.add(
        "io_range_source",
        lambda s, d: uniform(3, 10)(s, d).groupBy("d1", "d2", "d3").agg(F.count("*").alias("n"), F.sum("m").alias("total")),
        f"select d1, d2, d3, count(*) as n, cast(sum(m) as bigint) as total from ({uniform(3, 10).sql}) group by all",
    )
    r.add(
        "io_pruned_scan",
        lambda s, d: table(s, d, "lineitem").where("l_quantity >= 45").groupBy("l_returnflag").agg(F.count("*").alias("n")),
        "select l_returnflag, count(*) as n from lineitem where l_quantity >= 45 group by 1",
    )


def _path(s, name: str) -> str:
    import uuid

    return f"{shared_dir(s)}/cubeforge/{name}-{uuid.uuid4().hex}"


def _round_trip(s, d, kind: str):
    path = _path(s, f"io-{kind}")
    _small(s, d).select(*_SCHEMA.names).write.format(kind).save(path)
    return read(s, kind, path, _SCHEMA)


def _partitioned(s, d):
    path = _path(s, "io-gid")
    write_cube(_small(s, d), path, by_gid=True)
    return read(s, "parquet", path).where("gid = 1").select("supp", "month", "sum_m", F.col("gid").cast("long").alias("gid"))


__all__ = ["M_SQL", "register"]

"""The experiment workloads on the given tables: each a relation in Spark and the same relation in SQL."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.sources.tables import MODULUS, MULTIPLIERS, cents, table, uniform_from_lineitem

M_SQL = "cast(round(l_extendedprice * 100) as bigint)"


@dataclass(frozen=True)
class Relation:
    dims: tuple[str, ...]
    build: object
    sql: str

    def __call__(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return self.build(spark, sf_dir)


def _sales(spark, d):
    l = table(spark, d, "lineitem").where(
        (F.col("l_shipdate") >= F.lit("1996-01-01").cast("timestamp_ntz")) & (F.col("l_shipdate") < F.lit("1997-01-01").cast("timestamp_ntz"))
    )
    return l.select(
        F.col("l_suppkey").alias("supp"),
        F.col("l_partkey").alias("part"),
        F.month("l_shipdate").alias("month"),
        cents("l_extendedprice").alias("m"),
    )


SALES = Relation(
    ("supp", "part", "month"),
    _sales,
    f"select l_suppkey as supp, l_partkey as part, month(l_shipdate)::int as month, {M_SQL} as m from lineitem where year(l_shipdate) = 1996",
)



def _four(spark, d):
    return table(spark, d, "lineitem").select(
        F.col("l_partkey").alias("part"),
        F.col("l_suppkey").alias("supp"),
        F.col("l_linenumber").alias("line"),
        F.col("l_returnflag").alias("flag"),
        cents("l_extendedprice").alias("m"),
        F.col("l_quantity").cast("long").alias("q"),
    )


FOUR = Relation(
    ("part", "supp", "line", "flag"),
    _four,
    f"select l_partkey as part, l_suppkey as supp, l_linenumber as line, l_returnflag as flag, {M_SQL} as m, cast(l_quantity as bigint) as q from lineitem",
)


def _skewed(spark, d):
    return _four(spark, d).withColumn("part", F.when(F.col("part") % 5 < 3, F.lit(0)).otherwise(F.col("part")).cast("long"))


SKEWED = Relation(
    FOUR.dims,
    _skewed,
    f"select case when l_partkey % 5 < 3 then 0 else l_partkey end as part, l_suppkey as supp, l_linenumber as line, l_returnflag as flag, {M_SQL} as m from lineitem",
)


def _five(spark, d):
    return table(spark, d, "lineitem").select(
        F.col("l_partkey").alias("part"),
        F.col("l_suppkey").alias("supp"),
        F.to_date("l_shipdate").alias("ship"),
        F.col("l_linenumber").alias("line"),
        F.col("l_returnflag").alias("flag"),
        cents("l_extendedprice").alias("m"),
    )


FIVE = Relation(
    ("part", "supp", "ship", "line", "flag"),
    _five,
    f"select l_partkey as part, l_suppkey as supp, cast(l_shipdate as date) as ship, l_linenumber as line, l_returnflag as flag, {M_SQL} as m from lineitem",
)

NULLED = Relation(
    ("part", "line", "flag"),
    lambda spark, d: table(spark, d, "lineitem").select(F.when(F.col("l_partkey") % 3 > 0, F.col("l_partkey") % 50).alias("part"), F.when(F.col("l_linenumber") > 2, F.col("l_linenumber")).alias("line"), F.when(F.col("l_returnflag") != "R", F.col("l_returnflag")).alias("flag"), F.when(F.col("l_quantity") > 10, cents("l_extendedprice")).alias("m")),
    f"select case when l_partkey % 3 > 0 then l_partkey % 50 end as part, case when l_linenumber > 2 then l_linenumber end as line, case when l_returnflag <> 'R' then l_returnflag end as flag, case when l_quantity > 10 then {M_SQL} end as m from lineitem",
)


def _six(spark, d):
    return table(spark, d, "lineitem").select(
        F.col("l_linenumber").alias("A"),
        F.col("l_returnflag").alias("B"),
        F.col("l_linestatus").alias("C"),
        F.year("l_shipdate").alias("D"),
        F.quarter("l_shipdate").alias("E"),
        (F.col("l_quantity") >= 25).alias("F"),
    )


#: Six dimensions of few values: what the lattice's nodes hold is a few thousand cells at any size of the table.
SIX = Relation(
    ("A", "B", "C", "D", "E", "F"),
    _six,
    'select l_linenumber as "A", l_returnflag as "B", l_linestatus as "C", cast(year(l_shipdate) as int) as "D", cast(quarter(l_shipdate) as int) as "E", l_quantity >= 25 as "F" from lineitem',
)


def uniform(k: int, card: int) -> Relation:
    """Near-uniform independent dimensions d1..dk in 1..card."""
    h = f"(l_orderkey * 1000003 + l_partkey * 10007 + l_suppkey * 101 + l_linenumber) % {MODULUS}"
    dims = ", ".join(f"cast(((h * {q}) % {MODULUS}) // 1021 % {card} + 1 as int) as d{i + 1}" for i, q in enumerate(MULTIPLIERS[:k]))
    return Relation(
        tuple(f"d{i + 1}" for i in range(k)),
        lambda spark, d: uniform_from_lineitem(table(spark, d, "lineitem"), k, card),
        f"select {dims}, m from (select {h} as h, {M_SQL} as m from lineitem)",
    )


def bench9(modulus: int = 1) -> Relation:
    """Nine benchmark dimensions: order, part, supplier, three dates, line number, two flags; orders with key % modulus = 0."""

    def build(spark, d):
        l = table(spark, d, "lineitem").where(F.col("l_orderkey") % modulus == 0)
        o = table(spark, d, "orders").select("o_orderkey", F.to_date("o_orderdate").alias("odate"))
        ship = F.to_date("l_shipdate")
        return l.join(o, F.col("l_orderkey") == F.col("o_orderkey")).select(
            F.col("l_orderkey").alias("ord"),
            F.col("l_partkey").alias("part"),
            F.col("l_suppkey").alias("supp"),
            ship.alias("ship"),
            "odate",
            F.date_add(ship, ((7 * F.col("l_partkey") + F.col("l_linenumber")) % 31).cast("int")).alias("receipt"),
            F.col("l_linenumber").alias("line"),
            (F.col("l_returnflag") == "R").alias("is_r"),
            F.col("l_linestatus").alias("status"),
            cents("l_extendedprice").alias("m"),
        )

    return Relation(
        ("ord", "part", "supp", "ship", "odate", "receipt", "line", "is_r", "status"),
        build,
        f"select l_orderkey as ord, l_partkey as part, l_suppkey as supp, cast(l_shipdate as date) as ship, cast(o_orderdate as date) as odate, cast(l_shipdate as date) + cast((7 * l_partkey + l_linenumber) % 31 as int) as receipt, l_linenumber as line, l_returnflag = 'R' as is_r, l_linestatus as status, {M_SQL} as m from lineitem join orders on l_orderkey = o_orderkey where l_orderkey % {modulus} = 0",
    )


BENCH5 = Relation(
    ("part", "supp", "ship", "line", "is_r"),
    lambda spark, d: _five(spark, d).select("part", "supp", "ship", "line", (F.col("flag") == "R").alias("is_r"), "m"),
    f"select l_partkey as part, l_suppkey as supp, cast(l_shipdate as date) as ship, l_linenumber as line, l_returnflag = 'R' as is_r, {M_SQL} as m from lineitem",
)


def observations(kind: str) -> Relation:
    """Nine dimensions of events laid out like station reports, "ocean" (5 stations) or "land" (a station is a user)."""
    lat, lon, station = (
        "event_id * 7919 % 180",
        "event_id * 104729 % 360",
        "event_type",
    ) if kind == "ocean" else ("user_id * 37 % 180", "user_id * 101 % 360", "user_id")

    def build(spark, d):
        e = table(spark, d, "events").withColumn("weather", F.get_json_object("props", "$.k").cast("int"))
        hour, minute = F.hour("ts"), F.minute("ts")
        return e.select(
            F.dayofmonth("ts").alias("day"),
            hour.alias("hour"),
            hour.between(6, 17).alias("daylight"),
            F.expr(lat).cast("int").alias("lat"),
            F.expr(lon).cast("int").alias("lon"),
            F.expr(station).alias("station"),
            "weather",
            ((F.col("weather") + hour) % 9).alias("change"),
            F.floor((hour * 60 + minute) / 8).cast("int").alias("sun"),
            cents("value").alias("m"),
        )

    return Relation(
        ("day", "hour", "daylight", "lat", "lon", "station", "weather", "change", "sun"),
        build,
        f"select cast(day(ts) as int) as day, cast(hour(ts) as int) as hour, hour(ts) between 6 and 17 as daylight, cast({lat} as int) as lat, cast({lon} as int) as lon, {station} as station, cast(json_extract_string(props, '$.k') as int) as weather, cast((cast(json_extract_string(props, '$.k') as int) + hour(ts)) % 9 as int) as change, cast((hour(ts) * 60 + minute(ts)) // 8 as int) as sun, cast(round(value * 100) as bigint) as m from events",
    )


def _star(spark, d):
    l, o, c, n, r, p = (table(spark, d, t) for t in ("lineitem", "orders", "customer", "nation", "region", "part"))
    f = l.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(
        n,
        F.col("c_nationkey") == F.col("n_nationkey"),
    ).join(r, F.col("n_regionkey") == F.col("r_regionkey")).join(p, F.col("l_partkey") == F.col("p_partkey"))
    return f.select(
        F.col("r_name").alias("region"),
        F.col("c_mktsegment").alias("segment"),
        F.col("p_type").alias("ptype"),
        F.col("o_orderpriority").alias("priority"),
        F.year("o_orderdate").alias("year"),
        cents("l_extendedprice").alias("m"),
    )


STAR = Relation(
    ("region", "segment", "ptype", "priority", "year"),
    _star,
    f"select r_name as region, c_mktsegment as segment, p_type as ptype, o_orderpriority as priority, cast(year(o_orderdate) as int) as year, {M_SQL} as m from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey join part on l_partkey = p_partkey",
)

EVENTS = Relation(
    ("day", "hour", "user_id", "event_type", "props"),
    lambda spark, d: table(spark, d, "events").select(F.dayofmonth("ts").alias("day"), F.hour("ts").alias("hour"), "user_id", "event_type", "props", cents("value").alias("m")),
    "select cast(day(ts) as int) as day, cast(hour(ts) as int) as hour, user_id, event_type, props, cast(round(value * 100) as bigint) as m from events",
)

TEXT_META = Relation(
    ("lang", "source", "quality", "toxic"),
    lambda spark, d: table(spark, d, "documents").join(table(spark, d, "labels"), "doc_id", "left").select("lang", "source", "quality", "toxic", F.col("n_chars").alias("m")),
    "select lang, source, quality, toxic, n_chars as m from documents left join labels using (doc_id)",
)


def cube_sql(relation: Relation, aggs: str, dims=None, src: str | None = None) -> str:
    names = ", ".join(relation.dims if dims is None else dims)
    if not names:
        return f"select cast(0 as bigint) as gid, {aggs} from ({src or relation.sql})"
    return f"select {names}, cast(grouping_id({names}) as bigint) as gid, {aggs} from ({src or relation.sql}) group by cube ({names})"

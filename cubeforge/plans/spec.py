"""What a cube query asks for: dimensions, aggregates, an optional restriction."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: kind -> (partial kinds by suffix, class). The partial states merge with their own kind; count merges by sum.
DISTRIBUTIVE = ("sum", "count", "min", "max", "bool_or", "bool_and", "bit_or", "bit_and", "bit_xor")
ALGEBRAIC = ("avg", "var_pop", "stddev_pop")
SKETCHED = {"approx_distinct": "hll", "approx_distinct_theta": "theta", "approx_median": "kll"}  # and the sketch that is its state
HOLISTIC = ("count_distinct", "median")


@dataclass(frozen=True)
class Agg:
    """One aggregate: ``kind`` over ``column`` ("*" for count), named ``name``.

    init makes partial states from rows, merge combines states of a finer grouping, final turns states into the result.
    """

    kind: str
    column: str
    name: str

    def __post_init__(self) -> None:
        if self.kind not in (*DISTRIBUTIVE, *ALGEBRAIC, *SKETCHED, *HOLISTIC):
            raise ValueError(f"unknown aggregate {self.kind!r}")
        if self.column == "*" and self.kind != "count":
            raise ValueError("only count takes *")

    @property
    def mergeable(self) -> bool:
        return self.kind not in HOLISTIC

    def states(self) -> list[tuple[str, str]]:
        """(state column, how two states of it combine)."""
        n = f"__{self.name}"
        if self.kind in ALGEBRAIC:
            both = [(n + "_n", "sum"), (n + "_s", "sum")]
            return both if self.kind == "avg" else [*both, (n + "_q", "sum")]
        if self.kind in SKETCHED:
            return [(n, SKETCHED[self.kind])]
        if not self.mergeable:
            raise ValueError(f"{self.kind} does not follow from finer groupings; use method='independent'")
        return [(n, "sum" if self.kind == "count" else self.kind)]

    def init(self) -> list[Column]:
        c = F.lit(1) if self.column == "*" else F.col(self.column)
        names = [n for n, _ in self.states()]
        if self.kind in ALGEBRAIC:
            d = c.cast("double")
            return [e.alias(n) for e, n in zip([F.count(c), F.sum(d), F.sum(d * d)], names, strict=False)]
        if self.kind in SKETCHED:
            return [self._sketch(c).alias(names[0])]
        return [_apply(self.kind, c).alias(names[0])]

    def merge(self) -> list[Column]:
        unions = {"hll": F.hll_union_agg, "theta": F.theta_union_agg, "kll": F.kll_merge_agg_double}
        return [(unions[how](n) if how in unions else _apply(how, F.col(n))).alias(n) for n, how in self.states()]

    def _sketch(self, c: Column) -> Column:
        how = SKETCHED[self.kind]
        return F.hll_sketch_agg(c) if how == "hll" else F.theta_sketch_agg(c) if how == "theta" else F.kll_sketch_agg_double(c.cast("double"))

    def _estimate(self, sketch: Column) -> Column:
        how = SKETCHED[self.kind]
        if how == "kll":
            return F.when(F.kll_sketch_get_n_double(sketch) > 0, F.kll_sketch_get_quantile_double(sketch, F.lit(0.5)))
        return F.hll_sketch_estimate(sketch) if how == "hll" else F.theta_sketch_estimate(sketch)

    def final(self) -> Column:
        s = [F.col(n) for n, _ in self.states()]
        if self.kind == "avg":
            return F.when(s[0] > 0, s[1] / s[0]).alias(self.name)
        if self.kind in ALGEBRAIC:
            var = F.when(s[0] > 0, F.greatest(s[2] / s[0] - (s[1] / s[0]) * (s[1] / s[0]), F.lit(0.0)))
            return (F.sqrt(var) if self.kind == "stddev_pop" else var).alias(self.name)
        if self.kind in SKETCHED:
            return self._estimate(s[0]).alias(self.name)
        return s[0].alias(self.name)

    def direct(self) -> Column:
        """From rows at once, with Spark's own aggregate."""
        c = F.lit(1) if self.column == "*" else F.col(self.column)
        if self.kind in SKETCHED and self.kind != "approx_distinct":
            return self._estimate(self._sketch(c)).alias(self.name)
        own = {
            "avg": F.avg,
            "var_pop": F.var_pop,
            "stddev_pop": F.stddev_pop,
            "approx_distinct": F.approx_count_distinct,
            "count_distinct": F.countDistinct,
            "median": F.median,
        }
        return (own[self.kind](c) if self.kind in own else _apply(self.kind, c)).alias(self.name)


def _apply(how: str, c: Column) -> Column:
    return {
        "sum": F.sum,
        "count": F.count,
        "min": F.min,
        "max": F.max,
        "bool_or": F.bool_or,
        "bool_and": F.bool_and,
        "bit_or": F.bit_or,
        "bit_and": F.bit_and,
        "bit_xor": F.bit_xor,
    }[how](c)


_GROUPABLE = (
    T.LongType,
    T.IntegerType,
    T.ShortType,
    T.ByteType,
    T.StringType,
    T.BooleanType,
    T.DateType,
    T.TimestampType,
    T.TimestampNTZType,
    T.DecimalType,
    T.DoubleType,
    T.FloatType,
)


@dataclass(frozen=True)
class CubeSpec:
    """Dimensions in the order of their gid bits (first: most significant), aggregates, and a filter on the input."""

    dims: tuple[str, ...]
    aggs: tuple[Agg, ...]
    where: str | None = None
    order: tuple[str, ...] | None = field(default=None, compare=False)

    def __init__(self, dims, aggs, where=None, order=None):
        object.__setattr__(self, "dims", tuple(dims))
        object.__setattr__(self, "aggs", tuple(a if isinstance(a, Agg) else Agg(a[0], a[1], a[2]) for a in aggs))
        object.__setattr__(self, "where", where)
        object.__setattr__(self, "order", tuple(order) if order else None)
        names = [*self.dims, "gid", *[a.name for a in self.aggs]]
        if len({n.lower() for n in names}) != len(names):
            raise ValueError(f"names clash: {names}")
        if own := [n for n in names if n.startswith("__")]:
            raise ValueError(f"names that begin with two underscores are the engine's own: {own}")
        if len(self.dims) > 20:
            raise ValueError("more than 20 dimensions")

    @property
    def k(self) -> int:
        return len(self.dims)

    def gid(self, present) -> int:
        """The gid of the cuboid over these dimensions: a bit is 1 where the dimension is ALL."""
        return sum(1 << (self.k - 1 - i) for i, d in enumerate(self.dims) if d not in present)

    def present(self, gid: int) -> tuple[str, ...]:
        return tuple(d for i, d in enumerate(self.dims) if not gid >> (self.k - 1 - i) & 1)

    def states(self) -> list[tuple[str, str]]:
        return [s for a in self.aggs for s in a.states()]

    def project(self, df: DataFrame) -> DataFrame:
        """Filtered and cut to the columns that count; floats normalised as grouping does."""
        fields = {f.name: f.dataType for f in df.schema.fields}
        needed = dict.fromkeys([*self.dims, *[a.column for a in self.aggs if a.column != "*"]])
        if missing := [c for c in needed if c not in fields]:
            raise ValueError(f"no such columns: {missing}")
        if bad := [d for d in self.dims if not isinstance(fields[d], _GROUPABLE)]:
            raise ValueError(f"dimensions of a type that cannot be grouped and coded: {bad}")
        if self.where:
            df = df.where(self.where)
        plain = []
        for c in needed:
            e = F.col(f"`{c}`")
            if c in self.dims and isinstance(fields[c], (T.DoubleType, T.FloatType)):
                e = F.when(e == 0, F.lit(0.0).cast(fields[c])).otherwise(e)
            plain.append(e.alias(c))
        return df.select(*plain)

    def partials(self, df: DataFrame, dims: tuple[str, ...] | None = None) -> DataFrame:
        """Rows with equal dimensions combined into one row of states (map-side first, then one shuffle)."""
        return df.groupBy(*(self.dims if dims is None else dims)).agg(*[c for a in self.aggs for c in a.init()])

    def as_states(self, df: DataFrame) -> DataFrame:
        """Every row as a row of states, without grouping: for inputs whose groups are nearly single rows."""
        if any(a.kind not in DISTRIBUTIVE for a in self.aggs):
            return self.partials(df)
        cols = []
        for a in self.aggs:
            if a.kind == "count":
                c = F.lit(1).cast("long") if a.column == "*" else F.col(a.column).isNotNull().cast("long")
            else:
                c = F.col(a.column)
                kind = df.schema[a.column].dataType
                if a.kind == "sum" and isinstance(kind, T.IntegralType):
                    c = c.cast("long")
                elif a.kind == "sum" and isinstance(kind, T.DecimalType):
                    c = c.cast(T.DecimalType(min(38, kind.precision + 10), kind.scale))
                elif a.kind == "sum":
                    c = c.cast("double")
            cols.append(c.alias(a.states()[0][0]))
        return df.select(*self.dims, *cols)

    def merged(self, states: DataFrame, dims) -> DataFrame:
        return states.groupBy(*dims).agg(*[c for a in self.aggs for c in a.merge()])

    def finished(self, rows: DataFrame) -> DataFrame:
        """(dims, gid, states) -> (dims, gid, results)."""
        return rows.select(*self.dims, F.col("gid").cast("long").alias("gid"), *[a.final() for a in self.aggs])

    def with_gid(self, cuboid: DataFrame, gid: int, types: dict[str, str]) -> DataFrame:
        """A cuboid's rows in the layout of the cube: dims (null where ALL) of these types, gid, states."""
        kept = set(self.present(gid))
        return cuboid.select(
            *[F.col(d) if d in kept else F.lit(None).cast(types[d]).alias(d) for d in self.dims],
            F.lit(gid).cast("long").alias("gid"),
            *[n for n, _ in self.states()],
        )

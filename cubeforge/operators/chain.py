"""``chain_cube``: all groupings of what fits in one task, and the same over pieces of a partitioned input."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from cubeforge.operators.kernel import FOLD_NAMES, Fold, piece_mapper
from cubeforge.plans.chains import SortStep, sort_plan
from cubeforge.plans.spec import CubeSpec

_KERNEL_STATES = (T.LongType, T.DoubleType, T.BooleanType, T.IntegerType)


def layout(spec: CubeSpec, states: DataFrame) -> T.StructType:
    """dims, gid, states: the schema of cube rows before results are made of states."""
    types = {f.name: f.dataType for f in states.schema.fields}
    return T.StructType(
        [
            *[T.StructField(d, types[d]) for d in spec.dims],
            T.StructField("gid", T.LongType()),
            *[T.StructField(n, types[n]) for n, _ in spec.states()],
        ]
    )


def kernel_serves(spec: CubeSpec, states: DataFrame) -> bool:
    """Can the array kernel hold these states? Otherwise the JVM kernel does the work."""
    types = {f.name: f.dataType for f in states.schema.fields}
    return bool(spec.states()) and all(how not in ("hll", "theta", "kll") and isinstance(types[n], _KERNEL_STATES) for n, how in spec.states())


def array_pieces(
    states: DataFrame,
    spec: CubeSpec,
    schema: T.StructType,
    dims,
    pinned,
    gids,
    *,
    cut=(),
    target=1 << 62,
    share=True,
    how="lex",
    plan: list[SortStep] | None = None,
    fold: Fold | None = None,
) -> DataFrame:
    """Run the array kernel on every partition: groupings ``gids`` over ``dims``, all of which contain ``pinned``. plan: the sorts, if not the fewest."""
    wanted = [frozenset(spec.present(g)) for g in gids]
    plan = plan or sort_plan(tuple(dims), tuple(pinned), how, wanted, follow=True)
    gid_of = {tuple(sorted(spec.present(g))): g for g in gids}
    mapper = piece_mapper(to_arrow_schema(schema), tuple(dims), spec.states(), plan, gid_of, spec.dims, tuple(cut), target, share, fold)
    return states.mapInArrow(mapper, ", ".join(f"{n} long" for n in FOLD_NAMES) if fold else schema)


def native_pieces(states: DataFrame, spec: CubeSpec, schema: T.StructType, gids) -> DataFrame:
    """The same groupings in the JVM: a copy of each row per grouping, one aggregate that needs no shuffle beyond the one on pinned dimensions."""
    gid = F.col("gid")
    copies = states.select("*", F.explode(F.array(*[F.lit(g).cast("long") for g in gids])).alias("gid"))
    keys = []
    for i, d in enumerate(spec.dims):
        bit = 1 << (spec.k - 1 - i)
        always, never = all(not g & bit for g in gids), all(g & bit for g in gids)
        kind = schema[d].dataType
        if never or d not in states.columns:
            keys.append(F.lit(None).cast(kind).alias(d))
        elif always:
            keys.append(F.col(d))
        else:
            keys.append(F.when(gid.bitwiseAND(F.lit(bit)) == 0, F.col(d)).alias(d))
    flat = copies.select(*keys, gid, *[n for n, _ in spec.states()])
    return spec.merged(flat, [*spec.dims, "gid"]).select(*schema.names)


def pieces(states, spec, schema, dims, pinned, gids, *, kernel="auto", **options) -> DataFrame:
    gids = list(gids)
    if not gids:
        return states.sparkSession.createDataFrame([], schema)
    if kernel == "native" or (kernel == "auto" and not kernel_serves(spec, states)):
        return native_pieces(states, spec, schema, gids)
    return array_pieces(states, spec, schema, dims, pinned, gids, **options)


def chain_cube(df: DataFrame, spec: CubeSpec, pinned=(), share: bool = True, order: str = "lex", gids=None, kernel: str = "auto", task_bytes: int | None = None) -> DataFrame:
    """The cube by chains: in one task if what is left of the input fits there (rows are combined map-side before they meet).

    What does not fit is dealt out, on the pinned dimensions first, and the chains run over the pieces.
    """
    from cubeforge.operators.divide import TASK_BYTES, divide_cube, fits_a_task
    from cubeforge.plans.stats import choose_order, profile

    base = spec.project(df)
    wanted = [g for g in (range(1 << spec.k) if gids is None else gids) if set(pinned) <= set(spec.present(g))]
    if kernel != "native" and spec.k and wanted:
        stats, task_bytes = profile(base, spec.dims), task_bytes or TASK_BYTES
        if not fits_a_task(spec, stats, task_bytes):
            by_card = choose_order(stats, spec.dims)
            first = [*[d for d in by_card if d in pinned], *[d for d in by_card if d not in pinned]]
            return divide_cube(df, spec, order=first, kernel=kernel, share=share, gids=wanted, stats=stats, task_bytes=task_bytes, how=order).all()
    states = spec.partials(base)
    schema = layout(spec, states)
    rows = pieces(
        states.coalesce(1) if kernel != "native" else states,
        spec,
        schema,
        spec.dims,
        tuple(pinned),
        wanted,
        kernel=kernel,
        **({} if kernel == "native" else {"share": share, "how": order}),
    )
    return spec.finished(rows)

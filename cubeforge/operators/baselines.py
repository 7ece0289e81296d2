"""The methods that ``divide_cube`` is compared with, each with the plan it stands for."""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from cubeforge.operators.chain import array_pieces, kernel_serves, layout, native_pieces, pieces
from cubeforge.operators.codes import decode_dims, encode_dims
from cubeforge.operators.kernel import _reduce
from cubeforge.plans.chains import SortStep
from cubeforge.plans.matching import EdgeCost, matched_tree, paths_of
from cubeforge.plans.spec import CubeSpec
from cubeforge.plans.staged import allocate, prefix_tree
from cubeforge.plans.stats import Stats, profile
from cubeforge.sources.store import kept


def _union(frames: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), frames)


def _cuboid(spec: CubeSpec, source: DataFrame, gid: int) -> DataFrame:
    """A cuboid's states, from any finer states."""
    dims = spec.present(gid)
    if dims:
        return spec.merged(source, dims)
    return spec.merged(source.withColumn("__one", F.lit(0)), ["__one"]).drop("__one")


def rollup_from(cuboid: DataFrame, spec: CubeSpec, gid: int) -> DataFrame:
    """The states of a coarser cuboid from those of a finer one."""
    return _cuboid(spec, cuboid, gid)


def independent_cube(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Every cuboid alone from the base relation: 2^k scans and shuffles; the only method for holistic aggregates."""
    base, out = spec.project(df), []
    types = dict(base.dtypes)
    for gid in range(1 << spec.k):
        dims = spec.present(gid)
        rows = base.groupBy(*dims) if dims else base.groupBy(F.lit(0).alias("__one"))
        rows = rows.agg(*[a.direct() for a in spec.aggs])
        out.append(
            rows.select(
                *[F.col(d) if d in dims else F.lit(None).cast(types[d]).alias(d) for d in spec.dims],
                F.lit(gid).cast("long").alias("gid"),
                *[a.name for a in spec.aggs],
            )
        )
    return _union(out)


def expand_cube(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Spark's own CUBE: each row copied 2^k times in front of one shuffle."""
    base = spec.project(df)
    if not spec.k:
        return independent_cube(df, spec)
    return base.cube(*spec.dims).agg(
        F.grouping_id().alias("gid"),
        *[a.direct() for a in spec.aggs],
    ).select(*spec.dims, "gid", *[a.name for a in spec.aggs])


PIECE = 1 << 16  # rows that a pass gathers before it puts groups out, if the leading dimension's values allow


def _passed(states: DataFrame, spec: CubeSpec, schema, order: list[str], gids: list[int], one_sort: bool) -> DataFrame:
    """Groupings that contain order[0], by one shuffle and one sort on it and one pass over the sorted rows.

    one_sort: the groupings are prefixes of ``order`` and come out of it together, each from the groups of the one before.
    """
    lead = order[0]
    dealt = states.select(*order, *[n for n, _ in spec.states()]).repartition(lead)
    if not kernel_serves(spec, states):
        return pieces(dealt, spec, schema, order, (lead,), gids, kernel="native")
    plan = [SortStep(tuple(order), tuple(sorted((len(spec.present(g)) for g in gids), reverse=True)), 0)] if one_sort else None
    return array_pieces(
        dealt.sortWithinPartitions(*(order if one_sort else [lead])),
        spec,
        schema,
        order,
        (lead,),
        gids,
        cut=(lead,),
        target=PIECE,
        plan=plan,
    )


def matched_sort_cube(df: DataFrame, spec: CubeSpec, stats: Stats | None = None, cost: EdgeCost | None = None) -> DataFrame:
    """Level-wise matching on a cost-annotated lattice; each path is one shuffle, one sort and one pipelined pass for all its nodes.

    A path's root is read from its stored cuboid, so the paths that hold roots are stored as they come, the others go straight on.
    """
    base = spec.project(df)
    stats = stats or profile(base, spec.dims)
    cost = cost or EdgeCost([stats.cards[d] for d in spec.dims], stats.rows)
    paths = paths_of(matched_tree(spec.k, cost))
    roots = {p.root for p in paths if p.root is not None}
    states = spec.as_states(base)
    schema, types = layout(spec, states), dict(base.dtypes)
    done: dict[int, DataFrame] = {}
    out = []
    for path in paths:
        source = states if path.root is None else done[path.root]
        order = [spec.dims[i] for i in path.order]
        nodes = [g for g in path.nodes if spec.present(g)]
        found = _passed(source, spec, schema, order, nodes, True) if nodes else None
        if found is not None and roots & set(nodes):
            found = kept(found, "path")
            done |= {g: found.where(F.col("gid") == g) for g in roots & set(nodes)}
        if found is not None:
            out.append(found)
        if len(nodes) < len(path.nodes):  # the apex: of the node before it, or of the relation
            last = found.where(F.col("gid") == nodes[-1]) if nodes else source
            out.append(spec.with_gid(_cuboid(spec, last, path.nodes[-1]), path.nodes[-1], types))
    return spec.finished(_union(out))


def staged_prefix_cube(df: DataFrame, spec: CubeSpec, mem_rows: int = 1_000_000, page_rows: int = 1000, stats: Stats | None = None) -> DataFrame:
    """One global order, a tree by longest shared prefix, and rounds of cuboids that fit in memory together.

    Resident cuboids of a round come out of one pass over their nearest stored ancestor, inside the partitions of its leading dimension;
    those that share no prefix with it are held together in one aggregate. A cuboid that does not fit is written as
    sorted runs, which are read again and merged, and stored for what hangs below it.
    """
    base = spec.project(df)
    stats = stats or profile(base, spec.dims)
    tree = prefix_tree(spec.k)
    finest = kept(spec.partials(base), "finest") if spec.k else spec.merged(
        spec.as_states(base).withColumn("__one", F.lit(0)),
        ["__one"],
    ).drop("__one")
    schema, types = layout(spec, spec.as_states(base)), dict(base.dtypes)
    done, above = {0: finest}, {0: 0}  # stored cuboids; of each cuboid, its nearest stored ancestor or itself
    out = [spec.with_gid(finest, 0, types)]
    for round_ in allocate(tree, [stats.cards[d] for d in spec.dims], stats.rows, mem_rows, page_rows):
        resident: dict[tuple, list[int]] = {}
        for gid, state in round_:
            source, own = above[tree[gid]], spec.present(gid)
            if state == "run":
                runs = kept(done[source].select(*own, *[n for n, _ in spec.states()]).sortWithinPartitions(*own), "runs") if own else done[source]
                done[gid], above[gid] = kept(_cuboid(spec, runs, gid), "merged"), gid
                out.append(spec.with_gid(done[gid], gid, types))
            else:
                above[gid] = source
                lead = own[0] if own and spec.present(source)[0] == own[0] else None
                resident.setdefault((source, lead), []).append(gid)
        for (source, lead), gids in resident.items():
            if lead:
                out.append(_passed(done[source], spec, schema, list(spec.present(source)), gids, False))
            else:
                out.append(native_pieces(done[source], spec, schema, gids))
    return spec.finished(_union(out))


class OverBudget(ValueError):
    """The array has more cells than allowed: the method does not apply to so sparse an input."""


def _coded(df: DataFrame, spec: CubeSpec):
    """Finest cells with dense codes 1..card - 1 (0 is NULL) in columns c0.., and the dictionaries."""
    if any(a.kind not in ("sum", "count", "min", "max") for a in spec.aggs):
        raise ValueError("arrays take sum, count, min and max")
    coded, words = encode_dims(spec.partials(spec.project(df)), spec.dims)
    top = coded.agg(*[(F.max(f"__c_{d}") + 1).alias(d) for d in spec.dims]).first()
    return coded, words, [int(top[d] or 0) + 1 if top[d] is not None else 1 for d in spec.dims]


def _cube_of_cells(index: np.ndarray, shape: list[int], states, all_axes: bool = True) -> Iterator[tuple[int, np.ndarray, list]]:
    """(gid, cell numbers in the kept axes, states) of each margin: the finest array, then sums along axes, one axis at a time."""
    k = len(shape)
    cells = math.prod(shape)
    arrays = []
    for how, v, ok in states:
        empty = 0 if how == "sum" else (np.inf if how == "min" else -np.inf) if v.dtype.kind == "f" else (
            np.iinfo(v.dtype).max if how == "min" else np.iinfo(v.dtype).min
        )
        a, has = np.full(cells, empty, v.dtype), np.zeros(cells, bool)
        use = slice(None) if ok is None else ok
        {"sum": np.add, "min": np.minimum, "max": np.maximum}[how].at(a, index[use], v[use])
        has[index[use]] = True
        arrays.append((how, a.reshape(shape), has.reshape(shape)))
    there = np.zeros(cells, bool)
    there[index] = True
    margins = {0: (there.reshape(shape), arrays)}
    for gid in range(1 << k):
        if gid:
            bit = gid & -gid
            axis = k - 1 - (bit.bit_length() - 1)
            there_, parent = margins[gid & ~bit]
            made = []
            for how, a, has in parent:
                f = {"sum": np.add, "min": np.minimum, "max": np.maximum}[how]
                made.append((how, f.reduce(a, axis=axis, keepdims=True), has.any(axis=axis, keepdims=True)))
            margins[gid] = (there_.any(axis=axis, keepdims=True), made)
        there_, parent = margins[gid]
        at = np.flatnonzero(there_.ravel())
        yield gid, at, [(how, a.ravel()[at], has.ravel()[at]) for how, a, has in parent]


def _emit(gid: int, at: np.ndarray, shape: list[int], base: list[int], out, schema: pa.Schema, spec: CubeSpec) -> pa.RecordBatch:
    k = len(shape)
    own = [1 if gid >> (k - 1 - i) & 1 else shape[i] for i in range(k)]
    places = np.unravel_index(at, own) if k else ()
    arrays = []
    for i in range(k):
        arrays.append(pa.nulls(len(at), pa.int64()) if gid >> (k - 1 - i) & 1 else pa.array(places[i].astype(np.int64) + base[i]))
    arrays.append(pa.array(np.full(len(at), gid, np.int64)))
    for (_, v, ok), (name, _) in zip(out, spec.states(), strict=True):
        arrays.append(pa.array(v, mask=~ok).cast(schema.field(name).type))
    return pa.RecordBatch.from_arrays(arrays, schema=schema)


def _array_states(data: pa.Table, spec: CubeSpec):
    held = []
    for name, how in spec.states():
        col = pa.concat_arrays(data.column(name).chunks) if data.num_rows else pa.array([], data.schema.field(name).type)
        held.append((how, np.asarray(col.fill_null(0)), None if not col.null_count else np.asarray(col.is_valid())))
    return held


def _coded_schema(spec: CubeSpec, states: DataFrame) -> T.StructType:
    types = {f.name: f.dataType for f in states.schema.fields}
    return T.StructType(
        [
            *[T.StructField(f"__c_{d}", T.LongType()) for d in spec.dims],
            T.StructField("gid", T.LongType()),
            *[T.StructField(n, types[n]) for n, _ in spec.states()],
        ]
    )


def dense_array_cube(df: DataFrame, spec: CubeSpec, max_cells: int = 5_000_000) -> DataFrame:
    """All cells in one k-dimensional array in one task, margins by summing along axes; refuses beyond ``max_cells``."""
    coded, words, shape = _coded(df, spec)
    if math.prod(shape) > max_cells:
        raise OverBudget(f"{math.prod(shape):.3g} cells, {max_cells:.3g} allowed")
    schema = _coded_schema(spec, coded)
    arrow = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        data = [b for b in batches if b.num_rows]
        if data:
            t = pa.Table.from_batches(data)
            index = np.ravel_multi_index([np.asarray(t.column(f"__c_{d}")) for d in spec.dims], shape) if spec.k else np.zeros(t.num_rows, np.int64)
            for gid, at, out in _cube_of_cells(index, shape, _array_states(t, spec)):
                yield _emit(gid, at, shape, [0] * spec.k, out, arrow, spec)

    return spec.finished(decode_dims(coded.coalesce(1).mapInArrow(run, schema), spec.dims, words))


def chunked_array_cube(df: DataFrame, spec: CubeSpec, chunk: int = 16, dense_share: float = 0.4) -> DataFrame:
    """The array cut into chunks, one small array in memory at a time; margins of chunks are then merged.

    Chunks travel as (chunk, cell, states) rows; one filled under ``dense_share`` is scanned as its offsets alone and not laid out.
    """
    coded, words, shape = _coded(df, spec)
    if chunk**spec.k > 50_000_000:
        raise OverBudget(f"a chunk of {chunk}^{spec.k} cells")
    schema = _coded_schema(spec, coded)
    arrow, k = to_arrow_schema(schema), spec.k
    number = F.lit(0).cast("long")
    for d, n in zip(spec.dims, shape, strict=True):
        number = number * (-(-n // chunk)) + F.floor(F.col(f"__c_{d}") / chunk)
    dealt = coded.withColumn("__chunk", number).repartition("__chunk").sortWithinPartitions("__chunk")

    def one(t: pa.Table) -> Iterator[pa.RecordBatch]:
        codes = [np.asarray(t.column(f"__c_{d}")) for d in spec.dims]
        base = [int(c[0]) // chunk * chunk for c in codes]
        local = [min(chunk, n - b) for n, b in zip(shape, base, strict=True)]
        offset = np.ravel_multi_index([c - b for c, b in zip(codes, base, strict=True)], local) if k else np.zeros(t.num_rows, np.int64)
        states = _array_states(t, spec)
        if t.num_rows >= dense_share * math.prod(local):
            for gid, at, out in _cube_of_cells(offset, local, states):
                yield _emit(gid, at, local, base, out, arrow, spec)
            return
        for gid in range(1 << k):
            own = [1 if gid >> (k - 1 - i) & 1 else local[i] for i in range(k)]
            cell = np.zeros(len(offset), np.int64)
            for i, c in enumerate(codes):
                cell = cell * own[i] + (0 if own[i] == 1 and gid >> (k - 1 - i) & 1 else c - base[i])
            order = np.argsort(cell, kind="stable")
            starts = np.flatnonzero(np.append(True, cell[order][1:] != cell[order][:-1]))
            out = [_reduce((h, v[order], np.ones(len(v), bool) if ok is None else ok[order]), starts) for h, v, ok in states]
            yield _emit(gid, cell[order][starts], local, base, out, arrow, spec)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for b in batches:
            if not b.num_rows:
                continue
            held.append(b)
            t = pa.Table.from_batches(held)
            ids = np.asarray(t.column("__chunk"))
            ends = np.flatnonzero(ids[1:] != ids[:-1]) + 1
            begin = 0
            for e in ends.tolist():
                yield from one(t.slice(begin, e - begin))
                begin = e
            held = t.slice(begin).combine_chunks().to_batches()
        if held and sum(b.num_rows for b in held):
            yield from one(pa.Table.from_batches(held))

    parts = dealt.mapInArrow(run, schema)
    merged = parts.groupBy(*[f"__c_{d}" for d in spec.dims], "gid").agg(*[c for a in spec.aggs for c in a.merge()])
    return spec.finished(decode_dims(merged, spec.dims, words))

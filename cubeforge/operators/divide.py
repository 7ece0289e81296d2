"""``divide_cube``: one large shuffle per dimension instead of one per grouping.

A phase deals the rows out by one dimension and merges them to the finest grouping, which is stored as it lies, in one partition
for each of the dimension's values. From that come the phase's groupings, which all contain the dimension, so no rows meet again; they go
straight to whoever reads the cube, each computed once. What remains has ALL for that dimension and is computed from the stored
finest grouping with the dimension dropped. As soon as that fits in one task, one task does the rest.
Values of the dimension that are too frequent for a task go the same way on the other dimensions, with this one pinned.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field
from functools import cached_property, reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubeforge.operators.chain import kernel_serves, layout, pieces
from cubeforge.operators.kernel import Fold
from cubeforge.plans.sizes import budget_rows as rows_within
from cubeforge.plans.sizes import expected_cube_rows
from cubeforge.plans.spec import CubeSpec
from cubeforge.plans.stats import Stats, choose_order, heavy_values, profile
from cubeforge.sources.store import discard, held, kept, kept_together

TASK_BYTES = 512 << 20  # memory of a task's piece: 8 bytes a value, four copies alive at once
OUTPUT_FACTOR = 64  # rows that one task may put out, over the rows that it may hold
MAX_PARTS = 100_000


@dataclass
class Phase:
    dims: tuple[str, ...]
    pinned: tuple[str, ...]
    scheme: str
    parts: int
    gids: tuple[int, ...]
    rows_in: int | None = None
    heavy: int = 0


@dataclass
class Trace:
    """What was planned, and the rows that were read, dealt out (written and read by a shuffle) and stored.

    A stored finest grouping is written once and read twice: for the phase's groupings and for the next phase.
    """

    phases: list[Phase] = field(default_factory=list)
    moves: list[tuple[str, int]] = field(default_factory=list)

    def moved(self, *kinds: str) -> int:
        return sum(n for kind, n in self.moves if kind in kinds)

    @property
    def rows_read(self) -> int:
        return self.moved("read", "deal", "reread")

    @property
    def rows_written(self) -> int:
        return self.moved("deal", "write")

    @property
    def shuffles(self) -> int:
        return sum(p.parts > 1 for p in self.phases)

    @property
    def pieces(self) -> dict[int, int]:
        """Pieces held in memory at a time, by free dimensions; a phase has at most as many as partitions or values."""
        out: dict[int, int] = {}
        for p in self.phases:
            free = len(p.dims) - len(p.pinned)
            out[free] = out.get(free, 0) + p.parts
        return out

    def passes(self, rows: int) -> float:
        """Relation-equivalents that were read and written, rows of one width; the output is not counted."""
        return (self.rows_read + self.rows_written) / max(1, rows)


@dataclass
class CubeResult:
    """The cube's rows; the finest grouping and the rest also as fragments."""

    whole: DataFrame
    trace: Trace

    def all(self) -> DataFrame:
        return self.whole

    @cached_property
    def finest(self) -> DataFrame:
        return self.whole.where("gid = 0")

    @cached_property
    def rest(self) -> DataFrame:
        return self.whole.where("gid <> 0")


def bound_parts(rows: int, card: int, budget: int, buffers: int = MAX_PARTS, slack: float = 2.0) -> int:
    """Partitions that pieces need, but no more than the dimension has values or than a map task has buffers."""
    return max(1, min(card, buffers, math.ceil(rows / max(1, budget) * slack)))


def partition(states: DataFrame, keys, scheme: str, n: int) -> DataFrame:
    cols = [F.col(c) for c in keys]
    if scheme in ("value", "hash"):
        return states.repartition(n, *cols)
    if scheme == "range":
        return states.repartitionByRange(n, *cols)
    raise ValueError(f"unknown scheme {scheme}")


def task_rows(spec: CubeSpec, task_bytes: int = TASK_BYTES) -> int:
    """Rows that a task holds, whatever budget a caller names."""
    return rows_within(task_bytes, spec.k + len(spec.states()), 8, 4)


def fits_a_task(spec: CubeSpec, stats: Stats, task_bytes: int = TASK_BYTES) -> bool:
    """Does what merging by all dimensions leaves fit in one task, and what that makes?"""
    cards = [stats.cards[d] for d in spec.dims]
    held_rows = task_rows(spec, task_bytes)
    left = min(stats.rows, math.ceil(1.1 * math.prod(cards)))
    return left <= held_rows and expected_cube_rows(cards, left) <= OUTPUT_FACTOR * held_rows


def divide_cube(
    df: DataFrame,
    spec: CubeSpec,
    budget_rows: int | None = None,
    order="card_desc",
    scheme: str = "value",
    n_parts: int | None = None,
    unfold: int | str = 1,
    kernel: str = "auto",
    share: bool = True,
    gids=None,
    max_output_rows: float | None = None,
    stats: Stats | None = None,
    skew: bool = True,
    task_bytes: int = TASK_BYTES,
    how: str = "lex",
    fold: Fold | None = None,
    digest=None,
) -> CubeResult:
    """The cube of ``df``. budget_rows: what fits in a task, at most and by default what ``task_bytes`` hold. gids: which groupings to put out, all by default.

    scheme "value": a piece per value of the dimension; "hash", "range": a piece per partition. unfold: dimensions dealt out in one
    shuffle, or "all_phases": one shuffle for all phases together. max_output_rows: refuse if the size model expects more. how: the sequence of sorts.
    fold: put out only its sums by gid, one frame of them a fragment; digest makes the same of a fragment's rows. Phases then run at once, one after the other,
    and leave no rows stored.
    """
    base = spec.project(df)
    wanted = set(range(1 << spec.k) if gids is None else gids)
    stats = stats or profile(base, spec.dims)
    if max_output_rows is not None and (most := expected_cube_rows([stats.cards[d] for d in spec.dims], stats.rows)) > max_output_rows:
        raise ValueError(f"about {most:.3g} rows expected, {max_output_rows:.3g} allowed; name gids or raise the limit")
    states = spec.as_states(base)
    names = choose_order(stats, spec.dims, order)
    held_rows = task_rows(spec, task_bytes)
    budget = min(budget_rows or held_rows, held_rows)
    run = _Run(spec, layout(spec, states), stats, budget, scheme, n_parts, {"kernel": kernel, "share": share, "how": how}, skew, held_rows=held_rows)
    if fold and kernel != "native" and kernel_serves(spec, states):
        run.fold, run.digest = fold, digest
    if run.fits(spec.dims, stats.rows):
        run.trace.phases.append(Phase(spec.dims, (), "none", 1, tuple(sorted(wanted)), stats.rows))
        run.trace.moves.append(("read", stats.rows))
        rows = [run.together(states, spec.dims, (), sorted(wanted))]
    elif unfold == "all_phases":
        rows = run.all_phases(states, names, wanted)
    else:
        rows = run.divide(states, list(names), [], wanted, stats.rows, int(unfold))
    if run.fold:
        return CubeResult(reduce(lambda a, b: a.unionByName(b), [run.sums(r) for r in rows]), run.trace)
    return CubeResult(spec.finished(reduce(lambda a, b: a.unionByName(b), rows)), run.trace)


@dataclass
class _Run:
    spec: CubeSpec
    schema: object
    stats: Stats
    budget: int
    scheme: str
    n_parts: int | None
    options: dict
    skew: bool
    held_rows: int = 0
    fold: Fold | None = None
    digest: object = None
    trace: Trace = field(default_factory=Trace)

    def sums(self, rows: DataFrame) -> DataFrame:
        """A fragment's sums by gid: the array kernel has made them, or else they are made of its rows."""
        return rows if "fingerprint" in rows.columns else self.digest(self.spec.finished(rows))

    def at_once(self, rows: list[DataFrame]) -> list[DataFrame]:
        """Folded: compute the fragments' sums now, a few rows, so that nothing stored is needed any more."""
        if not self.fold or not rows:
            return rows
        whole = reduce(lambda a, b: a.unionByName(b), [self.sums(r) for r in rows])
        return [whole.sparkSession.createDataFrame(whole.collect(), whole.schema)]

    def crowd(self, keys, rows: int) -> int:
        """Rows of one value from which it divides again: over the budget, and far over other values' or more than a task holds.

        The dimensions' codes take less than half of the eight bytes and nothing is put out where sums are folded.
        """
        mean = rows // math.prod(self.stats.cards[d] for d in keys)
        return max(self.budget, min(self.held_rows * (2 if self.fold else 1), 4 * mean))

    def fits(self, dims, rows: int) -> bool:
        """Do the rows fit in one task, and what they make too? Rows of equal dimensions are merged before they meet there."""
        cards = [self.stats.cards[d] for d in dims]
        return not dims or (rows <= self.budget and expected_cube_rows(cards, rows) <= OUTPUT_FACTOR * self.budget)

    def bound(self, dims, rows: int) -> int:
        """At most so many rows are left over these dimensions; cardinalities are estimates within a few hundredths."""
        return min(rows, math.ceil(1.1 * math.prod(self.stats.cards[d] for d in dims)))

    def together(self, states: DataFrame, dims, pinned, gids) -> DataFrame:
        """Small inputs: one task. Groups are merged map-side first."""
        spec, schema = self.spec, self.schema
        if spec.k == 0:
            return spec.merged(states.withColumn("gid", F.lit(0).cast("long")), ["gid"]).select(*schema.names)
        if self.options["kernel"] == "native":
            return pieces(states, spec, schema, dims, pinned, gids, kernel="native")
        return pieces(spec.merged(states, list(dims)).coalesce(1), spec, schema, dims, pinned, gids, **self.options, **({"fold": self.fold} if self.fold else {}))

    def containing(self, wanted, least, most) -> list[int]:
        return sorted(g for g in wanted if set(least) <= set(self.spec.present(g)) <= set(most))

    def divide(self, states: DataFrame, names: list[str], pinned: list[str], wanted, rows: int, unfold: int) -> list[DataFrame]:
        """Fragments of states with gid: the wanted groupings over pinned + names that contain ``pinned``."""
        spec, out = self.spec, []
        while names:
            dims = [*pinned, *names]
            gids = self.containing(wanted, pinned, dims)
            if not gids:
                return out
            if self.fits(names, min(rows, self.bound(dims, rows))):
                self.trace.phases.append(Phase(tuple(dims), tuple(pinned), "tail", 1, tuple(gids), rows))
                self.trace.moves.append(("read", rows))
                return [*out, self.together(states, dims, tuple(pinned), gids)]
            level = names[: max(1, min(unfold, len(names)))]
            later = names[len(level) :]
            finest = None
            for inner in _subsets(level):  # the largest first: the others are computed from its finest grouping
                keep = [*inner, *later]
                own = self.containing(wanted, [*pinned, *inner], [*pinned, *keep])
                if finest is None:
                    more = len(gids) > len(own)  # groupings are left for which the finest one is needed
                    found, finest, rows = self.phase(states, names, pinned, inner, own, rows, more)
                    if not more:
                        return out + found
                else:
                    source = finest.drop(*[d for d in level if d not in inner])
                    found, _, _ = self.phase(source, keep, pinned, inner, own, self.bound([*pinned, *keep], rows), False)
                out += found
            if self.fold and hasattr(states, "_cubeforge_stored"):
                discard(states._cubeforge_stored)
                states.sparkSession._jvm.System.gc()  # so that the finished shuffles' files go too
            names, states = later, finest.drop(*level)
            if self.fold and hasattr(finest, "_cubeforge_path"):
                states._cubeforge_stored = finest
            rows = self.bound([*pinned, *names], rows) if names else rows
        last = spec.gid(pinned)  # no dimension left to divide on: one plain aggregate
        if last in wanted:
            done = spec.merged(states.withColumn("gid", F.lit(last).cast("long")), [*pinned, "gid"])
            out.append(spec.with_gid(done, last, self.types))
        return out

    @cached_property
    def types(self) -> dict[str, str]:
        return {f.name: f.dataType.simpleString() for f in self.schema.fields}

    def phase(
        self,
        states: DataFrame,
        names: list[str],
        pinned: list[str],
        inner: list[str],
        gids: list[int],
        rows: int,
        store: bool,
    ) -> tuple[list[DataFrame], DataFrame | None, int]:
        """Groupings ``gids`` over pinned + names, all of which contain pinned + inner, by one shuffle on pinned + inner.

        store: also the finest grouping, merged and stored, and its rows.
        """
        spec, trace, keys, dims = self.spec, self.trace, [*pinned, *inner], [*pinned, *names]
        n = self.n_parts or bound_parts(rows, math.prod(self.stats.cards[d] for d in keys), self.budget)
        phase = Phase(tuple(dims), tuple(keys), self.scheme, n, tuple(gids), rows)
        trace.phases.append(phase)
        trace.moves += [("read", rows), ("deal", rows)]
        if len(names) == len(inner):  # nothing else to group by: one row per value, merged map-side
            whole = spec.merged(states, keys)
            whole, rows = self.stored(whole, keys) if store else (whole, rows)
            return self.at_once([spec.with_gid(whole, g, self.types) for g in gids]), whole, rows
        out, hot = [], None
        crowd = self.crowd(keys, rows)
        if self.skew and rows > crowd and (heavy := heavy_values(states, keys, crowd)) is not None:
            heavy = kept(heavy, "heavy")  # at most rows / budget values
            phase.heavy = heavy.count()
            on = reduce(lambda a, b: a & b, [F.col(d).eqNullSafe(F.col(f"__{d}")) for d in keys])
            marked = F.broadcast(heavy.select(*[F.col(d).alias(f"__{d}") for d in keys]))
            hot, n_hot = self.stored(spec.merged(states.join(marked, on, "left_semi"), dims), keys)
            states = states.join(marked, on, "left_anti")
            out += self.divide(hot, [d for d in names if d not in inner], keys, set(gids), n_hot, 1)
        dealt = partition(states, keys, self.scheme, n)
        finest = None
        if store:
            dealt, rows = self.stored(spec.merged(dealt, dims), keys)
            finest, rows = (dealt.unionByName(hot), rows + n_hot) if hot is not None else (dealt, rows)
        if gids:
            native = self.options["kernel"] == "native"
            target = 1 if self.scheme == "value" and rows // max(1, self.stats.cards[keys[-1]]) > 1000 else min(self.budget, 1 << 16)
            extra = {} if native else {
                "cut": tuple(keys),
                "target": target if self.scheme == "value" else self.budget,
                "share": self.options["share"],
                "how": self.options["how"],
            }
            if self.fold:
                extra |= {"fold": self.fold, "target": 1 << 16}
            source = dealt if native or (self.fold and store) else dealt.sortWithinPartitions(*keys)
            out += self.at_once([pieces(source, spec, self.schema, dims, tuple(keys), gids, kernel=self.options["kernel"], **extra)])
        return out, finest, rows

    def stored(self, states: DataFrame, keys) -> tuple[DataFrame, int]:
        states, rows = kept_together(states, keys) if self.fold else held(states)
        self.trace.moves += [("write", rows), ("reread", rows)]
        return states, rows

    def all_phases(self, states: DataFrame, names, wanted) -> list[DataFrame]:
        """Every row once per phase, tagged, in a single shuffle; no driver round trip, no profit from a smaller finest grouping.

        A phase whose dimension has fewer values than there are partitions would crowd a few tasks, and so would a value of more rows
        than a task holds. Their groupings are aggregated on all their dimensions at once, merged map-side.
        """
        spec, k = self.spec, self.spec.k
        at = {d: i for i, d in enumerate(names)}
        n = self.n_parts or bound_parts(self.stats.rows * k, MAX_PARTS, self.budget)
        own = [sorted(g for g in wanted if min((at[d] for d in spec.present(g)), default=k) == j) for j in range(k + 1)]
        dealt = [j for j in range(k) if own[j] and self.stats.cards[names[j]] >= 2 * n]
        plain = [g for j in range(k + 1) if j not in dealt for g in own[j]]
        crowded = {}
        if self.skew:
            for j in dealt:
                if (heavy := heavy_values(states, [names[j]], self.budget)) is not None:
                    crowded[j] = kept(heavy.select(F.col(names[j]).alias("__value"), F.lit(True).alias("__hot")), "heavy")
        self.trace.phases.append(Phase(tuple(names), (), "all_phases", n, tuple(sorted(wanted)), self.stats.rows, len(crowded)))
        self.trace.moves += [("read", self.stats.rows), ("deal", self.stats.rows * len(dealt))]
        out = [self._aggregated(states, plain)] if plain else []
        for j, heavy in crowded.items():
            rows = states.join(F.broadcast(heavy), F.col(names[j]).eqNullSafe(F.col("__value")), "left_semi")
            out.append(self._aggregated(rows, own[j]))
        if not dealt:
            return out
        hot = states
        for j, heavy in crowded.items():
            marks = F.broadcast(heavy.select(F.col("__value").alias(f"__value{j}"), F.col("__hot").alias(f"__hot{j}")))
            hot = hot.join(marks, F.col(names[j]).eqNullSafe(F.col(f"__value{j}")), "left")
        phase = F.col("__phase")
        takes_part = [F.when(F.col(f"__hot{j}").isNull(), F.lit(j)) if j in crowded else F.lit(j) for j in dealt]
        tagged = hot.select("*", F.explode(F.array_compact(F.array(*takes_part))).alias("__phase"))
        blank = [F.when(phase <= at[d], F.col(d)).alias(d) for d in spec.dims]
        state_names = [s for s, _ in spec.states()]
        slot = F.xxhash64(phase, *[F.when(phase == j, F.col(names[j])) for j in dealt])
        rows = tagged.select(*blank, phase, slot.alias("__slot"), *state_names).repartition(n, "__phase", "__slot")
        by_phase = [F.when(phase == j, F.array(*[F.lit(g).cast("long") for g in own[j]])) for j in dealt]
        copies = rows.select("*", F.explode(F.coalesce(*by_phase)).alias("gid"))
        flat = copies.select(*self._masked(), F.col("gid"), phase, "__slot", *state_names)
        return [*out, spec.merged(flat, ["__phase", "__slot", *spec.dims, "gid"]).select(*self.schema.names)]

    def _masked(self) -> list:
        gid, k = F.col("gid"), self.spec.k
        return [F.when(gid.bitwiseAND(F.lit(1 << (k - 1 - i))) == 0, F.col(d)).alias(d) for i, d in enumerate(self.spec.dims)]

    def _aggregated(self, states: DataFrame, gids: list[int]) -> DataFrame:
        """Groupings by one aggregate over all dimensions, merged map-side."""
        copies = states.select("*", F.explode(F.array(*[F.lit(g).cast("long") for g in gids])).alias("gid"))
        flat = copies.select(*self._masked(), F.col("gid"), *[s for s, _ in self.spec.states()])
        return self.spec.merged(flat, [*self.spec.dims, "gid"]).select(*self.schema.names)


def _subsets(level: list[str]) -> list[list[str]]:
    """Non-empty subsets, the whole set first."""
    n = len(level)
    masks = sorted(range(1, 1 << n), key=lambda m: -m.bit_count())
    return [[d for i, d in enumerate(level) if m >> i & 1] for m in masks]

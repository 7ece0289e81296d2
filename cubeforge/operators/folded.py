"""Sums by grouping of a divided cube whose rows nobody reads: the phases of ``divide_cube`` on rows of a few words.

Dimensions and the aggregate's state become bit fields of one or more 64-bit words, which is what a phase deals out. In a task a piece's groupings are
visited coarse to fine, each refining the runs of the one before by one dimension. A row that is alone in a group is alone in all finer groups:
it leaves there, and what it adds to all of them follows from its own fields. Rows that the remaining dimensions leave equal are merged on the way down.
"""

from __future__ import annotations

import gc
import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubeforge.operators.kernel import FINGER, FOLD_NAMES, _remainders, _sorted
from cubeforge.plans.spec import CubeSpec
from cubeforge.plans.stats import Stats, choose_order
from cubeforge.sources.store import discard, kept

WORD = 63
WORDS = 4  # words of a row, at most
TEXTS = 100  # values of a text dimension, at most: they are looked up one after the other
BUCKETS = 4096
CHUNK = 1 << 18  # rows of a block
PART = 1 << 17  # rows that a partition should have
MERGED = 1 << 20  # rows that a partition should have to merge
PIECE = 1 << 15  # and those of its values that are added up together
ROW_BYTES = 160  # of a row in a task: words, codes, state, sort key and what a level copies of them
SMALL_GROUPS = {"parquet.block.size": 16 << 20, "parquet.block.size.row.check.min": 2}  # a reader holds a row group of blocks
KINDS = ("int", "date", "bool", "text")


@dataclass(frozen=True)
class Field:
    """Where a column's code lies: the value less ``base``, or a text's place in ``words``; with ``null`` these begin at 1 and 0 is NULL."""

    name: str
    kind: str
    base: int
    card: int
    null: int = 1
    words: tuple[str, ...] = ()
    word: int = 0
    shift: int = 0

    @property
    def bits(self) -> int:
        return max(1, (self.card - 1).bit_length())

    def read(self, words: list[np.ndarray]) -> np.ndarray:
        return words[self.word] >> self.shift & ((1 << self.bits) - 1)

    def values(self) -> np.ndarray | None:
        """By code, what of a text goes into a fingerprint."""
        return np.array([0, *[ord(x[0]) if x else 0 for x in self.words]], np.int64) if self.kind == "text" else None


def placed(fields: list[Field]) -> list[Field] | None:
    """Each field in the first word with room; None if they need too many words."""
    used, out = [], []
    for f in fields:
        if f.bits > WORD - 1:
            return None
        at = next((i for i, u in enumerate(used) if u + f.bits <= WORD), len(used))
        if at == len(used):
            used.append(0)
        out.append(replace(f, word=at, shift=used[at]))
        used[at] += f.bits
    return out if len(used) <= WORDS else None


def _as_long(name: str, kind: str):
    return F.unix_date(name).cast("long") if kind == "date" else F.col(name).cast("long")


def _code(f: Field):
    if f.kind == "text":
        column = F.coalesce(F.create_map(*[x for i, w in enumerate(f.words) for x in (F.lit(w), F.lit(i + 1))])[F.col(f.name)], F.lit(0)) if f.words else F.lit(0)
        return column.cast("long")
    return F.coalesce(_as_long(f.name, f.kind) - F.lit(f.base) + f.null, F.lit(0).cast("long"))


def packed(columns: list[np.ndarray], fields: list[Field]) -> list[np.ndarray]:
    """Words of columns of codes."""
    words = [None] * (max(f.word for f in fields) + 1)
    for x, f in zip(columns, fields, strict=True):
        x = x << f.shift
        words[f.word] = x if words[f.word] is None else np.bitwise_or(words[f.word], x, out=words[f.word])
    return words


def hashed(codes: list[np.ndarray]) -> np.ndarray:
    out = np.zeros(len(codes[0]), np.uint64)
    for x in codes:
        out = (out ^ x.astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        out ^= out >> np.uint64(29)
    return out


BLOCK = "slot int, n long, words binary"  # rows of a partition: all first words, then all second ones


def _block(slot: int, words: list[np.ndarray]) -> tuple[int, int, bytes]:
    return slot, len(words[0]), np.concatenate(words).tobytes()


def _blocks(rows: list[tuple[int, int, bytes]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), (pa.int32(), pa.int64(), pa.binary()), strict=True)], names=["slot", "n", "words"])


def _words(batches, at_most: int = 1 << 62) -> Iterator[list[np.ndarray]]:
    """Words of blocks, of about ``at_most`` rows at a time."""
    held, rows = [], 0
    for b in batches:
        for n, x in zip(b.column("n").to_pylist(), b.column("words"), strict=True):
            flat = np.frombuffer(x.as_buffer(), np.int64)
            held.append(flat.reshape(-1, n))
            rows += n
            if rows >= at_most:
                yield list(np.concatenate(held, axis=1))
                held, rows = [], 0
    if held:
        yield list(np.concatenate(held, axis=1))


def storer(fields: list[Field]) -> Callable:
    """For mapInArrow: codes, a column a field, to blocks."""

    def run(batches):
        held, rows = [], 0
        for b in batches:
            held.append(packed([b.column(i).to_numpy(zero_copy_only=False) for i in range(len(fields))], fields))
            rows += b.num_rows
            if rows >= CHUNK:
                yield _blocks([_block(0, [np.concatenate(x) for x in zip(*held, strict=True)])])
                held, rows = [], 0
        if rows:
            yield _blocks([_block(0, [np.concatenate(x) for x in zip(*held, strict=True)])])

    return run


def dealer(old: list[Field], new: list[Field], keys: int, slots: int, hot: np.ndarray | None, only_hot: bool = False, merge: str = "") -> Callable:
    """For mapInArrow: blocks of the ``old`` fields to blocks of the ``new`` ones, by the first ``keys`` of them; with or without the hot keys' rows.

    merge: how equal rows of a block are combined, if they are.
    """
    was = {f.name: f for f in old}

    def run(batches):
        for words in _words(batches, CHUNK):
            columns = [was[f.name].read(words) + (was[f.name].base - f.base) * (f.kind != "text") for f in new]
            for x, f in zip(columns, new, strict=True):
                if f.null and f.base != was[f.name].base:
                    x[was[f.name].read(words) == 0] = 0
            if merge:
                columns = combined(columns, new, merge)
            at = hashed(columns[:keys]) if keys else np.zeros(len(columns[0]), np.uint64)
            if hot is not None:
                pick = np.flatnonzero(np.isin(at, hot) == only_hot)
                columns, at = [x[pick] for x in columns], at[pick]
            if not len(at):
                continue
            made = packed(columns, new)
            if slots == 1:
                yield _blocks([_block(0, made)])
                continue
            slot = (at >> np.uint64(20)) % np.uint64(slots)
            place = np.argsort(slot.astype(np.uint16), kind="stable") if slots < 1 << 16 else np.argsort(slot, kind="stable")
            made, slot = [x[place] for x in made], slot[place]
            ends = np.append(np.flatnonzero(slot[1:] != slot[:-1]) + 1, len(slot))
            begin = 0
            rows = []
            for end in ends:
                rows.append(_block(int(slot[begin]), [x[begin:end] for x in made]))
                begin = int(end)
            yield _blocks(rows)

    return run


def counter(fields: list[Field], groups: list[int], exact: bool) -> Callable:
    """For mapInArrow: rows by hash of the first so many fields, or of the one field -i: of all hashes, or of their buckets."""

    def run(batches):
        for words in _words(batches, CHUNK):
            for g in groups:
                at = hashed([f.read(words) for f in (fields[:g] if g > 0 else [fields[-g]])]).astype(np.int64)
                found, n = np.unique(at, return_counts=True) if exact else (np.arange(BUCKETS), np.bincount((at >> 20) % BUCKETS, minlength=BUCKETS))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(found), g, np.int64)), pa.array(found, pa.int64()), pa.array(n, pa.int64())], names=["of", "at", "n"])

    return run


@dataclass(frozen=True)
class Numbers:
    """What a task needs to read words and to add up: dimensions in their order, the first ``pinned`` in all groupings."""

    fields: tuple[Field, ...]
    pinned: int
    state: Field
    how: str
    weights: tuple[int, ...]
    gids: tuple[int, ...]  # by mask, bit i for dimension i; masks without a pinned one: -1


_known = [np.arange(0)]


def _upto(n: int) -> np.ndarray:
    """0 to n - 1; a task asks for it hundreds of times."""
    if n > len(_known[0]):
        _known[0] = np.arange(n)
    return _known[0][:n]


class _Sums:
    """Of each grouping, by mask: groups, the total of their states, the least, the greatest, the fingerprint."""

    def __init__(self, k: int, kind):
        info = np.iinfo(np.int64)
        self.n, self.finger = np.zeros(1 << k, np.int64), np.zeros(1 << k, np.int64)
        self.total, self.some = np.zeros(1 << k, kind), np.zeros(1 << k, bool)
        self.least, self.greatest = np.full(1 << k, info.max, kind), np.full(1 << k, info.min, kind)

    def add(self, at, n: int, v: np.ndarray, ok: np.ndarray | None) -> None:
        self.n[at] += n
        if ok is not None:
            v = v[ok]
        if len(v):
            self.total[at] += v.sum()
            self.least[at] = np.minimum(self.least[at], v.min())
            self.greatest[at] = np.maximum(self.greatest[at], v.max())
            self.some[at] = True

    def rows(self, gids) -> Iterator[tuple]:
        for mask, gid in enumerate(gids):
            if self.n[mask]:
                found = (self.total[mask], self.least[mask], self.greatest[mask]) if self.some[mask] else (None, None, None)
                yield gid, int(self.n[mask]), *[None if x is None else int(x) for x in found], int(self.finger[mask])


_NEUTRAL = {"sum": 0, "min": np.iinfo(np.int64).max, "max": np.iinfo(np.int64).min}
_MERGE = {"sum": np.add, "min": np.minimum, "max": np.maximum}


class Fall:
    """The sums of one piece."""

    def __init__(self, numbers: Numbers, words: list[np.ndarray]):
        self.k, self.how = len(numbers.fields), numbers.how
        self.cards = [f.card for f in numbers.fields]
        state = numbers.state.read(words)
        ok = None if not numbers.state.null or state.all() else state > 0
        v = state + (numbers.state.base - numbers.state.null)
        if ok is not None:
            v[~ok] = _NEUTRAL[self.how]
        shown = v if ok is None else v[ok]
        if len(shown) and float(max(-int(shown.min()), int(shown.max()))) * len(shown) >= 2.0**62:
            v = v.astype(object)  # sums that 64 bits do not hold are found when they are put out
        reach = [self.reach(f, w) for f, w in zip(numbers.fields, numbers.weights, strict=True)]
        self.low, self.high = [low for low, _ in reach], [high for _, high in reach]
        self.linear = -FINGER < sum(self.low) and sum(self.high) < FINGER
        self.wraps = not self.linear and not any(self.low)  # remainders of what is not negative add up
        self.sums, codes, values = _Sums(self.k, v.dtype), [], []
        for i, (f, w) in enumerate(zip(numbers.fields, numbers.weights, strict=True)):
            code, of = f.read(words), f.values()
            x = w * (of[code] if of is not None else np.where(code > 0, code + (f.base - 1), 0) if f.null else code + f.base)
            values.append((x % FINGER).astype(np.uint32) if self.wraps else x.astype(np.int32) if self.linear else x)
            if f.card > 4 * len(v):
                found, code = np.unique(code, return_inverse=True)
                self.cards[i] = len(found)
            codes.append(code.astype(np.int32))
            del x, code
        place, begin = self.order(codes, self.cards, len(v))
        if len(begin) < len(v):
            v, ok = self.merged(v, ok, place, begin)
            place = place[begin]
        else:
            v, ok = v[place], None if ok is None else ok[place]
        del begin, state, shown
        for i in range(self.k):
            codes[i], values[i] = codes[i][place], values[i][place]
        self.codes, self.values = codes, values
        del place
        p = numbers.pinned
        mix = np.zeros(len(v), self.values[0].dtype)
        for x in self.values[:p]:
            mix = self.plus(mix, x)
        new = np.zeros(len(v), bool)
        new[:1] = True
        for x in self.codes[:p]:
            new[1:] |= x[1:] != x[:-1]
        job = [np.flatnonzero(new), np.arange(len(v), dtype=np.int32), mix, v, ok]
        del new, mix, v, ok
        self.node((1 << p) - 1, p, job)

    @staticmethod
    def reach(f: Field, weight: int) -> tuple[int, int]:
        """The least and greatest that a dimension adds to a fingerprint, and 0."""
        of = f.values()
        ends = [0, *([int(of.min()), int(of.max())] if of is not None else [f.base, f.base + max(0, f.card - 1 - f.null)])]
        return weight * min(ends), weight * max(ends)

    def plus(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        out = a + b
        return np.minimum(out, out - np.uint32(FINGER)) if self.wraps else out

    def finger(self, mix: np.ndarray) -> int:
        if self.linear or self.wraps:
            return int(mix.sum(dtype=np.int64))
        return _remainders(mix, sum(self.low), sum(self.high))

    @staticmethod
    def order(columns: list[np.ndarray], cards: list[int], n: int) -> tuple[np.ndarray, np.ndarray]:
        """Places of the rows sorted by columns of codes, and where each run of equal ones begins."""
        bits, free = max(1, n.bit_length()), math.prod(cards)
        if free < 1 << (WORD - 1 - bits):
            key = columns[0].astype(np.int64)
            for x, card in zip(columns[1:], cards[1:], strict=True):
                key *= card
                key += x
            key <<= bits
            key |= _upto(n)
            key.sort()
            place = key & ((1 << bits) - 1)
            new = key[1:] - place[1:] != key[:-1] - place[:-1]
        else:
            place, new = _sorted(columns, cards, np.arange(n)), np.zeros(max(0, n - 1), bool)
            for x in columns:
                x = x[place]
                new |= x[1:] != x[:-1]
        return place, np.concatenate([np.zeros(min(n, 1), np.int64), np.flatnonzero(new) + 1])

    def merged(self, v: np.ndarray, ok: np.ndarray | None, place: np.ndarray, begin: np.ndarray) -> tuple[np.ndarray, np.ndarray | None]:
        return _MERGE[self.how].reduceat(v[place], begin), None if ok is None else np.logical_or.reduceat(ok[place], begin)

    def node(self, mask: int, at: int, job: list) -> None:
        """The grouping ``mask`` and all finer ones by dimensions from ``at`` on.

        job: where groups begin, rows by group, their mixed values and states. It is emptied, so that no level holds what only the next one needs.
        """
        begin, rows, mix, v, ok = job
        job.clear()
        n = len(v)
        if len(begin) == n:
            self.put(mask, n, mix, v, ok)
            self.alone(mask, at, rows, mix, v, ok)
            return
        self.put(mask, len(begin), mix[begin], _MERGE[self.how].reduceat(v, begin), None if ok is None else np.logical_or.reduceat(ok, begin))
        if at == self.k:
            return
        sizes = np.diff(begin, append=n)
        single = sizes == 1
        if single.any():
            lone = begin[single]
            self.alone(mask, at, rows[lone], mix[lone], v[lone], None if ok is None else ok[lone])
            pick = np.flatnonzero(np.repeat(~single, sizes))
            sizes = sizes[~single]
            rows, mix, v, ok = rows[pick], mix[pick], v[pick], None if ok is None else ok[pick]
        groups = len(sizes)
        run = np.repeat(np.arange(groups, dtype=np.int32), sizes)
        begin = sizes = single = lone = pick = None
        for j in range(at, self.k):
            n = len(v)
            if groups * math.prod(self.cards[j:]) <= n // 2:  # few cells are left over these dimensions
                place, begin = self.order([run, *[x[rows] for x in self.codes[j:]]], [groups, *self.cards[j:]], n)
                v, ok = self.merged(v, ok, place, begin)
                place = place[begin]
                run, mix, rows = run[place], mix[place], rows[place]
                n = len(v)
            place, begin = self.order([run, self.codes[j][rows]], [groups, self.cards[j]], n)
            if j + 1 == self.k:  # nothing finer: only the groups count
                first = place[begin]
                self.put(mask | 1 << j, len(begin), self.plus(mix[first], self.values[j][rows[first]]), *self.merged(v, ok, place, begin))
            else:
                there = rows[place]
                job = [begin, there, self.plus(mix[place], self.values[j][there]), v[place], None if ok is None else ok[place]]
                place = begin = there = None
                self.node(mask | 1 << j, j + 1, job)

    def put(self, mask: int, n: int, mix: np.ndarray, v: np.ndarray, ok: np.ndarray | None) -> None:
        self.sums.add(mask, n, v, ok)
        self.sums.finger[mask] += self.finger(mix)

    def alone(self, mask: int, at: int, rows: np.ndarray, mix, v, ok) -> None:
        """Rows that are groups of their own in ``mask`` are so in all finer groupings, by dimensions from ``at`` on."""
        if at == self.k:
            return
        finer = slice(mask + (1 << at), None, 1 << at)
        self.sums.add(finer, len(v), v, ok)
        if self.linear:
            found = np.array([int(mix.sum(dtype=np.int64))])
            for x in self.values[at:]:
                found = np.concatenate([found, found + int(x[rows].sum(dtype=np.int64))])
            self.sums.finger[finer] += found[1:]
            return
        for lo in range(0, len(v), 1 << 14):  # as many as a cache holds
            some = rows[lo : lo + (1 << 14)]
            self.fingers(mask, at, [None if i < at else x[some] for i, x in enumerate(self.values)], mix[lo : lo + (1 << 14)])

    def fingers(self, mask: int, at: int, values, mix) -> None:
        for j in range(at, self.k):
            mine = self.plus(mix, values[j])
            self.sums.finger[mask | 1 << j] += self.finger(mine)
            self.fingers(mask | 1 << j, j + 1, values, mine)


def folder(numbers: Numbers, target: int = 1 << 62) -> Callable:
    """For mapInArrow: the sums of a partition. Pieces are runs of at least ``target`` rows of the pinned dimensions' values."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = next(_words(batches), None)
        if words is None:
            return
        out = []
        for part in _parts(numbers, words, target):
            out += Fall(numbers, part).sums.rows(numbers.gids)
        yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*out, strict=True)], names=list(FOLD_NAMES))

    return run


def combined(columns: list[np.ndarray], fields: list[Field], how: str) -> list[np.ndarray]:
    """Columns of codes, the state's last, with one row for rows of equal dimensions."""
    *codes, state = columns
    place, begin = Fall.order(codes, [f.card for f in fields[:-1]], len(state))
    f = fields[-1]
    v, ok = state[place] + (f.base - f.null), state[place] > 0
    if f.null and not ok.all():
        v[~ok] = _NEUTRAL[how]
        v = np.where(np.logical_or.reduceat(ok, begin), _MERGE[how].reduceat(v, begin), f.base - 1)
    else:
        v = _MERGE[how].reduceat(v, begin)
    return [*[x[place[begin]] for x in codes], v - (f.base - f.null)]


def merger(fields: list[Field], how: str) -> Callable:
    """For mapInArrow: a partition's blocks with one row for rows of equal dimensions."""

    def run(batches):
        for words in _words(batches):
            yield _blocks([_block(0, packed(combined([f.read(words) for f in fields], fields, how), fields))])

    return run


def _parts(numbers: Numbers, words: list[np.ndarray], target: int) -> Iterator[list[np.ndarray]]:
    n = len(words[0])
    if not numbers.pinned or n < 2 * target:
        yield words
        return
    keys = [f.read(words) for f in numbers.fields[: numbers.pinned]]
    place, begin = Fall.order(keys, [f.card for f in numbers.fields[: numbers.pinned]], n)
    ends = np.append(begin[1:], n)
    start = 0
    while start < n:
        end = int(ends[min(np.searchsorted(ends, start + target), len(ends) - 1)])
        yield [w[place[start:end]] for w in words]
        start = end


@dataclass
class Folding:
    spec: CubeSpec
    kinds: dict[str, str]
    weights: dict[str, int]
    how: str
    state: str
    budget: int
    held: int
    skew: bool

    def look(self, states: DataFrame) -> tuple[Stats, list[Field]] | None:
        """Statistics and fields, the state's last, by one job and one more for each text; None if a text has too many values."""
        named = [*[(d, self.kinds[d]) for d in self.spec.dims], (self.state, "int")]
        seen = [F.count(F.lit(1)).alias("n")]
        for i, (d, kind) in enumerate(named):
            seen += [F.count(d).alias(f"n{i}")]
            seen += [f(_as_long(d, kind)).alias(f"{f.__name__}{i}") for f in (F.min, F.max)] if kind != "text" else []
        sketches = [F.hll_sketch_estimate(F.hll_sketch_agg(F.xxhash64(d), 12)).alias(f"c{i}") for i, d in enumerate(self.spec.dims)]
        row = states.agg(*seen, *sketches).first()
        stats = Stats(row["n"], {d: max(1, min(row[f"c{i}"] or 1, row["n"])) for i, d in enumerate(self.spec.dims)})
        if not stats.rows or any(stats.cards[d] > TEXTS for d in self.spec.dims if self.kinds[d] == "text"):
            return None
        fields = []
        for i, (d, kind) in enumerate(named):
            if kind == "text":
                found = sorted(r[0] for r in states.select(d).distinct().where(F.col(d).isNotNull()).collect())
                fields.append(Field(d, kind, 0, len(found) + 1, 1, tuple(found)))
            elif not row[f"n{i}"]:
                fields.append(Field(d, kind, 0, 1))
            else:
                lo, hi, null = row[f"min{i}"], row[f"max{i}"], int(row[f"n{i}"] < row["n"])
                fields.append(Field(d, kind, lo, hi - lo + 1 + null, null))
        return stats, fields

    def numbers(self, dims: list[Field], pinned: int, state: Field) -> Numbers:
        must, k = (1 << pinned) - 1, len(dims)
        gids = [self.spec.gid([dims[i].name for i in range(k) if m >> i & 1]) if m & must == must else -1 for m in range(1 << k)]
        return Numbers(tuple(dims), pinned, state, self.how, tuple(self.weights[f.name] for f in dims), tuple(gids))

    def tasks(self, blocks: DataFrame, dims: list[Field], pinned: int, state: Field) -> DataFrame:
        """Sums of all groupings over ``dims`` that contain the first ``pinned``, as a frame that holds them."""
        found = blocks.mapInArrow(folder(self.numbers(dims, pinned, state), PIECE), ", ".join(f"{n} long" for n in FOLD_NAMES))
        sums = found.groupBy("gid").agg(*[f(c).alias(c) for f, c in ((F.sum, "n_rows"), (F.sum, "total"), (F.min, "least"), (F.max, "greatest"), (F.sum, "fingerprint"))])
        return blocks.sparkSession.createDataFrame(sums.collect(), sums.schema)

    def dealt(self, blocks: DataFrame, old: list[Field], new: list[Field], keys: int, n: int, hot=None, merge: str = "") -> DataFrame:
        made = blocks.mapInArrow(dealer(old, new, keys, n, hot, merge=merge), BLOCK)
        return made.repartition(1) if n == 1 else made.repartitionById(n, F.col("slot"))

    def crowded(self, blocks: DataFrame, fields: list[Field], groups: list[int]) -> dict[int, int]:
        """Rows of the fullest bucket of each: where it has no more than a task holds, no value has."""
        found = blocks.mapInArrow(counter(fields, groups, False), "of long, at long, n long").groupBy("of", "at").agg(F.sum("n").alias("n"))
        return {r["of"]: r["n"] for r in found.groupBy("of").agg(F.max("n").alias("n")).collect()}

    def heavy(self, blocks: DataFrame, fields: list[Field], keys: int) -> np.ndarray | None:
        """Hashes of the values with more rows than a task holds: at most rows / held of them."""
        found = blocks.mapInArrow(counter(fields, [keys], True), "of long, at long, n long").groupBy("at").agg(F.sum("n").alias("n")).where(F.col("n") > self.held)
        return np.array([r["at"] for r in found.collect()], np.int64).astype(np.uint64)

    def divide(self, blocks: DataFrame, fields: list[Field], pinned: list[str], names: list[str], cards: dict[str, int], rows: int) -> list[DataFrame] | None:
        """Frames of sums of the groupings over pinned + names that contain ``pinned``; None if rows have too many words."""
        out, small, spark = [], None, blocks.sparkSession
        of = {f.name: f for f in fields}
        full = {}
        if self.skew and names and rows > self.held:
            found = self.crowded(blocks, [fields[-1], *[of[d] for d in names]], [-1 - i for i in range(len(names))])
            full = {d: found[-1 - i] for i, d in enumerate(names)}
        while True:
            keep = [of[d] for d in [*pinned, *names]]
            left = min(rows, math.ceil(1.1 * math.prod(cards[f.name] for f in keep)))
            if keep and left <= rows // 2:
                state = of[self.state]
                if self.how == "sum" and state.kind == "int":  # once: sums of sums are of the same rows
                    lo, hi = state.base, state.base + state.card - 1 - state.null
                    lo, hi = min(lo, lo * rows), max(hi, hi * rows)
                    state = replace(state, kind="sums", base=lo, card=hi - lo + 1 + state.null)
                new = placed([*keep, state])
                if new is None:
                    return None
                merged = self.dealt(blocks, fields, new, len(keep), self.parts(rows, MERGED), merge=self.how).mapInArrow(merger(new, self.how), BLOCK)
                before, small, fields = small, kept(merged, "merged", **SMALL_GROUPS), new
                blocks, of = small, {f.name: f for f in new}
                rows = blocks.agg(F.sum("n")).first()[0]
                if before is not None:
                    discard(before)
            new = placed([*[of[d] for d in [*pinned, *names]], of[self.state]])
            if new is None:
                return None
            if rows <= self.budget or not names:
                n = self.parts(rows, PART) if pinned and rows > self.held else 1
                out.append(self.tasks(self.dealt(blocks, fields, new, len(pinned), n), new[:-1], len(pinned), new[-1]))
                break
            keys, hot = [*pinned, names[0]], None
            if full.get(names[0], 0) > self.held and rows > self.held:
                hot = self.heavy(blocks, [of[d] for d in keys], len(keys))
                if not len(hot):
                    hot = None
            if hot is not None:
                apart = kept(blocks.mapInArrow(dealer(fields, new, len(keys), 1, hot, True), BLOCK), "hot", **SMALL_GROUPS)
                deeper = self.divide(apart, new, keys, names[1:], cards, apart.agg(F.sum("n")).first()[0])
                discard(apart)
                if deeper is None:
                    return None
                out += deeper
            n = min(self.parts(rows, PART), 64 * math.prod(cards[d] for d in keys))  # few values seldom share a task
            out.append(self.tasks(self.dealt(blocks, fields, new, len(keys), n, hot), new[:-1], len(keys), new[-1]))
            gc.collect()
            spark._jvm.System.gc()  # so that the finished phase's shuffle goes
            names = names[1:]
        if small is not None:
            discard(small)
        return out

    @staticmethod
    def parts(rows: int, size: int) -> int:
        return max(1, math.ceil(rows / size))


def folded_sums(states: DataFrame, spec: CubeSpec, kinds: dict[str, str], weights: dict[str, int], budget_rows: int | None = None, order="card_desc", skew: bool = True, task_bytes: int = 512 << 20) -> DataFrame | None:
    """Sums by gid of the cube of ``states``, a frame of them for each phase; None if its rows do not go into words."""
    if len(spec.states()) != 1:
        return None
    ((state, how),) = spec.states()
    if not spec.k or how not in _MERGE or any(kinds[d] not in KINDS for d in spec.dims) or dict(states.dtypes)[state] != "bigint":
        return None
    held = max(1, task_bytes // ROW_BYTES)
    run = Folding(spec, kinds, weights, how, state, min(budget_rows or held, held), held, skew)
    found = run.look(states)
    fields = found and placed(found[1])
    if not fields:
        return None
    base = kept(states.select(*[_code(f).alias(f"c{i}") for i, f in enumerate(fields)]).mapInArrow(storer(fields), BLOCK), "base", **SMALL_GROUPS)
    try:
        out = run.divide(base, fields, [], list(choose_order(found[0], spec.dims, order)), found[0].cards, found[0].rows)
    finally:
        discard(base)
    return None if out is None else reduce(lambda a, b: a.unionByName(b), out)

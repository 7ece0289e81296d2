"""The in-memory cube of one piece: few sorts, one scan a sort, results put out at once.

Dimensions become dense integer codes (0: NULL), so a sort order is one packed 64-bit key wherever its cards allow. Rows with
equal dimensions are combined first. Each step sorts by one order and reduces runs of equal prefixes: the finest grouping
from the rows, each coarser one from the finer one's groups. With sharing, rows stay as the step before left them; only those in
runs of two or more of the prefix that both orders share are sorted, by the other dimensions, and the prefix is not read again.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from cubeforge.plans.chains import SortStep

State = tuple[str, np.ndarray, np.ndarray | None]  # how it merges, values, valid (None: all)
_LIMIT = 1 << 62
_BLOCK = 1 << 16


@dataclass
class Counters:
    rows: int = 0
    combined: int = 0
    sorts: int = 0
    positions: int = 0
    skipped: int = 0
    moved: int = 0  # rows that were sorted, over all steps
    out_rows: int = 0
    cpu_s: float = 0.0


def _reduce(state: State, starts: np.ndarray) -> State:
    how, v, ok = state
    if ok is not None:
        if how in ("sum", "bit_or", "bit_xor", "bool_or"):
            v = np.where(ok, v, v.dtype.type(0))
        elif how in ("bit_and", "bool_and"):
            v = np.where(ok, v, True if v.dtype == bool else v.dtype.type(-1))
        else:
            worst = (np.inf if how == "min" else -np.inf) if v.dtype.kind == "f" else (
                np.iinfo(v.dtype).max if how == "min" else np.iinfo(v.dtype).min
            ) if v.dtype != bool else how == "min"
            v = np.where(ok, v, v.dtype.type(worst))
        ok = np.logical_or.reduceat(ok, starts)
    if how == "sum":
        out = np.add.reduceat(v, starts)
        if v.dtype.kind == "i" and len(v) and max(-int(v.min()), int(v.max())) * len(v) >= 1 << 63 and float(np.abs(v.astype(np.float64)).sum()) >= 2.0**63:
            exact = np.add.reduceat(v.astype(object), starts)
            if any(not -(1 << 63) <= int(x) < 1 << 63 for x in exact):
                raise OverflowError("a sum exceeds BIGINT; use a DECIMAL(38,0) measure")
        return how, out, ok
    ufunc = {
        "min": np.minimum,
        "max": np.maximum,
        "bool_or": np.logical_or,
        "bool_and": np.logical_and,
        "bit_or": np.bitwise_or,
        "bit_and": np.bitwise_and,
        "bit_xor": np.bitwise_xor,
    }[how]
    return how, ufunc.reduceat(v, starts), ok


def _sorted(codes: list[np.ndarray], cards: list[int], at: np.ndarray) -> np.ndarray:
    """``at`` rearranged by the columns of codes, stably.

    As many leading columns as a word holds beside the row's place make the key; rows that it leaves equal are sorted by the others.
    """
    n = len(at)
    bits = max(1, n.bit_length())
    space, used = 1, 0
    while used < len(codes) and space * max(1, cards[used]) < _LIMIT >> bits:
        space *= max(1, cards[used])
        used += 1
    if not used and codes:
        return at[np.lexsort([col[at] for col in reversed(codes)])]
    key = np.zeros(n, np.int64)
    for col, card in zip(codes[:used], cards[:used], strict=True):
        key *= card
        key += col[at]
    key <<= bits
    for lo in range(0, n, _BLOCK):
        key[lo : lo + _BLOCK] |= np.arange(lo, min(n, lo + _BLOCK))
    key.sort()
    same = None
    if used < len(codes) and n:
        same = (key[1:] >> bits) == (key[:-1] >> bits)
    key &= (1 << bits) - 1
    place = key
    if same is not None:
        moves = np.flatnonzero(np.concatenate([same, [False]]) | np.concatenate([[False], same]))
        if len(moves):
            run = np.concatenate([[0], np.cumsum(~same)])[moves]
            run = np.cumsum(np.concatenate([[0], run[1:] != run[:-1]]))
            rows = at[place[moves]]
            inner = _sorted([run, *[col[rows] for col in codes[used:]]], [int(run[-1]) + 1, *cards[used:]], np.arange(len(moves)))
            place[moves] = place[moves][inner]
    return at[place]


def combine_equal(codes: dict[str, np.ndarray], cards: dict[str, int], states: list[State]) -> tuple[dict[str, np.ndarray], list[State]]:
    names = list(codes)
    n = len(states[0][1]) if states else len(codes[names[0]])
    at = _sorted([codes[d] for d in names], [cards[d] for d in names], np.arange(n))
    new = np.zeros(n, bool)
    new[:1] = True
    for d in names:
        col = codes[d][at]
        new[1:] |= col[1:] != col[:-1]
    starts = np.flatnonzero(new)
    if len(starts) == n:
        return {d: codes[d][at] for d in names}, [(h, v[at], None if ok is None else ok[at]) for h, v, ok in states]
    return {d: codes[d][at][starts] for d in names}, [_reduce((h, v[at], None if ok is None else ok[at]), starts) for h, v, ok in states]


def scan(
    steps: list[SortStep],
    codes: dict[str, np.ndarray],
    cards: dict[str, int],
    states: list[State],
    share: bool = True,
    counters: Counters | None = None,
) -> Iterator[tuple[tuple, dict[str, np.ndarray], list[State]]]:
    """(dimensions, their codes, states) of every grouping in ``steps``, each group once."""
    found = groupings(steps, codes, cards, states, share, counters)
    return ((names, {d: cols[d] if alone else cols[d][places] for d in names}, out) for names, cols, places, out, alone in found)


def groupings(
    steps: list[SortStep],
    codes: dict[str, np.ndarray],
    cards: dict[str, int],
    states: list[State],
    share: bool = True,
    counters: Counters | None = None,
) -> Iterator[tuple[tuple, dict[str, np.ndarray], np.ndarray | None, list[State], bool]]:
    """(dimensions, codes of the sorted rows, a row of each group, states, are they all of the rows') of every grouping in ``steps``.

    Where each row is a group no rows are named.
    """
    c, began = counters or Counters(), time.process_time()
    c.rows += len(states[0][1]) if states else 0
    if codes:
        codes, states = combine_equal(codes, cards, states)
    n = len(states[0][1])
    c.combined += n
    at, diff_before, cols = np.arange(n), np.zeros(0, np.int8), {}
    for step in steps:
        order, shared = step.order, step.shared if share else 0
        c.sorts += 1
        c.positions += len(order)
        c.skipped += shared
        rest = order[shared:]
        cols = {d: cols[d] for d in order[:shared]}
        finer = places = begin = apart = first = col = None  # let go of what the step before made
        if shared:  # rows keep their places but inside runs of the shared prefix, whose columns stay as they are
            run = np.zeros(n, np.int32 if n < 1 << 31 else np.int64)
            np.cumsum(diff_before < shared, out=run[1:], dtype=run.dtype)
            alone = np.ones(n, bool)
            alone[1:] &= run[1:] != run[:-1]
            alone[:-1] &= run[1:] != run[:-1]
            moves = np.flatnonzero(~alone)
            if len(moves):
                run, moved = run[moves], at[moves]
                key = [run, *[codes[d][moved] for d in rest]]
                at[moves] = moved[_sorted(key, [int(run[-1]) + 1, *[cards[d] for d in rest]], np.arange(len(moves)))]
                del key, moved
            c.moved += len(moves)
            del run, alone, moves
            first = np.where(diff_before < shared, diff_before, np.int8(len(order)))
        else:
            at = None
            at = _sorted([codes[d] for d in order], [cards[d] for d in order], np.arange(n))
            c.moved += n
            first = np.full(max(0, n - 1), len(order), np.int8)
        for j in range(len(order) - 1, shared - 1, -1):
            cols[order[j]] = col = codes[order[j]][at]
            if shared:
                first[(col[1:] != col[:-1]) & (first >= shared)] = j
            else:
                first[col[1:] != col[:-1]] = j
        diff_before = first
        finer = [(h, v[at], None if ok is None else ok[at]) for h, v, ok in states]
        for size in step.sizes:
            apart = first < size
            if n and not apart.all():  # otherwise each group stays as it is
                edge = np.flatnonzero(apart)
                begin = np.zeros(len(edge) + 1, np.int64)
                np.add(edge, 1, out=begin[1:])
                first = first[edge]
                del edge
                finer = [_reduce(s, begin) for s in finer]
                places = begin if places is None else places[begin]
            groups = n if places is None else len(places)
            c.out_rows += groups
            yield order[:size], cols, places, finer, groups == n
    c.cpu_s += time.process_time() - began


def load(data: pa.Table, dims: tuple[str, ...], states: list[tuple[str, str]]):
    """Codes, cards, dictionaries and states of a piece."""
    codes, cards, words, held = {}, {}, {}, []
    for d in dims:
        col = data.column(d).combine_chunks()
        if isinstance(col, pa.ChunkedArray):
            col = pa.concat_arrays(col.chunks) if col.num_chunks else pa.array([], col.type)
        coded = col.dictionary_encode()
        words[d] = coded.dictionary
        cards[d] = len(coded.dictionary) + 1
        codes[d] = np.asarray(coded.indices.fill_null(-1)).astype(np.int16 if cards[d] < 1 << 15 else np.int32) + np.int16(1)
    for name, how in states:
        col = data.column(name)
        col = pa.concat_arrays(col.chunks) if col.num_chunks else pa.array([], col.type)
        ok = None if not col.null_count else np.asarray(col.is_valid())
        zero = False if pa.types.is_boolean(col.type) else 0
        held.append((how, np.asarray(col.fill_null(zero) if col.null_count else col).copy(), ok))
    return codes, cards, words, held


#: What of a dimension's value goes into a fingerprint; NULL counts as 0.
FOLDED = {
    "int": lambda v: v.to_numpy(zero_copy_only=False).astype(np.int64),
    "date": lambda v: v.cast(pa.int32()).to_numpy(zero_copy_only=False).astype(np.int64),
    "bool": lambda v: v.to_numpy(zero_copy_only=False).astype(np.int64),
    "text": lambda v: np.array([ord(x[0]) if x else 0 for x in v.to_pylist()], np.int64),
}
FINGER = 1000003
FOLD_NAMES = ("gid", "n_rows", "total", "least", "greatest", "fingerprint")


@dataclass(frozen=True)
class Fold:
    """Per gid, instead of the groups: their number, sum, least and greatest state, and the sum of weighted codes modulo FINGER."""

    kinds: dict[str, str]
    weights: dict[str, int]


def _remainders(mix: np.ndarray, least: int, most: int) -> int:
    """The sum of mix % FINGER, the sign that of mix."""
    if -FINGER < least and most < FINGER:
        return int(mix.sum())
    if max(-least, most) < 1 << 50:  # the quotient is off an integer by 1e-6 at least: exact in a double
        return int(mix.sum()) - FINGER * int(np.trunc(mix / float(FINGER)).astype(np.int64).sum())
    return int(np.fmod(mix, FINGER).sum())


def fold_piece(fold: Fold, plan, codes, cards, words, held: list[State], share: bool, gid_of, into: dict[int, list]) -> None:
    """Add a piece's groups, each grouping whole, to the sums ``into`` by gid."""
    ints = {d: np.concatenate([[0], fold.weights[d] * FOLDED[fold.kinds[d]](words[d])]) for d in codes}
    low, high = ({d: int(f(v)) for d, v in ints.items()} for f in (np.min, np.max))
    plain = None
    for names, cols, places, out, alone in groupings(plan, codes, cards, held, share):
        _, v, ok = out[0]
        if alone and plain is not None:
            found = plain
        else:
            own = v if ok is None else v[ok]
            if len(own) and max(-int(own.min()), int(own.max())) * len(own) >= 1 << 63:
                total = sum(own.tolist())
            else:
                total = int(own.sum())
            found = (len(v), total if len(own) else None, int(own.min()) if len(own) else None, int(own.max()) if len(own) else None)
            plain = found if alone else plain
        mix = np.zeros(len(v), np.int64)
        for d in names:
            mix += ints[d][cols[d] if alone else cols[d][places]]
        finger = _remainders(mix, sum(low[d] for d in names), sum(high[d] for d in names))
        gid = gid_of[tuple(sorted(names))]
        old = into.get(gid)
        into[gid] = [*found, finger] if old is None else [
            old[0] + found[0],
            *[b if a is None else a if b is None else f(a, b) for f, a, b in ((int.__add__, old[1], found[1]), (min, old[2], found[2]), (max, old[3], found[3]))],
            old[4] + finger,
        ]


def piece_mapper(
    schema: pa.Schema,
    dims: tuple[str, ...],
    states: list[tuple[str, str]],
    plan: list[SortStep],
    gid_of: dict[tuple, int],
    all_dims: tuple[str, ...],
    cut: tuple[str, ...] = (),
    target: int = 1 << 62,
    share: bool = True,
    fold: Fold | None = None,
) -> Callable:
    """For mapInArrow. Rows come sorted by ``cut``; a piece is at least ``target`` rows and ends where ``cut`` changes.

    fold: put out what it makes of the partition's groups. Without ``cut`` the whole partition is one piece. Memory: one piece, as codes and states, and one sorted copy.
    """

    def emit(batches: list[pa.RecordBatch], sums: dict) -> Iterator[pa.RecordBatch]:
        data = pa.Table.from_batches(batches)
        batches.clear()
        codes, cards, words, held = load(data, dims, states)
        del data
        if fold:
            fold_piece(fold, plan, codes, cards, words, held, share, gid_of, sums)
            return
        found = scan(plan, codes, cards, held, share)
        del codes, held  # the scan has them, and drops them once it has sorted ones
        for names, cols, out in found:
            n = len(out[0][1])
            gid = gid_of[tuple(sorted(names))]
            for lo in range(0, n, 1 << 16):
                hi = min(n, lo + (1 << 16))
                arrays = []
                for d in all_dims:
                    kind = schema.field(d).type
                    if d in cols:
                        at = cols[d][lo:hi] - 1
                        arrays.append(words[d].take(pa.array(at, mask=at < 0)).cast(kind))
                    else:
                        arrays.append(pa.nulls(hi - lo, kind))
                arrays.append(pa.array(np.full(hi - lo, gid, np.int64)))
                for (_, v, ok), (name, _) in zip(out, states, strict=True):
                    arrays.append(pa.array(v[lo:hi], mask=None if ok is None else ~ok[lo:hi]).cast(schema.field(name).type))
                yield pa.RecordBatch.from_arrays(arrays, schema=schema)
            del cols, out  # before the next ones are made

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        sums: dict[int, list] = {}
        rows = 0
        before: pa.RecordBatch | None = None  # the last row seen
        for b in batches:
            n = b.num_rows
            if not n:
                continue
            if not cut:
                held.append(b)
                rows += n
                continue
            ends = changes(before, b, cut)
            before, start = b.slice(n - 1), 0
            while True:
                i = int(np.searchsorted(ends, max(start + 1 - bool(rows), start + target - rows)))
                if i >= len(ends):
                    break
                end = int(ends[i])
                held.append(b.slice(start, end - start))
                yield from emit(held, sums)
                rows, start = 0, end
            held.append(b.slice(start))
            rows += n - start
        if rows:
            yield from emit(held, sums)
        if sums:
            columns = zip(*[(g, *found) for g, found in sums.items()], strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in columns], names=list(FOLD_NAMES))

    return run


def changes(before: pa.RecordBatch | None, b: pa.RecordBatch, names: tuple[str, ...]) -> np.ndarray:
    """Rows of ``b`` that differ from the row above them, which for the first is ``before``; NULL and NaN equal themselves."""
    changed = np.zeros(b.num_rows, bool)
    for d in names:
        col = b.column(d)
        if before is not None:
            col = pa.concat_arrays([before.column(d), col])
        code = np.asarray(col.dictionary_encode().indices.fill_null(-1))
        new = code[1:] != code[:-1]
        changed[b.num_rows - len(new) :] |= new
    return np.flatnonzero(changed)

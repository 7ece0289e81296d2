"""Covering the lattice with the fewest chains, and the sequence of sort orders that shares the most.

A chain runs from a fine grouping to coarser ones, one dimension fewer a step; one sort serves all its nodes as prefixes.
The middle level of the lattice is an antichain, so C(k, k // 2) chains are needed, and that many suffice.
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import permutations
from math import comb

Chain = tuple[frozenset, ...]


def min_chain_count(k: int) -> int:
    return comb(k, k // 2)


def chain_cover(dims) -> list[Chain]:
    """Symmetric chains over sets of ``dims``, from fine to coarse; each node lies on exactly one.

    The cover for one dimension more keeps each chain twice. The copy that gains the dimension takes over the coarsest node of
    the other copy as its own end; what remains of the other copy stays if it is not empty.
    """
    cover: list[Chain] = [(frozenset(),)]
    for d in reversed(tuple(dims)):
        with_d = [tuple(n | {d} for n in c) + c[-1:] for c in cover]
        without = [c[:-1] for c in cover if len(c) > 1]
        cover = with_d + without
    return cover


def chain_order(chain: Chain, dims, prefer: tuple = ()) -> tuple:
    """A sort order of which every node of the chain is a prefix.

    Only the dimensions inside the coarsest node are free to move; they follow ``prefer`` as far as they can, then ``dims``.
    """
    rank = {d: i for i, d in enumerate(dims)}
    order: list = []
    free = set(chain[-1])
    for d in prefer:
        if d not in free:
            break
        order.append(d)
        free.discard(d)
    order += sorted(free, key=rank.__getitem__)
    for node in reversed(chain[:-1]):
        order += sorted(node - set(order), key=rank.__getitem__)
    return tuple(order)


def shared_prefix(a: tuple, b: tuple) -> int:
    n = 0
    while n < min(len(a), len(b)) and a[n] == b[n]:
        n += 1
    return n


@dataclass(frozen=True)
class SortStep:
    """Sort by ``order``; ``sizes``: lengths of the prefixes to put out, long to short; ``shared``: with the step before."""

    order: tuple
    sizes: tuple[int, ...]
    shared: int


def sequence(orders: list[tuple], how: str = "lex", dims: tuple = ()) -> list[int]:
    """Positions of ``orders`` in the sequence of sorting: as given, lexicographic, or (few orders) the best there is."""
    rank = {d: i for i, d in enumerate(dims or sorted({d for o in orders for d in o}, key=str))}
    at = list(range(len(orders)))
    if how == "given":
        return at
    if how == "lex":
        return sorted(at, key=lambda i: [rank[d] for d in orders[i]])
    if how != "best":
        raise ValueError(how)
    if len(orders) > 8:
        return sequence(orders, "lex", dims)
    return list(max(permutations(at), key=lambda p: sum(shared_prefix(orders[a], orders[b]) for a, b in zip(p, p[1:], strict=False))))


def sort_plan(dims, pinned: tuple = (), how: str = "lex", wanted=None, follow: bool = False) -> list[SortStep]:
    """Steps that put out every grouping which contains ``pinned`` (and is in ``wanted``, sets of dimensions, if given).

    follow: the dimensions of a chain's coarsest node, which may stand in any order, take that of the step before as far as they can.
    """
    free = tuple(d for d in dims if d not in pinned)
    chains = chain_cover(free)
    if wanted is not None:
        wanted = {frozenset(w) for w in wanted}
        chains = [tuple(n for n in c if n | set(pinned) in wanted) for c in chains]
        chains = [c for c in chains if c]
    orders = [pinned + chain_order(c, free) for c in chains]
    steps, before = [], ()
    for i in sequence(orders, how, tuple(dims)):
        order = max(
            orders[i],
            pinned + chain_order(chains[i], free, before[len(pinned) :]),
            key=lambda o: shared_prefix(before, o),
        ) if follow else orders[i]
        steps.append(SortStep(order, tuple(len(pinned) + len(n) for n in chains[i]), shared_prefix(before, order)))
        before = order
    return steps

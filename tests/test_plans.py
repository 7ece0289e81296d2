"""Lattice, chains, sort plans, matching, prefix tree, size and cost models: no Spark."""

from itertools import combinations, permutations
from math import comb, isclose

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from cubeforge.plans import iomodel as io
from cubeforge.plans.chains import chain_cover, chain_order, min_chain_count, sequence, shared_prefix, sort_plan
from cubeforge.plans.lattice import Lattice
from cubeforge.plans.matching import EdgeCost, assignment, match_level, matched_tree, paths_of
from cubeforge.plans.sizes import budget_rows, cube_ratio, expected_cube_rows, expected_cube_rows_uniform, expected_rows, values_in
from cubeforge.plans.spec import Agg, CubeSpec
from cubeforge.plans.staged import allocate, partition_need, prefix_tree
from cubeforge.plans.stats import Stats, choose_order, regime, transition

CARDS, ROWS, MEMORY = [100] * 7, 2e8, 2.4e7


@pytest.mark.parametrize("k", range(11))
def test_chains_cover_every_node_once_with_the_fewest(k):
    cover = chain_cover(range(k))
    nodes = [n for c in cover for n in c]
    assert len(nodes) == len(set(nodes)) == 2**k
    assert len(cover) == min_chain_count(k) == comb(k, k // 2)
    for chain in cover:
        assert all(len(a) == len(b) + 1 and b < a for a, b in zip(chain, chain[1:], strict=False))
        order = chain_order(chain, range(k))
        assert all(set(order[: len(n)]) == n for n in chain)


def test_chains_of_four():
    found = [(">".join("".join(sorted(n)) or "-" for n in c), "".join(chain_order(c, "ABCD"))) for c in chain_cover("ABCD")]
    assert found == [("ABCD>ABC>AB>A>-", "ABCD"), ("ABD>AD>D", "DAB"), ("ACD>AC>C", "CAD"), ("BCD>BC>B", "BCD"), ("BD", "BD"), ("CD", "CD")]


def test_shared_prefixes():
    orders = ["DAB", "CD", "CAD", "BD", "BCD", "ABCD"]
    assert [shared_prefix(tuple(a), tuple(b)) for a, b in zip(orders, orders[1:], strict=False)] == [0, 1, 0, 1, 0]
    best = sequence([tuple(o) for o in orders], "best")
    assert sum(shared_prefix(tuple(orders[a]), tuple(orders[b])) for a, b in zip(best, best[1:], strict=False)) == 2
    for k, sorts, positions, shared in ((6, 20, 82, 19), (7, 35, 169, 42), (8, 70, 373, 118), (9, 126, 760, 249)):
        steps = sort_plan(tuple(range(k)))
        assert (len(steps), sum(len(s.order) for s in steps), sum(s.shared for s in steps)) == (sorts, positions, shared)


def test_pinned_plan():
    steps = sort_plan("ABCD", ("C",))
    out = [frozenset(s.order[:n]) for s in steps for n in s.sizes]
    assert len(out) == len(set(out)) == 8 and all("C" in n for n in out) and all(s.order[0] == "C" for s in steps)
    assert len(steps) == comb(3, 1)
    some = sort_plan("ABC", (), "lex", [("A",), ("A", "B", "C")])
    assert sorted(sorted(s.order[:n]) for s in some for n in s.sizes) == [["A"], ["A", "B", "C"]]


def test_lattice():
    lattice = Lattice(4)
    assert len(lattice.edges()) == 4 * 2**3
    assert lattice.parents(0b0110) == [0b0100, 0b0010] and lattice.children(0b0111) == [0b1111]
    assert all(lattice.derivable(f, c) == (set(lattice.coarser(f)) | {f} >= {c}) for f in lattice.nodes for c in lattice.nodes)


@given(st.integers(1, 5), st.integers(1, 5), st.randoms())
@settings(max_examples=60, deadline=None)
def test_assignment_is_best(n, m, random):
    import numpy as np

    saving = np.array([[random.randint(0, 9) for _ in range(m)] for _ in range(n)], float)
    got = assignment(saving)
    small, large, at = (n, m, lambda i, j: saving[i, j]) if n <= m else (m, n, lambda i, j: saving[j, i])
    best = max(sum(at(i, p[i]) for i in range(small)) for p in permutations(range(large), small))
    assert isclose(sum(saving[i, j] for i, j in got), best)
    assert len({i for i, _ in got}) == len({j for _, j in got}) == small


@pytest.mark.parametrize("cards", [[10, 10, 10], [1000, 50, 7, 3], [5, 5, 5, 5, 5]])
def test_matched_tree(cards):
    k, cost = len(cards), EdgeCost(cards, 10_000)
    tree = matched_tree(k, cost)
    assert sorted(e.child for e in tree) == list(range(1, 2**k))
    used = [e.parent for e in tree if e.sorted]
    assert len(used) == len(set(used))
    paths = paths_of(tree)
    assert sorted(g for p in paths for g in p.nodes) == list(range(2**k)) and len(paths) >= min_chain_count(k)
    lattice = Lattice(k)
    if k <= 4:
        for width in range(k):
            level = lattice.level(width)
            total = sum(cost.sorted(e.parent, e.child) if e.sorted else cost.unsorted(e.parent, e.child) for e in match_level(level, lattice, cost))
            plain = sum(min(cost.unsorted(p, c) for p in lattice.parents(c)) for c in level)
            assert total <= plain


def test_prefix_tree_and_allocation():
    tree = prefix_tree(4)
    assert tree[0b0001] == 0 and tree[0b0111] == 0b0011 and all(Lattice(4).derivable(p, c) for c, p in tree.items())
    assert partition_need(4, 0, 0b0001, [10] * 4, 1000) == 1.0
    for memory in (1, 50, 10_000):
        rounds = allocate(tree, [10] * 4, 1000, memory, 10)
        seen = {0}
        for round_ in rounds:
            for g, state in round_:
                assert tree[g] in seen and state in ("resident", "run")
                seen.add(g)
        assert seen == set(range(16))
    assert len(allocate(tree, [10] * 4, 1000, 10_000, 10)) == 1 < len(allocate(tree, [10] * 4, 1000, 1, 10))


def test_sizes():
    assert expected_rows([], 5) == 1 and expected_rows([7], 0) == 0
    assert isclose(expected_cube_rows(CARDS, ROWS), expected_cube_rows_uniform(7, 100, ROWS))
    assert isclose(expected_cube_rows(CARDS, ROWS), 8.82e9, rel_tol=1e-3) and isclose(cube_ratio(CARDS, ROWS), 44.1, rel_tol=1e-3)
    assert values_in(96e6) == 2.4e7 and budget_rows(2.4e9, 3, 8, 2) == 50_000_000


def test_cost_models():
    assert io.io_matched(7).total == 105
    assert 21 <= io.io_staged(CARDS, ROWS, MEMORY).total <= 21.6
    assert isclose(io.io_divide(CARDS, ROWS, MEMORY).total, 11.4, abs_tol=0.05)
    assert 10 <= io.io_divide(CARDS, ROWS, MEMORY, "prose").total <= 10.6
    assert io.io_divide([10] * 3, 1000, 1e6).total == 1.0
    assert isclose(io.overhead(11.5, 45), 0.256, abs_tol=1e-3) and io.overhead(105, 45) > 2
    assert io.piece_census(CARDS, ROWS, MEMORY) == {6: 100, 5: 100, 4: 100, 3: 101}
    assert io.cpu_divide(io.piece_census(CARDS, ROWS, MEMORY), {6: 508, 5: 317, 4: 189, 3: 37}) == 105_137
    assert isclose(io.as_passes(105_137, ROWS, 32), 24.6, abs_tol=0.05)
    assert isclose(io.output_passes(CARDS, ROWS), 44.1, abs_tol=0.05) and isclose(io.output_passes(CARDS, ROWS, False), 32.3, abs_tol=0.05)
    assert isclose(io.loglog_slope([1, 10, 100], [5, 5 * 10**1.2, 5 * 10**2.4]), 1.2)
    assert transition(4096, 10**6) == 2 and regime([16], 10**6) == "dense"


def test_growth_of_io_with_dimensions():
    divide = [io.io_divide([1000] * k, 1e9, 2e9).total for k in range(4, 12)]
    matched = [io.io_matched(k).total for k in range(4, 12)]
    steps = [b - a for a, b in zip(divide, divide[1:], strict=False)]
    assert max(steps) - min(steps) < 0.1 and matched[-1] / matched[0] > 70


def test_order_of_dividing():
    stats = Stats(100, {"a": 5, "b": 50, "c": 7})
    assert choose_order(stats, ("a", "b", "c")) == ("b", "c", "a")
    assert choose_order(stats, ("a", "b", "c"), "min_max_group", {"a": 3, "b": 9, "c": 1}) == ("c", "a", "b")
    with pytest.raises(ValueError):
        choose_order(stats, ("a", "b", "c"), ("a", "b"))


def test_spec():
    spec = CubeSpec(("a", "b"), [("sum", "m", "s")])
    assert spec.gid(("a",)) == 1 and spec.present(2) == ("b",)
    for bad in (lambda: Agg("mode", "m", "x"), lambda: Agg("sum", "*", "x"), lambda: CubeSpec(("a", "a"), []), lambda: Agg("median", "m", "x").states()):
        with pytest.raises(ValueError):
            bad()


def test_io_of_the_staged_method_is_quadratic():
    """Any one partition fits, hardly anything beside it: linear, quadratic and exponential growth, side by side."""
    ks = list(range(4, 17))
    memory = {k: 1.05e6 * (k + 1) for k in ks}
    divide = [io.io_divide([1000] * k, 1e9, memory[k]).total for k in ks]
    staged = [io.io_staged([1000] * k, 1e9, memory[k]).total for k in ks]
    steps = lambda x: [b - a for a, b in zip(x, x[1:], strict=False)]
    assert max(steps(divide)) - min(steps(divide)) < 0.1
    assert sum(steps(staged)[-4:]) > 1.7 * sum(steps(staged)[:4])
    assert io.loglog_slope(ks[4:], staged[4:]) > 1.5 and io.io_matched(16).total / io.io_matched(12).total > 10
    assert [round(n) for name, n in io.io_staged(CARDS, ROWS, MEMORY).items if "runs" in name] == [2, 2]


def test_free_dimensions_follow_the_step_before():
    """The coarsest node's dimensions take the order of the step before: the same groupings, never less shared."""
    for k in range(3, 8):
        for wanted in (None, [c for n in (1, 2) for c in combinations(range(k), n)]):
            plain, free = (sort_plan(tuple(range(k)), (), "lex", wanted, follow=f) for f in (False, True))
            nodes = lambda plan: sorted(sorted(s.order[:n]) for s in plan for n in s.sizes)
            assert nodes(plain) == nodes(free) and sum(s.shared for s in free) >= sum(s.shared for s in plain)
    assert chain_order((frozenset("ABC"), frozenset("AB")), "ABC", prefer=("B", "A")) == ("B", "A", "C")

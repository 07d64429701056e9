"""Worked examples and properties of the set enumeration, without Spark."""

import itertools
import random

import pytest

from closegroups.functions import geometry
from closegroups.operators.lattice import Child, Rules, cross_sets, expand, lattice, prefiltered, product, solve


def child(node, owner_terms, at=(0, 0), size=1):
    box = (at, tuple(x + size for x in at))
    return Child(node, {b: box for b in owner_terms})


def close_members():
    every = range(5)
    return [[child(1, every), child(2, every)], [child(3, every), child(4, every)], [child(5, every)]]


def test_worked_sets_m3():
    found = [s.ids for s in cross_sets(close_members(), Rules(3, 100, "linf", "none"))]
    assert sorted(found) == [(1, 3, 5), (1, 4, 5), (2, 3, 5), (2, 4, 5)]


def test_worked_sets_m5():
    found = [s.ids for s in cross_sets(close_members(), Rules(5, 100, "linf", "none"))]
    assert sorted(map(len, found)) == [3] * 4 + [4] * 4 + [5] and len(set(found)) == 9
    seen = set()
    for ids in found:  # the subsets that still touch all members come first
        for i in range(len(ids)):
            less = ids[:i] + ids[i + 1 :]
            if {1, 2} & set(less) and {3, 4} & set(less) and 5 in less:
                assert less in seen
        seen.add(ids)


def test_pooled_lattice_is_wasteful():
    rules = Rules(3, 100, "linf", "none")
    pooled = [c for own in close_members() for c in own]
    assert sum(len(s.ids) == 3 for s in lattice(pooled, rules)) == 10
    assert sorted(s.ids for s in cross_sets(close_members(), Rules(3, 100, "linf", "none"), "lattice")) == [(1, 3, 5), (1, 4, 5), (2, 3, 5), (2, 4, 5)]


def test_six_splits_of_three_keywords():
    splits = [(set(a), {0, 1, 2} - set(a)) for n in (1, 2) for a in itertools.combinations(range(3), n)]
    assert len(splits) == 6
    a, b = child(1, range(3)), child(2, range(3), (5, 5))
    assert not Rules(3, 100, "linf").keyword_conflict((a, b))
    far = child(3, range(3), (900, 900))
    assert Rules(3, 100, "linf").keyword_conflict((a, far))


def test_lattice_bound():
    from closegroups.measures import lattice_bound

    rules = Rules(3, 10**9, "l2", "none")
    assert len(lattice([child(i, [0]) for i in range(7)], rules)) == lattice_bound(7, 3) == 7 + 21 + 35


def test_coverage_is_applied_last():
    a, b = child(1, [0]), child(2, [1])
    assert [s.ids for s in expand([[a, b]], Rules(2, 100))] == [(1, 2)]
    assert [s.ids for s in expand([[a], [b]], Rules(2, 100))] == [(1, 2)]


def boxes(rng, n, d=2):
    out = []
    for i in range(n):
        lo = tuple(rng.randrange(60) for _ in range(d))
        out.append(Child(i, {0: (lo, tuple(x + rng.randrange(20) for x in lo))}))
    return out


def test_feasible_box_is_the_linf_pair_test():
    rng = random.Random(4)
    for _ in range(3000):
        three = boxes(rng, 3)
        rules = Rules(5, 15, "linf", "distance")
        one = [rules.single(c) for c in three]
        two = rules.joined(one[0], one[1], [(three[0], three[1])], tuple(three[:2]))
        want = rules.near(three[0], three[1])
        assert (two is not None) == want
        if two is None:
            continue
        rules.near = lambda a, b: True  # the box alone
        got = rules.joined(two, one[2], [(three[0], three[2]), (three[1], three[2])], tuple(three))
        plain = Rules(5, 15, "linf")
        assert (got is not None) == (plain.near(three[0], three[2]) and plain.near(three[1], three[2]))


def test_false_intersection():
    a, b = child(1, [0], (0, 0), 10), child(2, [1], (30, 30), 10)
    rules = Rules(2, 15, "linf", "distance")
    assert rules.joined(rules.single(a), rules.single(b), [(a, b)], (a, b)) is None  # the grown boxes meet between the two


def random_members(rng, n, m, density):
    """Children whose pair matrices are random."""
    members = [child(i, range(m)) for i in range(n)]
    rules = Rules(m, 1)
    for i, j in itertools.combinations(range(n), 2):
        rules.pairs[i, j] = tuple(sum(1 << c for c in range(m) if c != r and rng.random() < density) for r in range(m))
    return members, rules


@pytest.mark.parametrize(("n", "density"), [(2, 0.1), (3, 0.25), (4, 0.25), (5, 0.4)])
def test_zero_chain_matrix_means_conflict(n, density):
    rng, missed = random.Random(n), 0
    for _ in range(1500):
        members, rules = random_members(rng, n, 5, density)
        zero, conflict = not any(rules.matrix_of(tuple(members))), not rules.representable(tuple(members))
        assert not zero or conflict
        missed += conflict and not zero
    assert missed == 0 or n > 3


def test_stored_gap_of_the_matrix_test():
    rng = random.Random(0)
    for _ in range(20000):
        members, rules = random_members(rng, 4, 4, 0.35)
        if any(rules.matrix_of(tuple(members))) and not rules.representable(tuple(members)):
            rules.exact, rules.by_keyword = True, True
            assert rules.keyword_conflict(tuple(members))
            return
    pytest.fail("no case found")


def test_conflicts_are_monotone_and_safe():
    rng = random.Random(9)
    for _ in range(400):
        m, delta = 3, 400
        nodes, tuples = [], []
        for i in range(3):
            own = [(rng.randrange(m), i, 10 * i + j, (rng.randrange(60), rng.randrange(60))) for j in range(4)]
            tuples += own
            spans = {}
            for k, _, _, p in own:
                lo, hi = spans.get(k, (p, p))
                spans[k] = (tuple(map(min, lo, p)), tuple(map(max, hi, p)))
            nodes.append(Child(i, spans))
        rules = Rules(m, delta)
        for size in (2, 3):
            for members in itertools.combinations(nodes, size):
                dropped = any(not rules.near(a, b) for a, b in itertools.combinations(members, 2)) or rules.keyword_conflict(members)
                if not dropped:
                    continue
                ids = {c.node for c in members}
                assert solve([t for t in tuples if t[1] in ids], m, delta, "l2", size) is None
                for extra in nodes:
                    if extra.node not in ids and size == 2:
                        three = tuple(sorted((*members, extra), key=lambda c: c.node))
                        assert any(not rules.near(a, b) for a, b in itertools.combinations(three, 2)) or not rules.representable(three)


def test_checks_agree_on_the_answer():
    rng = random.Random(3)
    for _ in range(60):
        m, children, tuples = 3, [], []
        for i in range(6):
            own = [(rng.randrange(m), i, 10 * i + j, (rng.randrange(80), rng.randrange(80))) for j in range(3)]
            tuples += own
            spans = {}
            for k, _, _, p in own:
                lo, hi = spans.get(k, (p, p))
                spans[k] = (tuple(map(min, lo, p)), tuple(map(max, hi, p)))
            children.append(Child(i, spans))
        got = set()
        for checks, exact in itertools.product(("none", "distance", "keyword", "both"), ("matrix", "exact")):
            sets = expand([children], Rules(m, 2000, "l2", checks, exact))
            found = [solve([t for t in tuples if t[1] in s.ids], m, 2000, "l2", len(s.ids)) for s in sets]
            got.add(min((f for f in found if f), default=None))
        brute = min(((max(sum((x - y) ** 2 for x, y in zip(a[3], b[3], strict=True)) for a, b in itertools.combinations(g, 2)), tuple(t[2] for t in g)) for g in itertools.product(*[[t for t in tuples if t[0] == k] for k in range(m)])), default=None)
        assert got == {brute if brute and brute[0] <= 2000 else None}


def test_strict_and_equal_thresholds():
    a, b = child(1, [0], (0, 0), 0), child(2, [1], (3, 4), 0)
    assert Rules(2, 25).near(a, b) and not Rules(2, 25, strict=True).near(a, b)


def test_prefilter_drops_far_children():
    lists = [[child(1, [0]), child(2, [0], (900, 0))], [child(3, [1])]]
    assert [[c.node for c in own] for own in prefiltered(lists, Rules(2, 100))] == [[1], [3]]


def test_boolean_product_does_not_overflow():
    ones = tuple([(1 << 63) - 1] * 63)
    assert product(ones, ones) == ones


def test_answer_window_of_an_equilateral_triangle():
    s = 3**0.5
    pts = [(0.0, 0.0), (2.0, 0.0), (1.0, s)]
    assert abs(geometry.answer_window(pts, "l2")["diameter"] - 2) < 1e-9  # though its circle has diameter 2.309
    assert geometry.answer_window([(0, 0), (3, 1)], "linf")["diameter"] == 3
    turned = geometry.answer_window([(0, 0), (3, 1)], "l1")
    assert turned["turned"] and turned["diameter"] == 4


def test_sides():
    assert geometry.side_for(0) == 1 and geometry.side_for(25) == 5 and geometry.side_for(26) == 6 and geometry.side_for(7, "l1") == 7

"""Enumeration of node sets below a node set, with the two monotone tests.

These are the kernels that run once for each node set of a frontier, on the
children's summaries; search over them is distributed by set.  Children carry a box
for each query keyword they hold, and their own box is the union of those.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from itertools import combinations

CHECKS = ("none", "distance", "keyword", "both")


@dataclass
class Child:
    """A node seen by a query: boxes maps a keyword's bit to (lo, hi)."""

    node: int
    boxes: dict[int, tuple[tuple, tuple]]
    owner: int = 0
    lo: tuple = ()
    hi: tuple = ()
    mask: int = 0

    def __post_init__(self):
        spans = list(self.boxes.values())
        self.lo = tuple(min(a) for a in zip(*(b[0] for b in spans), strict=True))
        self.hi = tuple(max(a) for a in zip(*(b[1] for b in spans), strict=True))
        self.mask = sum(1 << b for b in self.boxes)


@dataclass
class NodeSet:
    """Sorted members with what the tests keep: feasible box, and the keyword matrix from first to last member."""

    members: tuple
    mask: int
    feasible: tuple
    matrix: tuple | None = None
    ids: tuple = field(default=())

    def __post_init__(self):
        self.ids = tuple(c.node for c in self.members)


class Rules:
    """Distances, the threshold and which tests apply; `strict` drops what only equals the threshold."""

    def __init__(self, m: int, delta: float, metric: str = "l2", checks: str = "both", keyword_check: str = "matrix", strict: bool = False):
        if checks not in CHECKS:
            raise ValueError(checks)
        self.m, self.delta, self.metric, self.strict = m, delta, metric, strict
        self.by_distance, self.by_keyword = checks in ("distance", "both"), checks in ("keyword", "both")
        self.exact = keyword_check == "exact"
        self.reach = delta**0.5 if metric == "l2" else delta
        self.pairs: dict[tuple, tuple] = {}
        self.counts = {"made": 0, "subset": 0, "distance": 0, "keyword": 0, "kept": 0}

    def gap(self, a: tuple[tuple, tuple], b: tuple[tuple, tuple]) -> float:
        """Smallest distance of two boxes; squared for l2."""
        gaps = [max(la - hb, lb - ha, 0) for la, ha, lb, hb in zip(a[0], a[1], b[0], b[1], strict=True)]
        return sum(g * g for g in gaps) if self.metric == "l2" else sum(gaps) if self.metric == "l1" else max(gaps)

    def fits(self, gap: float) -> bool:
        return gap < self.delta if self.strict else gap <= self.delta

    # --- distance ---

    def grown(self, c: Child) -> tuple[tuple, tuple]:
        return tuple(x - self.reach for x in c.lo), tuple(x + self.reach for x in c.hi)

    def near(self, a: Child, b: Child) -> bool:
        return self.fits(self.gap((a.lo, a.hi), (b.lo, b.hi)))

    # --- keywords: rows of an m x m boolean matrix as bits ---

    def pair_matrix(self, a: Child, b: Child) -> tuple:
        key = (a.node, b.node)
        got = self.pairs.get(key)
        if got is None:
            rows = [0] * self.m
            for i, box in a.boxes.items():
                for j, other in b.boxes.items():
                    if i != j and self.fits(self.gap(box, other)):
                        rows[i] |= 1 << j
            got = self.pairs[key] = tuple(rows)
        return got

    def matrix_of(self, members: tuple) -> tuple:
        """Chain matrix of the members in their order, each from its two sub-chains and the end pair."""
        if len(members) == 1:
            return tuple((1 << self.m) - 1 if i in members[0].boxes else 0 for i in range(self.m))
        if len(members) == 2:
            return self.pair_matrix(*members)
        key = tuple(c.node for c in members)
        got = self.pairs.get(key)
        if got is None:
            ends = self.pair_matrix(members[0], members[-1])
            left = product(self.pair_matrix(members[0], members[1]), self.matrix_of(members[1:]))
            right = product(self.matrix_of(members[:-1]), self.pair_matrix(members[-2], members[-1]))
            got = self.pairs[key] = tuple(x & y & z for x, y, z in zip(left, right, ends, strict=True))
        return got

    def keyword_conflict(self, members: tuple) -> bool:
        if len(members) > self.m:
            return True
        if len(members) == 1:
            return not members[0].mask
        if not any(self.matrix_of(members)):
            return True
        return self.exact and len(members) > 3 and not self.representable(members)

    def representable(self, members: tuple) -> bool:
        """Whether each member can be given a keyword of its own with all pairs within the threshold."""

        def give(i: int, taken: list[int]) -> bool:
            if i == len(members):
                return True
            for bit in members[i].boxes:
                if bit not in taken and all(self.pair_matrix(members[j], members[i])[t] >> bit & 1 for j, t in enumerate(taken)) and give(i + 1, [*taken, bit]):
                    return True
            return False

        return give(0, [])

    # --- joining ---

    def single(self, c: Child) -> NodeSet | None:
        return NodeSet((c,), c.mask, self.grown(c)) if c.mask else None

    def joined(self, a: NodeSet, b: NodeSet, new: Iterable[tuple[Child, Child]], members: tuple) -> NodeSet | None:
        """The union of two sets that passed, if it passes: `new` are the pairs that neither set has tested."""
        self.counts["made"] += 1
        lo = tuple(max(x, y) for x, y in zip(a.feasible[0], b.feasible[0], strict=True))
        hi = tuple(min(x, y) for x, y in zip(a.feasible[1], b.feasible[1], strict=True))
        slack = 1e-9 * (1 + self.reach)
        touching = not self.by_distance or all(x <= y + slack for x, y in zip(lo, hi, strict=True)) and all(cl <= h + slack and ch >= lo_ - slack for c in members for cl, ch, lo_, h in zip(c.lo, c.hi, lo, hi, strict=True))
        # Members further apart than the threshold are in no group together: without this, sets grow with the m-th power of the nodes whatever the checks.
        if not touching or not all(self.near(x, y) for x, y in new):
            self.counts["distance"] += 1
            return None
        if self.by_keyword and self.keyword_conflict(members):
            self.counts["keyword"] += 1
            return None
        self.counts["kept"] += 1
        return NodeSet(members, a.mask | b.mask, (lo, hi))


def product(a: tuple, b: tuple) -> tuple:
    """Boolean product of two bit-row matrices."""
    out = []
    for row in a:
        acc, j = 0, 0
        while row:
            if row & 1:
                acc |= b[j]
            row >>= 1
            j += 1
        out.append(acc)
    return tuple(out)


def lattice(children: list[Child], rules: Rules, most: int | None = None) -> list[NodeSet]:
    """All surviving sets of 1..most children of one node, smaller sets first; not yet filtered for coverage."""
    most = rules.m if most is None else most
    level = [s for c in sorted(children, key=lambda c: c.node) if (s := rules.single(c))]
    found = list(level)
    for size in range(2, most + 1):
        alive = {s.ids for s in level}
        by_prefix: dict[tuple, list[NodeSet]] = {}
        for s in level:
            by_prefix.setdefault(s.ids[:-1], []).append(s)
        level = []
        for own in by_prefix.values():
            for a, b in combinations(own, 2):
                ids = (*a.ids, b.ids[-1])
                if any(ids[:i] + ids[i + 1 :] not in alive for i in range(size - 2)):
                    rules.counts["subset"] += 1
                    continue
                s = rules.joined(a, b, [(a.members[-1], b.members[-1])], (*a.members, b.members[-1]))
                if s is not None:
                    level.append(s)
        if not level:
            break
        found += level
    return found


def prefiltered(lists: list[list[Child]], rules: Rules) -> list[list[Child]]:
    """Drops children that are far from every child of some other member."""
    if not rules.by_distance or len(lists) == 1:
        return lists
    spans = [(tuple(min(a) for a in zip(*(c.lo for c in own), strict=True)), tuple(max(a) for a in zip(*(c.hi for c in own), strict=True))) if own else None for own in lists]
    return [[c for c in own if all(i == j or s is not None and rules.fits(rules.gap((c.lo, c.hi), s)) for j, s in enumerate(spans))] for i, own in enumerate(lists)]


def cross_sets(lists: list[list[Child]], rules: Rules, how: str = "product") -> Iterator[NodeSet]:
    """Surviving sets with children of every member; `how` is product, or lattice over the pooled children."""
    lists = prefiltered(lists, rules)
    n = len(lists)
    if not all(lists):
        return
    if how == "lattice":
        for i, own in enumerate(lists):
            for c in own:
                c.owner = i
        for s in lattice([c for own in lists for c in own], rules):
            if len({c.owner for c in s.members}) == n:
                yield s
        return
    if how != "product":
        raise ValueError(how)
    own_sets = [lattice(own, rules, rules.m - n + 1) for own in lists]
    partial = [(s, (len(s.ids),)) for s in own_sets[0]]  # with how many members come from each list
    for i in range(1, n):
        grown, alive = [], set()
        for a, sizes in sorted(partial, key=lambda x: len(x[0].ids)):
            for b in own_sets[i]:  # ordered by size, so that a set comes after its subsets
                if len(a.ids) + len(b.ids) > rules.m - (n - 1 - i):  # each member to come needs a place
                    break
                ids, parts = a.ids + b.ids, (*sizes, len(b.ids))
                if any(less not in alive for less in one_less(ids, parts)):
                    rules.counts["subset"] += 1
                    continue
                s = rules.joined(a, b, [(x, y) for x in a.members for y in b.members], a.members + b.members)
                if s is not None:
                    grown.append((s, parts))
                    alive.add(ids)
        partial = grown
    yield from (s for s, _ in partial)


def one_less(ids: tuple, parts: tuple) -> Iterator[tuple]:
    """The subsets with one member less that still hold a member of every list; parts tells how many ids each list gave."""
    at = 0
    for size in parts:
        if size > 1:
            for i in range(at, at + size):
                yield ids[:i] + ids[i + 1 :]
        at += size


def expand(lists: list[list[Child]], rules: Rules, how: str = "product") -> list[NodeSet]:
    """Child sets of a node set that cover all keywords."""
    full = (1 << rules.m) - 1
    found = lattice(lists[0], rules) if len(lists) == 1 else cross_sets(lists, rules, how)
    return [s for s in found if s.mask == full]


def solve(tuples: list[tuple[int, int, int, tuple]], m: int, delta: float, metric: str, leaves: int) -> tuple | None:
    """Best group (d, ids) among (keyword, leaf, obj_id, point) of a leaf set, each leaf giving at least one; ties by ids.

    Branch and bound: keywords with fewest tuples first, partial groups beyond the best diameter are cut, and
    only tuples within the best diameter of all chosen ones along the first axis are looked at.
    """
    lists = [sorted((p, o, leaf) for k, leaf, o, p in tuples if k == i) for i in range(m)]
    if not all(lists):
        return None
    firsts = [[p[0] for p, _, _ in own] for own in lists]
    order = sorted(range(m), key=lambda i: len(lists[i]))
    best: list = [delta, None]
    chosen: list = [None] * m

    def dist(p, q):
        gaps = [abs(x - y) for x, y in zip(p, q, strict=True)]
        return sum(g * g for g in gaps) if metric == "l2" else sum(gaps) if metric == "l1" else max(gaps)

    def go(depth: int, d: float, used: frozenset, low: float, high: float) -> None:
        if depth == m:
            ids = tuple(c[0] for c in chosen)
            if len(used) == leaves and (d < best[0] or (d == best[0] and (best[1] is None or ids < best[1]))):
                best[0], best[1] = d, ids
            return
        i = order[depth]
        reach = best[0] ** 0.5 * (1 + 1e-12) if metric == "l2" else best[0]
        own = lists[i] if not depth else lists[i][bisect_left(firsts[i], high - reach) : bisect_right(firsts[i], low + reach)]
        for p, o, leaf in own:
            now = max([d, *(dist(p, chosen[order[j]][1]) for j in range(depth))])
            if now <= best[0] and leaves - len(used | {leaf}) <= m - depth - 1:
                chosen[i] = (o, p)
                go(depth + 1, now, used | {leaf}, min(low, p[0]), max(high, p[0]))
        chosen[i] = None

    go(0, 0, frozenset(), float("inf"), float("-inf"))
    return None if best[1] is None else (best[0], best[1])

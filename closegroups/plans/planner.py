"""Which strategy answers a query, from counts alone; the choice and its estimates are reported."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closegroups.model import GroupQuery
from closegroups.operators.baselines import combinations
from closegroups.sources.views import axes_of

STRATEGIES = ("auto", "nested_loop", "multiway", "tree", "grid")
LOOP_LIMIT = 1_000_000
GRID_FACTOR = 10
JOIN_TERMS = 3


@dataclass
class Choice:
    strategy: str
    sizes: dict = field(default_factory=dict)
    estimates: dict = field(default_factory=dict)


def choose(postings: DataFrame, query: GroupQuery, has_index: bool = False, bound: int | None = None) -> Choice:
    """Empty for a keyword that occurs nowhere; loops for tiny products; the grid where it reads little more than the tuples; else the tree.

    Without a tree, up to JOIN_TERMS keywords whose grid would meet too many tuples go to the multiway join, whose boxes are
    tighter than cells where tuples crowd; more keywords stay on the grid, since the join's box combinations grow with each.
    """
    axes = axes_of(postings)
    own = postings.where(F.col("term").isin(*query.terms))
    per = own.groupBy("term").agg(F.count(F.lit(1)).alias("n"), *[f(a).alias(f"{k}{a}") for a in axes for k, f in (("l", F.min), ("h", F.max))]).collect()  # m rows
    sizes = {t: 0 for t in query.terms} | {r.term: r.n for r in per}
    if not all(sizes.values()):
        return Choice("empty", sizes)
    loops = combinations(sizes)
    if loops <= LOOP_LIMIT:
        return Choice("nested_loop", sizes, {"nested_loop": loops})
    read = sum(sizes.values())
    reach = 0.0 if bound is None else 2 * (bound**0.5 if query.metric == "l2" else bound)
    share = 1.0
    for a in axes[:2]:
        extent = max(1, max(r[f"h{a}"] for r in per) - min(r[f"l{a}"] for r in per))
        share *= min(1.0, reach / extent)
    least = min(sizes.values())
    grid = least + sum(least * n * share for n in sizes.values())
    estimates = {"nested_loop": loops, "grid": grid, "read": read}
    if grid <= GRID_FACTOR * read:
        return Choice("grid", sizes, estimates)
    if not has_index:
        return Choice("multiway" if bound is not None and query.m <= JOIN_TERMS else "grid", sizes, estimates)
    return Choice("tree", sizes, estimates)

"""The set enumeration as DataFrame joins, for large frontiers of many queries.

sets: members array<long> (sorted), fl.., fh.. (feasible box).  nodes: node, l.., h.. (boxes).
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from closegroups.functions.geometry import box_gap, cell_of
from closegroups.sources.views import axes_of


def box_axes(nodes: DataFrame) -> list[str]:
    return [c[1:] for c in nodes.columns if c[0] == "l" and c[1:2] == "c" and c[2:].isdigit()]


def singles(nodes: DataFrame, reach: int) -> DataFrame:
    axes = box_axes(nodes)
    return nodes.select(F.array("node").alias("members"), *[(F.col(f"l{a}") - reach).alias(f"fl{a}") for a in axes], *[(F.col(f"h{a}") + reach).alias(f"fh{a}") for a in axes])


def prefix_join(prev: DataFrame, axes: list[str], size: int) -> DataFrame:
    """Sets of `size` members from pairs that share all but the last; each is born once.  Feasible boxes are intersected."""
    head = lambda: F.slice("members", 1, size - 2) if size > 2 else F.array().cast("array<bigint>")
    last = F.element_at("members", -1)
    a = prev.select(head().alias("head"), last.alias("x"), *[F.col(f"f{k}{c}").alias(f"a{k}{c}") for c in axes for k in "lh"])
    b = prev.select(head().alias("head"), last.alias("y"), *[F.col(f"f{k}{c}").alias(f"b{k}{c}") for c in axes for k in "lh"])
    keys = ["head"]
    if size == 2:  # no members in common: boxes that meet have lower corners in one cell or neighbours, at cells as wide as the widest box
        wide = prev.agg(*[F.max(F.col(f"fh{c}") - F.col(f"fl{c}")).alias(c) for c in axes]).first()
        for c in axes[:2]:
            side = max(1, math.ceil(wide[c] or 0) + 1)
            a = a.withColumn(f"g{c}", F.explode(F.array(*[cell_of(F.col(f"al{c}"), side) + i for i in (-1, 0, 1)])))
            b = b.withColumn(f"g{c}", cell_of(F.col(f"bl{c}"), side))
        keys = [f"g{c}" for c in axes[:2]]
        b = b.drop("head")
    met = a.join(b, keys).where(F.col("x") < F.col("y"))
    lo = [F.greatest(f"al{c}", f"bl{c}").alias(f"fl{c}") for c in axes]
    hi = [F.least(f"ah{c}", f"bh{c}").alias(f"fh{c}") for c in axes]
    return met.select(F.concat("head", F.array("x", "y")).alias("members"), "x", "y", *lo, *hi)


def closed_under(made: DataFrame, prev: DataFrame, size: int) -> DataFrame:
    """Drops sets with a subset of one member less that did not survive: as many look-ups as members, less the two it came from."""
    out = made
    for i in range(1, size - 1):
        less = F.concat(F.slice("members", 1, i - 1) if i > 1 else F.array().cast("array<bigint>"), F.slice("members", i + 1, size - i))
        out = out.withColumn("less", less).join(prev.select(F.col("members").alias("less")), "less", "left_semi").drop("less")
    return out


def near_pairs(made: DataFrame, nodes: DataFrame, bound: int, metric: str = "l2") -> DataFrame:
    """Keeps sets whose feasible box exists and whose newest pair (x, y) is within the bound."""
    axes = box_axes(nodes)
    open_ = reduce(lambda p, q: p & q, [F.col(f"fl{c}") <= F.col(f"fh{c}") for c in axes])
    side = lambda n: nodes.select(F.col("node").alias(n), *[F.col(f"{k}{c}").alias(f"{n}{k}{c}") for c in axes for k in "lh"])
    met = made.where(open_).join(side("x"), "x").join(side("y"), "y")
    gap = box_gap([F.col(f"xl{c}") for c in axes], [F.col(f"xh{c}") for c in axes], [F.col(f"yl{c}") for c in axes], [F.col(f"yh{c}") for c in axes], metric)
    return met.where(gap <= bound).select("members", *[f"f{k}{c}" for c in axes for k in "lh"])


def lattice_levels(nodes: DataFrame, bound: int, most: int, metric: str = "l2") -> list[DataFrame]:
    """Levels 1..most of the lattice over nodes, with the distance test only."""
    axes = box_axes(nodes)
    reach = int(bound**0.5) + 1 if metric == "l2" else bound
    levels = [singles(nodes, reach)]
    for size in range(2, most + 1):
        made = prefix_join(levels[-1], axes, size)
        if size > 2:
            made = closed_under(made, levels[-1], size)
        levels.append(near_pairs(made, nodes, bound, metric))
    return levels


def pair_matrices(node_terms: DataFrame, pairs: DataFrame, bits: DataFrame, m: int, bound: int, metric: str = "l2") -> DataFrame:
    """(x, y, m0..): bit rows of the compatibility matrix of each pair; bits maps term to bit."""
    axes = box_axes(node_terms)
    own = node_terms.join(bits, "term")
    side = lambda n: own.select(F.col("node").alias(n), F.col("bit").alias(f"{n}b"), *[F.col(f"{k}{c}").alias(f"{n}{k}{c}") for c in axes for k in "lh"])
    met = pairs.join(side("x"), "x").join(side("y"), "y")
    gap = box_gap([F.col(f"xl{c}") for c in axes], [F.col(f"xh{c}") for c in axes], [F.col(f"yl{c}") for c in axes], [F.col(f"yh{c}") for c in axes], metric)
    fits = (F.col("xb") != F.col("yb")) & (gap <= bound)
    row = lambda i: F.bit_or(F.when(fits & (F.col("xb") == i), F.expr("shiftleft(cast(1 AS bigint), yb)")).otherwise(F.lit(0).cast("long"))).alias(f"m{i}")
    return met.groupBy("x", "y").agg(*[row(i) for i in range(m)])


def bool_product(a: list[Column], b: list[Column]) -> list[Column]:
    """Rows of the boolean product of two bit-row matrices."""
    out = []
    for row in a:
        parts = [F.when(row.bitwiseAND(F.lit(1 << j).cast("long")) != 0, b[j]).otherwise(F.lit(0).cast("long")) for j in range(len(b))]
        out.append(reduce(lambda p, q: p.bitwiseOR(q), parts))
    return out


def chain3(pair: DataFrame, triples: DataFrame, m: int) -> DataFrame:
    """(x, y, z, alive): whether the chain matrix of each triple is not zero; pair is the output of pair_matrices."""
    named = lambda p, a, b: pair.select(F.col("x").alias(a), F.col("y").alias(b), *[F.col(f"m{i}").alias(f"{p}{i}") for i in range(m)])
    met = triples.join(named("p", "x", "y"), ["x", "y"]).join(named("q", "y", "z"), ["y", "z"]).join(named("r", "x", "z"), ["x", "z"])
    through = bool_product([F.col(f"p{i}") for i in range(m)], [F.col(f"q{i}") for i in range(m)])
    rows = [t.bitwiseAND(F.col(f"r{i}")) for i, t in enumerate(through)]
    return met.select("x", "y", "z", (reduce(lambda p, q: p.bitwiseOR(q), rows) != 0).alias("alive"))


def grid_leaves(postings: DataFrame, side: int, width: int = 1 << 16) -> tuple[DataFrame, DataFrame]:
    """nodes and node_terms of a fixed tiling: node = cell0 * width + cell1."""
    axes = axes_of(postings)
    node = (F.floor(F.col(axes[0]) / side) * width + F.floor(F.col(axes[1]) / side)).cast("long")
    box = [f(a).alias(f"{k}{a}") for a in axes for k, f in (("l", F.min), ("h", F.max))]
    terms = postings.withColumn("node", node).groupBy("node", "term").agg(F.count(F.lit(1)).alias("cnt"), *box)
    nodes = terms.groupBy("node").agg(F.sum("cnt").alias("cnt"), *[f(f"{k}{a}").alias(f"{k}{a}") for a in axes for k, f in (("l", F.min), ("h", F.max))])
    return nodes, terms

"""Exact closest groups by grid joins, for one query or a batch of them.

A valid upper bound of the diameter comes first: the finest of several grids
with a cell that holds all keywords, then the nearest tuples around each tuple of the rarest keyword (the anchor).
Every group within the bound lies within it of its anchor, so anchors are joined to the other
tuples by grid cell, and groups grow by one keyword at a time with their running diameter.
Near a hot place partial groups would multiply with each keyword; where the counts say so, a beam of the best partial groups
of each anchor gives a bound close to the best diameter first, and the exact growth keeps only what is within that.

Tuples of one keyword at one place can stand for each other, so only the
smallest id is kept (the k smallest for k groups); a hot place is merged before any shuffle.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from closegroups.functions.geometry import cell_of, distance
from closegroups.functions.shared import saved
from closegroups.model import GroupQuery
from closegroups.sources.views import axes_of

GRID_AXES = 4  # projections never lengthen a distance, so a grid over the first axes loses nothing
LEVELS = tuple(4**i for i in range(0, 21))
MANY_GROUPS = 2_000_000  # groups that may grow before a tighter bound is looked for first
BEAM = 16  # partial groups an anchor goes on with, where only a bound is looked for


def query_table(spark: SparkSession, queries: dict[int, GroupQuery]) -> DataFrame:
    return spark.createDataFrame([(q, i, t) for q, query in queries.items() for i, t in enumerate(query.terms)], "query_id long, pos int, term long")


def candidates(postings: DataFrame, terms: DataFrame, k: int = 1) -> DataFrame:
    """(query_id, pos, obj_id, c0..) of all tuples that a query may use, one or k a place."""
    axes = axes_of(postings)
    own = postings.join(terms.select("term").distinct(), "term", "left_semi")
    if k == 1:
        own = own.groupBy("term", *axes).agg(F.min("obj_id").alias("obj_id"))
    else:
        w = Window.partitionBy("term", *axes).orderBy("obj_id")
        own = own.distinct().withColumn("nth", F.row_number().over(w)).where(F.col("nth") <= k).drop("nth")
    return own.join(terms, "term").select("query_id", "pos", "obj_id", *axes)


def cols(prefix: str, axes: list[str]) -> list[Column]:
    return [F.col(f"{prefix}{a}") for a in axes]


def cell_bound(cand: DataFrame, m: int, metric: str = "l2", levels=LEVELS) -> DataFrame:
    """(query_id, bound, ids): diameter and members of a group inside the finest grid cell that holds all keywords."""
    axes = axes_of(cand)
    at = F.explode(F.array(*[F.struct(F.lit(i).alias("level"), *[cell_of(F.col(a), s).alias(f"g{a}") for a in axes[:GRID_AXES]]) for i, s in enumerate(levels)]))
    celled = cand.select("query_id", "pos", at.alias("cell"))
    full = celled.groupBy("query_id", "cell").agg(F.bit_or(F.expr("shiftleft(cast(1 AS bigint), pos)")).alias("mask")).where(F.col("mask") == (1 << m) - 1)
    finest = full.groupBy("query_id").agg(F.min("cell").alias("cell"))
    side = F.element_at(F.array(*[F.lit(s).cast("long") for s in levels]), F.col("cell.level") + 1)
    inside = [cell_of(F.col(a), F.col("side")) == F.col(f"cell.g{a}") for a in axes[:GRID_AXES]]
    mine = cand.join(finest.withColumn("side", side), "query_id").where(reduce(lambda x, y: x & y, inside))
    first = mine.groupBy("query_id", "pos").agg(F.min(F.struct("obj_id", *axes)).alias("o"))
    return witness_of(first, m, axes, metric)


def witness_of(members: DataFrame, m: int, axes: list[str], metric: str, extra: tuple = ()) -> DataFrame:
    """(query_id, *extra, bound, ids) from one member (query_id, *extra, pos, o) a keyword; incomplete groups go."""
    keys = ["query_id", *extra]
    wide = members.groupBy(*keys).agg(*[F.max(F.when(F.col("pos") == i, F.col("o"))).alias(f"m{i}") for i in range(m)]).where(reduce(lambda x, y: x & y, [F.col(f"m{i}").isNotNull() for i in range(m)]))
    points = [[F.col(f"m{i}.{a}") for a in axes] for i in range(m)]
    pairs = [distance(a, b, metric) for i, a in enumerate(points) for b in points[i + 1 :]]
    diameter = F.lit(0).cast("long") if not pairs else pairs[0] if len(pairs) == 1 else F.greatest(*pairs)
    return wide.select(*keys, diameter.alias("bound"), F.array(*[F.col(f"m{i}.obj_id") for i in range(m)]).alias("ids"))


def side_of(bound: Column, metric: str) -> Column:
    """Grid side that is at least the bound's distance."""
    return F.greatest(F.lit(1).cast("long"), (F.ceil(F.sqrt(bound.cast("double"))) + 1).cast("long") if metric == "l2" else bound.cast("long"))


def near_anchors(cand: DataFrame, anchors: DataFrame, bounds: DataFrame, metric: str) -> DataFrame:
    """(query_id, anchor, pos, obj_id, c.., gap) of tuples within the bound of an anchor; anchors has query_id, apos, obj_id, c..

    The anchors, which are fewest, go to the neighbouring cells; the tuples stay in theirs.
    """
    axes = axes_of(cand)
    grid = axes[:GRID_AXES]
    sided = bounds.select("query_id", "bound", side_of(F.col("bound"), metric).alias("side"))
    wide = anchors.join(sided, "query_id").select("query_id", "bound", "apos", F.col("obj_id").alias("anchor"), *[F.col(a).alias(f"a{a}") for a in axes], *[cell_of(F.col(a), F.col("side")).alias(f"h{a}") for a in grid])
    for a in grid:
        wide = wide.withColumn(f"g{a}", F.explode(F.array(*[F.col(f"h{a}") + i for i in (-1, 0, 1)]))).drop(f"h{a}")
    own = cand.join(sided.select("query_id", "side"), "query_id").select("query_id", "pos", "obj_id", *axes, *[cell_of(F.col(a), F.col("side")).alias(f"g{a}") for a in grid])
    met = wide.join(own, ["query_id", *[f"g{a}" for a in grid]])
    gap = distance(cols("a", axes), cols("", axes), metric)
    return met.select("query_id", "apos", "anchor", "bound", *[f"a{a}" for a in axes], "pos", "obj_id", *axes, gap.alias("gap")).where((F.col("gap") <= F.col("bound")) & (F.col("pos") != F.col("apos")))


def nearest(cand: DataFrame, anchors: DataFrame, metric: str = "l2") -> DataFrame:
    """(query_id, anchor, gap, obj_id): the nearest candidate of another keyword to each anchor; ties to the smaller id.

    The radius starts at the cell size that would hold a few candidates if they lay evenly, and doubles for the anchors that
    found none; an anchor is done when a candidate lies within the radius.  anchors: query_id, apos, obj_id, c0...
    """
    axes = axes_of(cand)
    r = cand.agg(F.count(F.lit(1)).alias("n"), *[(F.max(a) - F.min(a)).alias(a) for a in axes]).first()
    if not r.n:
        return anchors.limit(0).select("query_id", F.col("obj_id").alias("anchor"), F.lit(0).cast("long").alias("gap"), "obj_id")
    both = cand.agg(*[F.min(a).alias(f"l{a}") for a in axes], *[F.max(a).alias(f"h{a}") for a in axes]).crossJoin(anchors.agg(*[F.min(a).alias(f"al{a}") for a in axes], *[F.max(a).alias(f"ah{a}") for a in axes])).first()  # two rows of extents
    widest = max(max(both[f"h{a}"], both[f"ah{a}"] or 0) - min(both[f"l{a}"], both[f"al{a}"] or 0) for a in axes)
    radius = max(1, int(max(r[a] for a in axes) / max(1.0, r.n) ** (1 / min(len(axes), GRID_AXES))))
    out, left = None, anchors
    while True:
        reach = radius * radius if metric == "l2" else radius
        bounds = left.select("query_id").distinct().withColumn("bound", F.lit(reach).cast("long"))
        near = near_anchors(cand, left, bounds, metric).groupBy("query_id", "anchor").agg(F.min(F.struct("gap", "obj_id")).alias("o")).select("query_id", "anchor", "o.gap", "o.obj_id")
        near = saved(near, "nearest")
        out = near if out is None else out.unionByName(near)
        if radius > widest * (len(axes) if metric != "linf" else 1):  # all candidates were met
            return out
        left = saved(left.join(near.select("query_id", F.col("anchor").alias("obj_id")), ["query_id", "obj_id"], "left_anti"), "left")
        if not left.limit(1).count():
            return out
        radius *= 4


def rarest(cand: DataFrame) -> DataFrame:
    """(query_id, apos): the keyword with the fewest tuples."""
    return cand.groupBy("query_id", "pos").agg(F.count(F.lit(1)).alias("n")).groupBy("query_id").agg(F.min_by("pos", F.struct("n", "pos")).alias("apos"))


def anchor_bound(near: DataFrame, m: int, axes: list[str], metric: str, k: int = 1) -> DataFrame:
    """(query_id, bound, ids): the best of the anchors' nearest tuples, or the k-th best; at most twice the optimum for k = 1."""
    first = near.groupBy("query_id", "anchor", *[f"a{a}" for a in axes], "apos", "pos").agg(F.min(F.struct("gap", "obj_id", *axes)).alias("o"))
    own = first.groupBy("query_id", "anchor", "apos").agg(F.first(F.struct(F.col("anchor").alias("obj_id"), *[F.col(f"a{a}").alias(a) for a in axes])).alias("o")).select("query_id", "anchor", F.col("apos").alias("pos"), "o")
    rest = first.select("query_id", "anchor", "pos", F.struct("o.obj_id", *[F.col(f"o.{a}").alias(a) for a in axes]).alias("o"))
    groups = witness_of(rest.unionByName(own), m, axes, metric, ("anchor",))
    if k == 1:
        return groups.groupBy("query_id").agg(F.min(F.struct("bound", "ids")).alias("g")).select("query_id", "g.bound", "g.ids")
    nth = F.row_number().over(Window.partitionBy("query_id").orderBy("bound", "ids"))
    return groups.withColumn("nth", nth).where(F.col("nth") == k).select("query_id", "bound", "ids")


def extent_bound(cand: DataFrame, metric: str) -> DataFrame:
    """(query_id, bound, ids null): the diameter of each query's bounding box; always valid."""
    axes = axes_of(cand)
    lo_hi = cand.groupBy("query_id").agg(*[F.min(a).alias(f"l{a}") for a in axes], *[F.max(a).alias(f"h{a}") for a in axes])
    return lo_hi.select("query_id", distance(cols("h", axes), cols("l", axes), metric).alias("bound"), F.lit(None).cast("array<long>").alias("ids"))


def crowded_bound(cand: DataFrame, metric: str, m: int, k: int) -> DataFrame:
    """(query_id, bound, ids null): the diameter of the box of the tuples in the finest grid cell that holds at least k groups; valid for the k-th best."""
    axes = axes_of(cand)
    at = F.explode(F.array(*[F.struct(F.lit(i).alias("level"), *[cell_of(F.col(a), s).alias(f"g{a}") for a in axes[:GRID_AXES]]) for i, s in enumerate(LEVELS)]))
    box = [f(a).alias(f"{n}{a}") for a in axes for n, f in (("l", F.min), ("h", F.max))]
    per = cand.select("query_id", "pos", *axes, at.alias("cell")).groupBy("query_id", "cell", "pos").agg(F.count(F.lit(1)).alias("n"), *box)
    whole = [f(f"{n}{a}").alias(f"{n}{a}") for a in axes for n, f in (("l", F.min), ("h", F.max))]
    full = per.groupBy("query_id", "cell").agg(F.count(F.lit(1)).alias("held"), F.sum(F.log("n")).alias("groups"), *whole).where((F.col("held") == m) & (F.col("groups") >= math.log(k) + 1e-9))
    width = distance(cols("h", axes), cols("l", axes), metric)
    finest = full.groupBy("query_id").agg(F.min(F.struct(F.col("cell.level").alias("level"), width.alias("bound"))).alias("g"))
    return finest.select("query_id", "g.bound", F.lit(None).cast("array<long>").alias("ids"))


def initial_bound(cand: DataFrame, m: int, metric: str = "l2", how: str = "anchor", k: int = 1, share: float = 0.1) -> DataFrame:
    """(query_id, bound, ids): a valid upper bound of the (k-th) best diameter with the group that shows it.

    how: none (the extent), cell, anchor (refines the cell's bound), sample (anchor over a sample of the anchors).
    """
    if how == "none":
        return extent_bound(cand, metric)
    if how == "cell" and k == 1:
        return cell_bound(cand, m, metric)
    axes = axes_of(cand)
    if k > 1:
        wide = extent_bound(cand, metric).unionByName(crowded_bound(cand, metric, m, k))
        start = wide.groupBy("query_id").agg(F.min("bound").alias("bound")).withColumn("ids", F.lit(None).cast("array<long>"))
    else:
        start = cell_bound(cand, m, metric)
    start = saved(start, "start")  # a row a query, used twice
    anchors = cand.join(rarest(cand), "query_id").where(F.col("pos") == F.col("apos")).drop("pos")
    if how == "sample":
        anchors = anchors.where(F.pmod(F.xxhash64("obj_id"), F.lit(1000)) < int(1000 * share))
    found = anchor_bound(near_anchors(cand, anchors, start, metric), m, axes, metric, k)
    both = start.unionByName(found)
    return both.groupBy("query_id").agg(F.min(F.struct("bound", "ids")).alias("g")).select("query_id", "g.bound", "g.ids")


def most_groups(near: DataFrame) -> float:
    """At most how many groups can grow: the sum over the anchors of the product of their near tuples by keyword."""
    per = near.groupBy("query_id", "anchor", "pos").agg(F.count(F.lit(1)).alias("n"))
    each = per.groupBy("query_id", "anchor").agg(F.sum(F.log("n")).alias("l"))
    return each.agg(F.sum(F.exp(F.least("l", F.lit(600.0)))).alias("n")).first().n or 0.0


def tightened(bounds: DataFrame, groups: DataFrame, k: int) -> DataFrame:
    """bounds, lowered to the k-th best of the given groups where that is less."""
    nth = F.row_number().over(Window.partitionBy("query_id").orderBy("d", "ids"))
    found = groups.withColumn("nth", nth).where(F.col("nth") <= k).where(F.col("nth") == k)
    both = bounds.select("query_id", "bound", "ids").unionByName(found.select("query_id", F.col("d").alias("bound"), "ids"))
    return both.groupBy("query_id").agg(F.min(F.struct("bound", "ids")).alias("g")).select("query_id", "g.bound", "g.ids")


def grow(near: DataFrame, anchors: DataFrame, bounds: DataFrame, m: int, axes: list[str], metric: str, beam: int | None = None) -> DataFrame:
    """(query_id, d, ids): all groups within the bound, grown from each anchor keyword by keyword.

    beam: go on with this many partial groups of an anchor only, for groups that are good but perhaps not the best.
    """
    limit = bounds.select("query_id", F.col("bound").alias("limit"))
    kept = near.join(limit, "query_id").where(F.col("gap") <= F.col("limit"))
    turn = F.when(F.col("pos") > F.col("apos"), F.col("pos")).otherwise(F.col("pos") + 1)  # 1..m-1, the anchor being 0
    kept = kept.withColumn("turn", turn)
    groups = anchors.join(limit, "query_id").select("query_id", "apos", "limit", F.col("obj_id").alias("i0"), *[F.col(a).alias(f"p0{a}") for a in axes], F.lit(0).cast("long").alias("d"))
    for t in range(1, m):
        step = kept.where(F.col("turn") == t).select("query_id", F.col("anchor").alias("i0"), F.col("obj_id").alias(f"i{t}"), *[F.col(a).alias(f"p{t}{a}") for a in axes], "gap")
        gaps = [distance([F.col(f"p{j}{a}") for a in axes], [F.col(f"p{t}{a}") for a in axes], metric) for j in range(1, t)]
        groups = groups.join(step, ["query_id", "i0"]).withColumn("d", F.greatest("d", "gap", *gaps)).drop("gap").where(F.col("d") <= F.col("limit"))
        if beam is not None:
            nth = F.row_number().over(Window.partitionBy("query_id", "i0").orderBy("d", *[f"i{j}" for j in range(1, t + 1)]))
            groups = groups.withColumn("nth", nth).where(F.col("nth") <= beam).drop("nth")
    ids = [F.col(f"i{t}") for t in range(m)]
    # Back from turns to the order of the query's terms.
    order = F.array(*[F.element_at(F.array(*ids), F.when(F.lit(p) == F.col("apos"), 1).when(F.lit(p) > F.col("apos"), p + 1).otherwise(p + 2)) for p in range(m)])
    return groups.select("query_id", "d", order.alias("ids"))


def close_bound(cand: DataFrame, start: DataFrame, m: int, metric: str) -> DataFrame:
    """(query_id, bound, ids): the bounds, lowered by a beam of each anchor's best partial groups to near the best diameter."""
    if m < 3:
        return start
    anchors = saved(cand.join(rarest(cand), "query_id").where(F.col("pos") == F.col("apos")).drop("pos"), "anchors")
    near = saved(near_anchors(cand, anchors, start, metric), "near")
    return saved(tightened(start, grow(near, anchors, start, m, axes_of(cand), metric, BEAM), 1), "tightened")


def best_of(groups: DataFrame, k: int = 1) -> DataFrame:
    """(query_id, rank, d, ids): the k smallest by diameter, then ids."""
    if k == 1:
        return groups.groupBy("query_id").agg(F.min(F.struct("d", "ids")).alias("g")).select("query_id", F.lit(1).alias("rank"), "g.d", "g.ids")
    w = Window.partitionBy("query_id").orderBy("d", "ids")
    return groups.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "d", "ids")


def closest_groups(postings: DataFrame, terms: DataFrame, m: int, metric: str = "l2", k: int = 1, how: str = "anchor") -> DataFrame:
    """(query_id, rank, d, ids) for a batch of queries of m keywords each; terms is (query_id, pos, term).

    A query with a keyword that occurs nowhere has no row.
    """
    axes = axes_of(postings)
    cand = saved(candidates(postings, terms, k), "candidates")
    if m == 1:
        return best_of(cand.select("query_id", F.lit(0).cast("long").alias("d"), F.array("obj_id").alias("ids")), k)
    start = saved(initial_bound(cand, m, metric, how, k), "bound")
    anchors = saved(cand.join(rarest(cand), "query_id").where(F.col("pos") == F.col("apos")).drop("pos"), "anchors")
    near = saved(near_anchors(cand, anchors, start, metric), "near")
    if m > 2 and most_groups(near) > MANY_GROUPS:  # a bound near the best first, so that few partial groups pass it
        start = saved(tightened(start, grow(near, anchors, start, m, axes, metric, max(BEAM, k)), k), "tightened")
    return best_of(grow(near, anchors, start, m, axes, metric), k)


def closest_group(postings: DataFrame, query: GroupQuery, how: str = "anchor") -> DataFrame:
    terms = query_table(postings.sparkSession, {0: query})
    return closest_groups(postings, terms, query.m, query.metric, query.k, how)

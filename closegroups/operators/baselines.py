"""Baselines: nested loops over inverted lists, and a multiway join of per-keyword trees."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closegroups.functions.geometry import box_gap, cell_of, distance
from closegroups.functions.shared import saved
from closegroups.model import GroupQuery
from closegroups.operators.grid import best_of, candidates, initial_bound, query_table
from closegroups.plans.index import tiled
from closegroups.sources.views import axes_of


def list_sizes(postings: DataFrame, query: GroupQuery) -> dict:
    """Tuples of each query keyword."""
    rows = postings.where(F.col("term").isin(*query.terms)).groupBy("term").agg(F.count(F.lit(1)).alias("n")).collect()
    return {t: 0 for t in query.terms} | {r.term: r.n for r in rows}


def combinations(sizes: dict) -> int:
    return reduce(lambda a, b: a * b, sizes.values(), 1)


def nested_loop(postings: DataFrame, query: GroupQuery, budget: int | None = None) -> DataFrame:
    """(query_id, rank, d, ids) from loops over the m lists, in which a partial group ends once it is wider than a group that is known.

    budget: refuse more combinations of the lists than this.
    """
    if budget is not None and (n := combinations(list_sizes(postings, query))) > budget:
        raise ValueError(f"{n} combinations, over the budget of {budget}")
    axes, groups = axes_of(postings), None
    # Tuples of one keyword at one place stand for each other; the smallest ids do.
    cand = saved(candidates(postings, query_table(postings.sparkSession, {0: query}), query.k), "candidates")
    limit = None
    if query.m > 1:
        head = initial_bound(cand, query.m, query.metric, "cell" if query.k == 1 else "anchor", query.k).first()
        limit = head.bound if head else None
    for i in range(query.m):
        own = cand.where(F.col("pos") == i).select(F.col("obj_id").alias(f"i{i}"), *[F.col(a).alias(f"p{i}{a}") for a in axes])
        if groups is None:
            groups = own.withColumn("d", F.lit(0).cast("long"))
            continue
        gaps = [distance([F.col(f"p{j}{a}") for a in axes], [F.col(f"p{i}{a}") for a in axes], query.metric) for j in range(i)]
        groups = groups.crossJoin(own).withColumn("d", F.greatest("d", *gaps))
        if limit is not None:
            groups = groups.where(F.col("d") <= limit)
    ids = F.array(*[F.col(f"i{i}") for i in range(query.m)])
    top = groups.select("d", ids.alias("ids")).orderBy("d", "ids").limit(query.k)
    return best_of(top.select(F.lit(0).cast("long").alias("query_id"), "d", "ids"), query.k)


# --- multiway join ----------------------------------------------------------------------------------------------


def keyword_trees(cand: DataFrame, leaf: int = 30, fanout: int = 30) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Per keyword: tuples with their leaf, leaf boxes with their parent, parent boxes."""
    axes = axes_of(cand)
    own = saved(tiled(cand, leaf, by="pos", fanout=fanout), "keyword-leaves")
    box = [f(a).alias(f"{n}{a}") for a in axes for n, f in (("l", F.min), ("h", F.max))]
    leaves = saved(own.groupBy("pos", "leaf", "parent").agg(*box), "keyword-boxes")
    parents = leaves.groupBy("pos", F.col("parent").alias("leaf")).agg(*[f(f"{n}{a}").alias(f"{n}{a}") for a in axes for n, f in (("l", F.min), ("h", F.max))])
    return own, leaves, parents


def join_boxes(boxes: DataFrame, order: list[int], axes: list[str], bound: int, metric: str, within: DataFrame | None = None) -> DataFrame:
    """Combinations of one box a keyword, all pairs within the bound: b0.. in `order`, smallest list first.

    The first box and the intersection of the grown boxes (the feasible box) steer each next join, an equi-join on grid cells.
    within: combinations of parents that the boxes must belong to.
    """
    reach = int(bound**0.5) + 1 if metric == "l2" else int(bound)
    wide = boxes.agg(*[F.max(F.col(f"h{a}") - F.col(f"l{a}")).alias(a) for a in axes]).first()
    side = max(1, reach + max((wide[a] or 0) for a in axes))
    grid = axes[:2]
    found = None
    for i, pos in enumerate(order):
        own = boxes.where(F.col("pos") == pos).select(F.col("leaf").alias(f"b{i}"), *([F.col("parent").alias(f"u{i}")] if within is not None else []), *[F.col(f"{n}{a}").alias(f"{n}{i}{a}") for a in axes for n in "lh"])
        if found is None:
            found = own if within is None else own.join(within.select("u0").distinct(), "u0", "left_semi")
            found = found.select("*", *[(F.col(f"l0{a}") - reach).alias(f"fl{a}") for a in axes], *[(F.col(f"h0{a}") + reach).alias(f"fh{a}") for a in axes], *[cell_of(F.col(f"l0{a}"), side).alias(f"k{a}") for a in grid])
            continue
        for a in grid:  # lower corners of two boxes within reach lie in one cell or neighbours
            own = own.withColumn(f"k{a}", F.explode(F.array(*[cell_of(F.col(f"l{i}{a}"), side) + s for s in (-1, 0, 1)])))
        touches = [(F.col(f"l{i}{a}") <= F.col(f"fh{a}")) & (F.col(f"h{i}{a}") >= F.col(f"fl{a}")) for a in axes]
        gaps = [box_gap([F.col(f"l{j}{a}") for a in axes], [F.col(f"h{j}{a}") for a in axes], [F.col(f"l{i}{a}") for a in axes], [F.col(f"h{i}{a}") for a in axes], metric) <= bound for j in range(i)]
        found = found.join(own, [f"k{a}" for a in grid]).where(reduce(lambda x, y: x & y, touches + gaps))
        for a in axes:
            found = found.withColumn(f"fl{a}", F.greatest(f"fl{a}", F.col(f"l{i}{a}") - reach)).withColumn(f"fh{a}", F.least(f"fh{a}", F.col(f"h{i}{a}") + reach))
        if within is not None:
            found = found.join(within.select(*[f"u{j}" for j in range(i + 1)]).distinct(), [f"u{j}" for j in range(i + 1)], "left_semi")
    return found


def multiway(postings: DataFrame, query: GroupQuery, topdown: bool = False, leaf: int = 30, how: str = "anchor") -> DataFrame:
    """(query_id, rank, d, ids) by joining leaf boxes of the m keyword trees, then their tuples; distance test only.

    topdown first joins the parents' boxes, and leaves only below parents that joined.
    """
    axes, m, metric = axes_of(postings), query.m, query.metric
    cand = saved(candidates(postings, query_table(postings.sparkSession, {0: query}), query.k), "candidates")
    if m == 1:
        return best_of(cand.select("query_id", F.lit(0).cast("long").alias("d"), F.array("obj_id").alias("ids")), query.k)
    start = saved(initial_bound(cand, m, metric, how, query.k), "bound")
    head = start.first()
    if head is None:
        return best_of(start.select("query_id", F.col("bound").alias("d"), "ids"), query.k)
    bound = head.bound
    own, leaves, parents = keyword_trees(cand, leaf)
    sizes = {r.pos: r.n for r in own.groupBy("pos").agg(F.count(F.lit(1)).alias("n")).collect()}
    order = sorted(range(m), key=lambda p: (sizes.get(p, 0), p))
    within = None
    if topdown:
        within = join_boxes(parents, order, axes, bound, metric).select(*[F.col(f"b{i}").alias(f"u{i}") for i in range(m)])
    feasible = [f"f{k}{a}" for a in axes for k in "lh"]
    sets = saved(join_boxes(leaves, order, axes, bound, metric, within).select(*[f"b{i}" for i in range(m)], *feasible), "windows")
    groups = sets.withColumn("d", F.lit(0).cast("long"))
    for i, pos in enumerate(order):
        tuples = own.where(F.col("pos") == pos).select(F.col("leaf").alias(f"b{i}"), F.col("obj_id").alias(f"i{pos}"), *[F.col(a).alias(f"p{i}{a}") for a in axes])
        inside = [F.col(f"p{i}{a}").between(F.col(f"fl{a}"), F.col(f"fh{a}")) for a in axes]  # tuples outside the feasible box are in no group
        groups = groups.join(tuples, f"b{i}").where(reduce(lambda x, y: x & y, inside))
        gaps = [distance([F.col(f"p{j}{a}") for a in axes], [F.col(f"p{i}{a}") for a in axes], metric) for j in range(i)]
        if gaps:
            groups = groups.withColumn("d", F.greatest("d", *gaps)).where(F.col("d") <= bound)
    found = groups.select(F.lit(0).cast("long").alias("query_id"), "d", F.array(*[F.col(f"i{p}") for p in range(m)]).alias("ids"))
    return best_of(found, query.k)

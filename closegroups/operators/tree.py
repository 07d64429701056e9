"""Search over the keyword-summary tree: level by level, or best sets first.

A frontier of node sets descends one level a round: its sets join the
summaries of their children (only the rows of the query's keywords are read),
and each set is expanded on its own by the lattice kernels.  At the leaves the
tuples of each set that lie in its feasible box are solved by branch and bound.  One query and a batch use one plan; query_id is part of every key.

order "level" keeps the first threshold through the descent; "best_first" lowers it between waves of leaf sets; "falling" first takes
the most promising sets of each level down to the leaves, and the rest of every level then meets the threshold that this gave.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from closegroups.functions.shared import saved
from closegroups.model import GroupQuery
from closegroups.operators.grid import best_of, candidates, close_bound, initial_bound, query_table
from closegroups.operators.lattice import Child, Rules, expand, solve
from closegroups.plans.index import Index

FRONTIER = "query_id long, delta long, members array<long>, lb double, lo array<double>, hi array<double>, read long, made long, subset long, distance long, keyword long, kept long"


@dataclass
class SearchStats:
    """What a search did: per level, sets before and after and summary rows read; leaf sets, their tuples, and thresholds on the way (of the widest query)."""

    levels: list[dict] = field(default_factory=list)
    thresholds: list[int] = field(default_factory=list)
    leaf_sets: int = 0
    tuples_read: int = 0
    waves: int = 0


def expand_level(frontier: DataFrame, index: Index, level: int, terms: DataFrame, m: int, metric: str, checks: str, keyword_check: str, how: str, max_sets: int | None) -> DataFrame:
    """FRONTIER of the next level: the covering child sets of each set."""
    axes = index.axes
    own = frontier.select("query_id", "delta", "members", F.xxhash64("query_id", "members").alias("set_id"))
    parts = own.select("query_id", "set_id", "delta", "members", F.explode("members").alias("parent"))
    summaries = index.node_terms.where(F.col("level") == level).select("node", "parent", "term", *[f"{k}{a}" for a in axes for k in "lh"]).join(terms, "term")
    rows = parts.join(summaries, ["query_id", "parent"]).select("query_id", "set_id", "delta", "members", "parent", "node", "pos", F.array(*[f"l{a}" for a in axes]).alias("lo"), F.array(*[f"h{a}" for a in axes]).alias("hi"))

    def kernel(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        delta = int(pdf["delta"].iloc[0])
        rules = Rules(m, delta, metric, checks, keyword_check)
        boxes: dict[int, dict[int, dict]] = {int(p): {} for p in pdf["members"].iloc[0]}
        for parent, node, pos, lo, hi in zip(pdf["parent"], pdf["node"], pdf["pos"], pdf["lo"], pdf["hi"], strict=True):
            boxes[int(parent)].setdefault(int(node), {})[int(pos)] = (tuple(map(int, lo)), tuple(map(int, hi)))
        lists = [[Child(n, b) for n, b in sorted(own.items())] for own in boxes.values()]
        found = expand(lists, rules, how)
        if max_sets is not None and len(found) > max_sets:
            raise ValueError(f"{len(found)} child sets of one set, over {max_sets}")
        c = rules.counts
        own_gap = lambda s: max((rules.gap((a.lo, a.hi), (b.lo, b.hi)) for a in s.members for b in s.members), default=0)
        out = [(key[0], delta, list(s.ids), float(own_gap(s)), [float(x) for x in s.feasible[0]], [float(x) for x in s.feasible[1]], 0, 0, 0, 0, 0, 0) for s in found]
        out.append((key[0], delta, [], -1.0, [], [], len(pdf), c["made"], c["subset"], c["distance"], c["keyword"], c["kept"]))  # counters of this set
        return pd.DataFrame(out, columns=[x.split()[0] for x in FRONTIER.split(", ")])

    return rows.groupBy("query_id", "set_id").applyInPandas(kernel, FRONTIER)


def solve_leaves(frontier: DataFrame, index: Index, terms: DataFrame, m: int, metric: str, seen: Observation | None = None) -> DataFrame:
    """(query_id, d, ids): the best group of each leaf set within its delta.

    Where the frontier has lo and hi, tuples outside that box are skipped: a group's tuples all lie within reach of every leaf of its set.
    """
    axes = index.axes
    box = [c for c in ("lo", "hi") if c in frontier.columns]
    own = frontier.select("query_id", "delta", *box, F.size("members").alias("leaves"), F.xxhash64("query_id", "members").alias("set_id"), F.explode("members").alias("leaf"))
    # Tuples of one keyword at one place stand for each other; the smallest id does.
    places = index.tuples.join(terms, "term").groupBy("query_id", "leaf", "pos", *axes).agg(F.min("obj_id").alias("obj_id"))
    met = own.join(places, ["query_id", "leaf"])
    if box:
        slack = 1e-6 * (1 + F.sqrt(F.col("delta").cast("double")))
        met = met.where(reduce(lambda x, y: x & y, [(F.col(a) >= F.col("lo")[i] - slack) & (F.col(a) <= F.col("hi")[i] + slack) for i, a in enumerate(axes)]))
    rows = met.select("query_id", "set_id", "delta", "leaves", "leaf", "pos", "obj_id", F.array(*axes).alias("p"))
    if seen is not None:
        rows = rows.observe(seen, F.count(F.lit(1)).alias("n"))

    def kernel(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        tuples = [(int(k), int(leaf), int(o), tuple(map(int, p))) for k, leaf, o, p in zip(pdf["pos"], pdf["leaf"], pdf["obj_id"], pdf["p"], strict=True)]
        got = solve(tuples, m, int(pdf["delta"].iloc[0]), metric, int(pdf["leaves"].iloc[0]))
        return pd.DataFrame([(key[0], int(got[0]), list(got[1]))] if got else [], columns=["query_id", "d", "ids"])

    return rows.groupBy("query_id", "set_id").applyInPandas(kernel, "query_id long, d long, ids array<long>")


def search(index: Index, queries: dict[int, GroupQuery], checks: str = "both", keyword_check: str = "matrix", cross: str = "product", how: str = "anchor", order: str = "level", wave: int = 64, max_sets: int | None = None, stats: SearchStats | None = None) -> DataFrame:
    """(query_id, rank, d, ids) for queries of one size and metric, k = 1."""
    stats = stats if stats is not None else SearchStats()
    (m,), (metric,) = {q.m for q in queries.values()}, {q.metric for q in queries.values()}
    if any(q.k != 1 for q in queries.values()):
        raise ValueError("the tree finds one group; use the grid for k > 1")
    spark = index.tuples.sparkSession
    terms = query_table(spark, queries)
    cand = saved(candidates(index.tuples.drop("leaf"), terms), "candidates")
    if m == 1:
        return best_of(cand.select("query_id", F.lit(0).cast("long").alias("d"), F.array("obj_id").alias("ids")))
    bound = saved(initial_bound(cand, m, metric, how), "bound")
    if how == "anchor" and checks == "none":  # up to twice the best; without checks leaf sets multiply with it
        bound = close_bound(cand, bound, m, metric)
    has_all = cand.groupBy("query_id").agg(F.count_distinct("pos").alias("n")).where(F.col("n") == m).select("query_id")
    top = index.nodes.where(F.col("level") == index.levels - 1).select("node")
    everywhere = lambda x: F.array_repeat(F.lit(float(x)), len(index.axes))
    root = bound.join(has_all, "query_id").crossJoin(top).select("query_id", F.col("bound").alias("delta"), F.array("node").alias("members"), F.lit(0.0).alias("lb"), everywhere("-inf").alias("lo"), everywhere("inf").alias("hi"))
    witness = bound.where(F.col("ids").isNotNull()).select("query_id", F.col("bound").alias("d"), "ids")
    lowest = index.levels - 2  # of the root's children

    def down(frontier: DataFrame, level: int) -> DataFrame:
        """The frontier's child sets on a level."""
        rows = saved(expand_level(frontier, index, level, terms, m, metric, checks, keyword_check, cross, max_sets), "frontier")
        r = rows.agg(*[F.sum(c).alias(c) for c in ("read", "made", "subset", "distance", "keyword", "kept")], F.sum((F.col("lb") >= 0).cast("long")).alias("sets")).first()
        stats.levels.append({"level": level} | {k: v or 0 for k, v in r.asDict().items()})
        return rows.where("lb >= 0").select(*SETS)

    def solved(frontier: DataFrame, best: DataFrame) -> DataFrame:
        """The best group so far, after the leaf sets of the frontier."""
        seen = Observation()
        out = saved(best_of(solve_leaves(frontier, index, terms, m, metric, seen).unionByName(best)).select("query_id", "d", "ids"), "best")
        stats.tuples_read += seen.get["n"]
        stats.leaf_sets += frontier.count()
        stats.thresholds.append(out.agg(F.max("d").alias("d")).first().d)
        return out

    if order == "falling":
        return best_of(falling(saved(root, "frontier"), witness, lowest, wave, down, solved))
    frontier = saved(root, "frontier") if lowest < 0 else root
    for level in range(lowest, -1, -1):
        frontier = down(frontier, level)
    if order == "level":
        return best_of(solved(frontier, witness))
    if order != "best_first":
        raise ValueError(order)
    # Waves of the sets with the lowest lower bounds; each wave's result lowers the threshold of the rest. Each is twice the last, so that waves stay few.
    best, rest = witness, frontier
    while True:
        rest = saved(lowered(rest, best), "rest")
        first = saved(rest.orderBy("lb", "query_id", "members").limit(wave), "wave")
        if not first.limit(1).count():
            return best_of(best)
        stats.waves += 1
        wave *= 2
        best = solved(first, best)
        rest = rest.join(first.select("query_id", "members"), ["query_id", "members"], "left_anti")


SETS = ("query_id", "delta", "members", "lb", "lo", "hi")


def lowered(frontier: DataFrame, best: DataFrame) -> DataFrame:
    """The sets of the frontier that may still beat the best groups so far, with these as their threshold."""
    now = best.groupBy("query_id").agg(F.min("d").alias("now"))
    delta = F.least("delta", F.coalesce("now", "delta"))
    return frontier.join(now, "query_id", "left").withColumn("delta", delta).where(F.col("lb") <= F.col("delta")).select(*SETS)


def falling(root: DataFrame, witness: DataFrame, lowest: int, wave: int, down: Callable, solved: Callable) -> DataFrame:
    """(query_id, d, ids): one descent of each query's `wave` most promising sets, then all others level by level under the threshold found."""
    first, rest = root, {}
    nth = F.row_number().over(Window.partitionBy("query_id").orderBy("lb", "members"))
    for level in range(lowest, -1, -1):
        ranked = saved(down(first, level).withColumn("nth", nth), "ranked")
        first, rest[level] = ranked.where(F.col("nth") <= wave).select(*SETS), ranked.where(F.col("nth") > wave).select(*SETS)
    best = solved(first, witness)
    if lowest < 0:
        return best
    frontier = lowered(rest[lowest], best)
    for level in range(lowest - 1, -1, -1):
        frontier = lowered(down(frontier, level).unionByName(rest[level]), best)
    return solved(saved(frontier, "frontier"), best)

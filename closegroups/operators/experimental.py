"""Directions that the paper names as future work: graphs, hybrid indexes, keyword grouping."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closegroups.functions.shared import saved
from closegroups.model import GroupQuery
from closegroups.operators import grid, tree
from closegroups.plans.index import Index, build_index


def hop_counts(edges: DataFrame, landmarks: list[int], depth: int = 6) -> DataFrame:
    """(node, landmark, hops) up to a depth, by breadth-first rounds over undirected edges (a, b)."""
    return reach_of(edges, edges.sparkSession.createDataFrame([(x,) for x in landmarks], "node long"), depth)


def reach_of(edges: DataFrame, starts: DataFrame, depth: int) -> DataFrame:
    """hop_counts from a table of nodes."""
    both = saved(edges.select("a", "b").union(edges.select(F.col("b"), F.col("a"))).distinct(), "edges")
    seen = saved(starts.select("node", F.col("node").alias("landmark"), F.lit(0).alias("hops")), "starts")
    front = seen
    for hops in range(1, depth + 1):
        step = front.join(both, front["node"] == both["a"]).select(F.col("b").alias("node"), "landmark").distinct()
        front = saved(step.join(seen, ["node", "landmark"], "left_anti").withColumn("hops", F.lit(hops)), "front")
        if not front.limit(1).count():
            break
        seen = seen.unionByName(front)
    return seen


def landmark_axes(edges: DataFrame, landmarks: list[int], depth: int = 6) -> DataFrame:
    """(obj_id, c0..): hops to each landmark as axes; their linf distance never exceeds the hop distance."""
    far = hop_counts(edges, landmarks, depth)
    return far.groupBy(F.col("node").alias("obj_id")).agg(*[F.coalesce(F.min(F.when(F.col("landmark") == x, F.col("hops"))), F.lit(depth + 1)).cast("long").alias(f"c{i}") for i, x in enumerate(landmarks)])


def graph_groups(edges: DataFrame, node_terms: DataFrame, landmarks: list[int], query: GroupQuery, depth: int = 6, k: int = 50) -> DataFrame:
    """(d, ids): keyword groups of smallest hop diameter among the k closest by landmark distance, verified by search in the graph.

    Nodes that no landmark reaches count as depth + 1 hops away from all of them.  As they share one place and may fill the k groups,
    the k closest groups without them are verified too.
    Exact where the k-th landmark distance over all nodes is not below the best verified diameter, and that is within the depth; this is reported as `certain`.
    """
    axes = saved(landmark_axes(edges, landmarks, depth), "axes")
    names = [f"c{i}" for i in range(len(landmarks))]
    linf = GroupQuery(query.terms, "linf", k)
    reached = node_terms.join(axes, "obj_id")
    unreached = node_terms.where(F.col("term").isin(*query.terms)).join(axes, "obj_id", "left_anti")
    near = grid.closest_group(reached, linf).select("rank", "d", "ids", F.lit(False).alias("full"))
    if unreached.limit(1).count():
        placed = saved(node_terms.join(axes, "obj_id", "left").select(*node_terms.columns, *[F.coalesce(c, F.lit(depth + 1)).cast("long").alias(c) for c in names]), "placed")
        near = near.withColumn("rank", F.col("rank") + k).unionByName(grid.closest_group(placed, linf).select("rank", "d", "ids", F.lit(True).alias("full")))
    else:
        near = near.withColumn("full", F.lit(True))
    near = saved(near, "graph-groups")
    members = near.select("rank", F.posexplode("ids").alias("pos", "node"))
    starts = [r.node for r in members.select("node").distinct().collect()]  # at most k * m nodes
    far = hop_counts(edges, starts, depth)
    pairs = members.alias("x").join(members.alias("y"), (F.col("x.rank") == F.col("y.rank")) & (F.col("x.pos") < F.col("y.pos"))).select("x.rank", F.col("x.node").alias("landmark"), F.col("y.node").alias("node"))
    hops = pairs.join(far, ["landmark", "node"], "left").groupBy("rank").agg(F.max(F.coalesce("hops", F.lit(depth + 1))).alias("hops"))
    best = hops.join(near, "rank").agg(F.min(F.struct("hops", "ids")).alias("g"), F.max(F.when(F.col("full"), F.col("d"))).alias("reach"), F.count_if("full").alias("n"))
    return best.where("g IS NOT NULL").select(F.col("g.hops").cast("long").alias("d"), "g.ids", ((F.col("g.hops") <= depth) & ((F.col("reach") >= F.col("g.hops")) | (F.col("n") < k))).alias("certain"))


def hop_groups(edges: DataFrame, node_terms: DataFrame, query: GroupQuery, most: int) -> DataFrame:
    """(d, ids): all keyword groups of hop diameter up to `most`, grown from the nodes of the rarest keyword through their neighbourhoods."""
    asked = node_terms.sparkSession.createDataFrame([(i, t) for i, t in enumerate(query.terms)], "pos int, term long")
    own = saved(node_terms.join(asked, "term").select("obj_id", "pos").distinct(), "asked")
    sizes = {r.pos: r.n for r in own.groupBy("pos").agg(F.count(F.lit(1)).alias("n")).collect()}  # m rows
    order = sorted(range(query.m), key=lambda i: (sizes.get(i, 0), i))
    near = saved(reach_of(edges, own.where(F.col("pos").isin(*order[:-1])).select(F.col("obj_id").alias("node")).distinct(), most), "hops")
    groups = own.where(F.col("pos") == order[0]).select(F.col("obj_id").alias(f"i{order[0]}"), F.lit(0).alias("d"))
    for n, pos in enumerate(order[1:], 1):
        # Members within reach of the first, then of each other one.
        of = lambda j, end: near.select(F.col("landmark").alias(f"i{order[j]}"), F.col("node").alias(end), F.col("hops").alias(f"h{j}"))
        mine = own.where(F.col("pos") == pos).select(F.col("obj_id").alias(f"i{pos}"))
        groups = groups.join(of(0, f"i{pos}").join(mine, f"i{pos}"), f"i{order[0]}")
        for j in range(1, n):
            groups = groups.join(of(j, f"i{pos}"), [f"i{order[j]}", f"i{pos}"])
        groups = groups.withColumn("d", F.greatest("d", *[F.col(f"h{j}") for j in range(n)])).drop(*[f"h{j}" for j in range(n)])
    return groups.select(F.col("d").cast("long").alias("d"), F.array(*[F.col(f"i{i}") for i in range(query.m)]).alias("ids"))


def graph_search(edges: DataFrame, node_terms: DataFrame, landmarks: list[int], query: GroupQuery, depth: int = 6, k: int = 50) -> DataFrame:
    """(d, ids, certain): graph_groups, made exact.

    Where the landmarks leave it open, all groups that are closer than the one found are looked for in the graph itself; none there makes the found one certain.
    No group within the depth: no rows.
    """
    found = saved(graph_groups(edges, node_terms, landmarks, query, depth, k).where(F.col("d") <= depth), "graph-answer")
    head = found.first()
    if head is not None and (head.certain or head.d == 0):
        return found
    closer = hop_groups(edges, node_terms, query, depth if head is None else head.d - 1).agg(F.min(F.struct("d", "ids")).alias("g")).where("g IS NOT NULL").select("g.d", "g.ids")
    both = closer.unionByName(found.select("d", "ids")).agg(F.min(F.struct("d", "ids")).alias("g")).where("g IS NOT NULL")
    return both.select("g.d", "g.ids", F.lit(True).alias("certain"))


def hybrid_split(postings: DataFrame, cut: int) -> DataFrame:
    """(term, df, side): which keywords go into the one tree (frequent) and which keep lists of their own (rare)."""
    df = postings.groupBy("term").agg(F.count_distinct("obj_id").alias("df"))
    return df.select("term", "df", F.when(F.col("df") >= cut, "tree").otherwise("list").alias("side"))


def build_hybrid(postings: DataFrame, cut: int, **options) -> tuple[Index, DataFrame]:
    """A tree over the frequent keywords' tuples, and the rare keywords' tuples as they are."""
    sides = hybrid_split(postings, cut)
    frequent = postings.join(sides.where("side = 'tree'"), "term", "left_semi")
    rare = saved(postings.join(sides.where("side = 'list'"), "term", "left_semi"), "rare")
    return build_index(frequent, **options), rare


def hybrid_group(index: Index, rare: DataFrame, query: GroupQuery) -> DataFrame:
    """(query_id, rank, d, ids): frequent-only queries use the tree; a rare keyword anchors a grid search over both sides."""
    if rare.where(F.col("term").isin(*query.terms)).limit(1).count():
        return grid.closest_group(index.tuples.drop("leaf").unionByName(rare), query)
    return tree.search(index, {0: query})


@dataclass
class GroupedIndexes:
    """A tree for each group of keywords that are asked together, and one over all keywords for queries across groups."""

    group_of: dict  # keyword -> group
    of_group: dict[int, Index]
    common: Index

    def route(self, query: GroupQuery) -> Index:
        """The smallest index that holds all keywords of the query."""
        groups = {self.group_of.get(t) for t in query.terms}
        return self.of_group.get(groups.pop(), self.common) if len(groups) == 1 else self.common

    def search(self, query: GroupQuery, **options) -> DataFrame:
        return tree.search(self.route(query), {0: query}, **options)


MAX_GROUPS = 64  # trees of their own, for the groups with most tuples; the common tree serves the rest
MAX_GROUPED_TERMS = 1_000_000  # keywords that the router holds


def build_grouped(postings: DataFrame, groups: DataFrame, least: int = 2, **options) -> GroupedIndexes:
    """Trees for the largest keyword groups (term, grp) of at least `least` keywords, and the common one."""
    sizes = postings.join(groups, "term").groupBy("grp").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("term").alias("terms")).where(F.col("terms") >= least)
    largest = [r.grp for r in sizes.orderBy(F.desc("n"), "grp").limit(MAX_GROUPS).collect()]
    own = groups.where(F.col("grp").isin(*largest)).limit(MAX_GROUPED_TERMS + 1).collect() if largest else []
    if len(own) > MAX_GROUPED_TERMS:
        raise ValueError(f"over {MAX_GROUPED_TERMS} keywords in {len(largest)} groups")
    group_of = {r.term: r.grp for r in own}
    trees = {g: build_index(postings.join(groups.where(F.col("grp") == g), "term", "left_semi"), **options) for g in largest}
    return GroupedIndexes(group_of, trees, build_index(postings, **options))


def cooccurring(queries: DataFrame, least: int = 2) -> DataFrame:
    """(a, b, n): keyword pairs asked together in at least `least` queries (query_id, terms)."""
    one = queries.select("query_id", F.explode(F.array_distinct("terms")).alias("a"))
    two = one.join(one.select("query_id", F.col("a").alias("b")), "query_id").where("a < b")
    return two.groupBy("a", "b").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least)


def group_terms(queries: DataFrame, least: int = 2) -> DataFrame:
    """(term, grp): keywords joined by pairs asked together, named by their smallest; for an index each."""
    pairs = cooccurring(queries, least)
    both = saved(pairs.select("a", "b").union(pairs.select("b", "a")), "pairs")
    terms = queries.select(F.explode("terms").alias("term")).distinct()
    label = saved(terms.withColumn("grp", F.col("term")), "labels")
    while True:
        least_of = both.join(label, both["b"] == label["term"]).groupBy(F.col("a").alias("term")).agg(F.min("grp").alias("near"))
        new = saved(label.join(least_of, "term", "left").select("term", F.least("grp", F.coalesce("near", "grp")).alias("grp"), (F.coalesce("near", "grp") < F.col("grp")).alias("moved")), "labels")
        label = new.select("term", "grp")
        if not new.where("moved").limit(1).count():
            return label

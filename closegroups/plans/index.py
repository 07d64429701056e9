"""The keyword-summary tree, bulk-built: one tree over all tuples, as Parquet tables.

nodes: level, node, parent, l.., h.. (box), n.  node_terms: level, node, parent,
term, cnt, l.., h.. (box of the keyword in the node).  Level 0 holds the leaves.
Keyword presence is a row of node_terms, so a query reads the rows of its m
keywords and no bitmap as wide as the vocabulary is moved.
"""

from __future__ import annotations

import json
import math
import time
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from closegroups.functions.geometry import distance
from closegroups.functions.shared import saved, scratch
from closegroups.sources.views import axes_of

MAX_CUTS = 20_000  # borders of one grouping that are put in the plan
SHIFT = 1 << 31  # a node's number is slab * SHIFT + tile


def place_in(x: Column, cuts: Column) -> Column:
    """How many of the sorted cuts lie below x: a look at every s-th cut, then at the s after the last of those below, s being the root of their number."""
    step = F.greatest(F.lit(1), F.ceil(F.sqrt(F.size(cuts).cast("double"))).cast("int"))
    whole = F.floor(F.size(cuts) / step).cast("int")
    passed = F.size(F.filter(F.sequence(F.lit(1), F.greatest(whole, F.lit(1))), lambda i: F.coalesce(F.try_element_at(cuts, (i * step).cast("int")) < x, F.lit(False)))) * step
    return F.size(F.filter(F.slice(cuts, passed + 1, step), lambda c: c < x)) + passed


def tiled(rows: DataFrame, capacity: int, by: str | None = None, fanout: int = 30) -> DataFrame:
    """rows with leaf and parent: slabs over the first axis, tiles over the second, by sampled quantiles.

    by: a column whose values get tilings of their own.  No group is ever sorted in one task.
    """
    axes = axes_of(rows)
    keys = [by] if by else []
    size = rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("n")).first().n or 0
    s = max(1, math.ceil(math.sqrt(size / capacity)))
    if s > MAX_CUTS:
        raise ValueError(f"{s} slabs; raise the leaf capacity")
    share = F.array(*[F.lit(i / s) for i in range(1, s)]) if s > 1 else None
    cuts = lambda a: F.array_distinct(F.percentile_approx(a, share, 10_000)) if s > 1 else F.array().cast("array<bigint>")
    slabs = rows.groupBy(*keys).agg(cuts(axes[0]).alias("cuts"))
    one = rows.join(slabs, keys) if keys else rows.crossJoin(slabs)  # without keys: a single row of borders
    one = one.withColumn("slab", place_in(F.col(axes[0]), F.col("cuts"))).drop("cuts")
    second = axes[1] if len(axes) > 1 else axes[0]
    tiles = one.groupBy(*keys, "slab").agg(cuts(second).alias("cuts"))
    two = one.join(tiles, [*keys, "slab"]).withColumn("tile", place_in(F.col(second), F.col("cuts"))).drop("cuts")
    f = max(2, math.isqrt(fanout))
    number = lambda by_: (F.floor(F.col("slab") / by_) * SHIFT + F.floor(F.col("tile") / by_)).cast("long")
    return two.select(*rows.columns, number(1).alias("leaf"), number(f).alias("parent"))


def z_value(xs: list[Column], bits: int = 16) -> Column:
    """Bits of whole numbers below 2**bits, interleaved."""
    d = len(xs)
    parts = [F.shiftleft(F.shiftright(x.cast("long"), b).bitwiseAND(F.lit(1).cast("long")), b * d + i) for b in range(bits) for i, x in enumerate(xs)]
    out = parts[0]
    for p in parts[1:]:
        out = out.bitwiseOR(p)
    return out


def z_tiled(rows: DataFrame, capacity: int, fanout: int = 30) -> DataFrame:
    """rows with leaf and parent: consecutive runs of the Z-order over the first two axes."""
    axes = axes_of(rows)[:2]
    r = rows.agg(F.count(F.lit(1)).alias("n"), *[f(a).alias(f"{k}{a}") for a in axes for k, f in (("l", F.min), ("h", F.max))]).first()
    if not r.n:
        return rows.select("*", F.lit(0).cast("long").alias("leaf"), F.lit(0).cast("long").alias("parent"))
    xs = [F.floor((F.col(a) - r[f"l{a}"]) * 65535 / max(1, r[f"h{a}"] - r[f"l{a}"])) for a in axes]
    one = rows.withColumn("z", z_value(xs))
    leaves = max(1, math.ceil(r.n / capacity))
    if leaves > MAX_CUTS:
        raise ValueError(f"{leaves} leaves; raise the leaf capacity")
    cuts = one.agg(F.array_distinct(F.percentile_approx("z", [i / leaves for i in range(1, leaves)] or [1.0], 10_000)).alias("c")).first().c if leaves > 1 else []
    leaf = place_in(F.col("z"), F.array(*[F.lit(c) for c in cuts])) if cuts else F.lit(0)
    return one.select(*rows.columns, leaf.cast("long").alias("leaf"), F.floor(leaf / fanout).cast("long").alias("parent"))


@dataclass
class Index:
    """Written tables of a tree, and where they lie."""

    tuples: DataFrame  # the postings with their leaf
    nodes: DataFrame
    node_terms: DataFrame
    levels: int
    order: str
    fanout: int
    capacity: int
    path: str = ""
    seconds: dict = field(default_factory=dict)  # of tiling and summarising

    @property
    def axes(self) -> list[str]:
        return axes_of(self.tuples)


def parent_of(node: Column, order: str, fanout: int) -> Column:
    if order == "zorder":
        return F.floor(node / fanout).cast("long")
    f = max(2, math.isqrt(fanout))
    return (F.floor(F.floor(node / SHIFT) / f) * SHIFT + F.floor((node % SHIFT) / f)).cast("long")


def box_aggs(axes: list[str], own: bool) -> list[Column]:
    return [f(a if own else f"{k}{a}").alias(f"{k}{a}") for a in axes for k, f in (("l", F.min), ("h", F.max))]


def summarise(tuples: DataFrame, order: str, fanout: int) -> tuple[DataFrame, DataFrame, int]:
    """nodes and node_terms of all levels: each level is one aggregation of the level below."""
    axes = axes_of(tuples)
    terms = saved(tuples.groupBy(F.col("leaf").alias("node"), "term").agg(F.count(F.lit(1)).alias("cnt"), *box_aggs(axes, True)), "leaf-terms")
    all_terms, all_nodes, level = None, None, 0
    while True:
        up = parent_of(F.col("node"), order, fanout)
        at = terms.select(F.lit(level).alias("level"), "node", up.alias("parent"), "term", "cnt", *[f"{k}{a}" for a in axes for k in "lh"])
        nodes = at.groupBy("level", "node", "parent").agg(F.sum("cnt").alias("n"), *box_aggs(axes, False))
        all_terms = at if all_terms is None else all_terms.unionByName(at)
        all_nodes = nodes if all_nodes is None else all_nodes.unionByName(nodes)
        if at.select("node").distinct().limit(2).count() <= 1:
            return all_nodes, all_terms, level + 1
        terms = saved(at.groupBy(F.col("parent").alias("node"), "term").agg(F.sum("cnt").alias("cnt"), *box_aggs(axes, False)), "level-terms")
        level += 1


def build_index(postings: DataFrame, fanout: int = 30, leaf_capacity: int = 4096, order: str = "str", path: str | None = None) -> Index:
    """Builds and writes a tree; nodes and node_terms are clustered so that a query reads the rows of its keywords and level."""
    if order not in ("str", "zorder"):
        raise ValueError(order)
    path, begin = path or scratch(postings.sparkSession, "index"), time.perf_counter()
    postings = saved(postings, "postings")  # the tiling reads it several times
    own = (tiled(postings, leaf_capacity, fanout=fanout) if order == "str" else z_tiled(postings, leaf_capacity, fanout)).drop("parent")
    own.repartitionByRange("leaf").sortWithinPartitions("leaf", "term").write.parquet(f"{path}/tuples")
    tuples, tiled_at = postings.sparkSession.read.parquet(f"{path}/tuples"), time.perf_counter()
    nodes, terms, levels = summarise(tuples, order, fanout)
    index = write_summaries(postings.sparkSession, path, nodes, terms, levels, order, fanout, leaf_capacity)
    index.seconds = {"tiling": tiled_at - begin, "summaries": time.perf_counter() - tiled_at}
    return index


def write_summaries(spark: SparkSession, path: str, nodes: DataFrame, terms: DataFrame, levels: int, order: str, fanout: int, capacity: int) -> Index:
    nodes.write.partitionBy("level").parquet(f"{path}/nodes")
    terms.repartitionByRange("level", "term", "node").sortWithinPartitions("term", "node").write.partitionBy("level").parquet(f"{path}/node_terms")
    manifest = json.dumps({"levels": levels, "order": order, "fanout": fanout, "leaf_capacity": capacity})
    spark.createDataFrame([(manifest,)], "value string").coalesce(1).write.text(f"{path}/manifest")  # written last: its presence marks a whole index
    return open_index(spark, path)


def open_index(spark: SparkSession, path: str) -> Index:
    m = json.loads(spark.read.text(f"{path}/manifest").first().value)
    return Index(spark.read.parquet(f"{path}/tuples"), spark.read.parquet(f"{path}/nodes"), spark.read.parquet(f"{path}/node_terms"), m["levels"], m["order"], m["fanout"], m["leaf_capacity"], path)


def placed(index: Index, batch: DataFrame) -> DataFrame:
    """batch with leaf: each tuple goes down from the root, level by level, to the child whose box grows least; ties to the smaller node.

    A level is one equi-join with the children of each node, which are at most as many as the fan-out; the choice is made within the row.
    """
    axes = index.axes
    outside = lambda k: distance([F.greatest(k[f"l{a}"] - F.col(a), F.col(a) - k[f"h{a}"], F.lit(0)) for a in axes], [F.lit(0)] * len(axes))
    best = lambda kids: F.array_min(F.transform(kids, lambda k: F.struct(outside(k).alias("far"), k["node"].alias("node"))))["node"]
    box = [f"{k}{a}" for a in axes for k in "lh"]
    first = index.nodes.where(F.col("level") == max(0, index.levels - 2)).select("node", *box).collect()
    # The root's children, at most as many as the fan-out, are a constant of the plan.
    down = batch.select("obj_id", *axes, "term", best(F.array(*[F.struct(*[F.lit(r[c]).cast("long").alias(c) for c in ("node", *box)]) for r in first])).alias("leaf"))
    for level in range(index.levels - 3, -1, -1):
        kids = index.nodes.where(F.col("level") == level).groupBy(F.col("parent").alias("leaf")).agg(F.collect_list(F.struct("node", *box)).alias("kids"))
        down = down.join(kids, "leaf").withColumn("leaf", best("kids")).drop("kids")
    return down


def append(index: Index, batch: DataFrame, path: str | None = None) -> Index:
    """A new version of the index with more tuples, placed from the root down; ancestors are summed anew.

    Where a leaf would exceed twice its capacity, all tuples are tiled again.
    """
    spark, axes = batch.sparkSession, index.axes
    path = path or scratch(spark, "index")
    every = index.tuples.select("obj_id", *axes, "term", "leaf").unionByName(placed(index, batch))
    crowded = every.groupBy("leaf").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > 2 * index.capacity).limit(1).count()
    if crowded:
        return build_index(every.drop("leaf"), index.fanout, index.capacity, index.order, path)
    every.repartitionByRange("leaf").sortWithinPartitions("leaf", "term").write.parquet(f"{path}/tuples")
    tuples = spark.read.parquet(f"{path}/tuples")
    nodes, terms, levels = summarise(tuples, index.order, index.fanout)
    return write_summaries(spark, path, nodes, terms, levels, index.order, index.fanout, index.capacity)

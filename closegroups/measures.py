"""Cost and accuracy measures of the methods."""

from __future__ import annotations

import math
import time
from collections.abc import Callable
from statistics import mean, median

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from closegroups.model import GroupQuery
from closegroups.operators.baselines import combinations, list_sizes
from closegroups.operators.tree import SearchStats
from closegroups.plans.index import Index


def response_time(run: Callable[[], DataFrame], times: int = 3, warm: int = 1) -> dict:
    """Mean and median seconds from issuing a query to its last row, after warm-up runs that are reported apart."""
    took = []
    for _ in range(warm + times):
        begin = time.perf_counter()
        run().collect()  # the ranked answer: a few rows
        took.append(time.perf_counter() - begin)
    return {"mean": mean(took[warm:]), "median": median(took[warm:]), "warm": took[:warm], "n": times}


def combinations_examined(postings: DataFrame, query: GroupQuery) -> int:
    """Product of the list sizes: what nested loops look at."""
    return combinations(list_sizes(postings, query))


def lattice_bound(children: int, m: int) -> int:
    """At most so many child sets below one node."""
    return sum(math.comb(children, i) for i in range(1, m + 1))


def pruning_power(stats: SearchStats) -> dict:
    """Share of the sets made that each test dropped, over all levels."""
    total = {k: sum(level[k] for level in stats.levels) for k in ("made", "subset", "distance", "keyword", "kept")}
    made = total["made"] + total["subset"]
    return total | {f"{k}_share": total[k] / made if made else 0.0 for k in ("subset", "distance", "keyword")}


def index_size(index: Index) -> dict:
    """Rows of the summaries by level, next to the tuples; bytes of each table; seconds of the build where this process built it."""
    levels = index.node_terms.groupBy("level").agg(F.count(F.lit(1)).alias("node_terms"), F.count_distinct("node").alias("nodes")).orderBy("level").collect()
    spark = index.tuples.sparkSession
    names = ("tuples", "nodes", "node_terms") if index.path else ()
    return {"tuples": index.tuples.count(), "levels": [r.asDict() for r in levels], "bytes": {n: folder_bytes(spark, f"{index.path}/{n}") for n in names}, "seconds": index.seconds}


def folder_bytes(spark: SparkSession, path: str) -> int:
    """Bytes of a folder's files, on whatever file system it lies."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(where).getLength()


def data_touched(spark: SparkSession, run: Callable[[], DataFrame]) -> dict:
    """Bytes that a whole run reads from tables and moves through shuffles, as its executors report them."""

    def totals() -> dict:
        own = spark.sparkContext._jsc.sc().statusStore().executorList(False)
        each = [own.apply(i) for i in range(own.size())]
        return {"input": sum(e.totalInputBytes() for e in each), "shuffle": sum(e.totalShuffleWrite() for e in each)}

    before = totals()
    run().collect()  # the ranked answer: a few rows
    time.sleep(0.3)  # task ends reach the status store through a queue
    return {k: v - before[k] for k, v in totals().items()}


def bound_ratio(bound: int, optimum: int, metric: str = "l2") -> float:
    """First threshold over the optimum, as distances; at most 2 for the anchor bound."""
    if not optimum:
        return 1.0 if not bound else math.inf
    return math.sqrt(bound / optimum) if metric == "l2" else bound / optimum


def rows_observed(df: DataFrame, name: str, run: Callable[[DataFrame], None]) -> int:
    """Rows that pass df while run consumes it."""
    from pyspark.sql import Observation

    seen = Observation(name)
    run(df.observe(seen, F.count(F.lit(1)).alias("n")))
    return seen.get["n"]


def session_seconds(spark: SparkSession, run: Callable[[], DataFrame]) -> float:
    """Seconds of a whole run into a sink that drops its rows."""
    begin = time.perf_counter()
    run().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - begin

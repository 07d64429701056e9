"""Entry points for users: one query, a batch of queries, or SQL over a view."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from closegroups.functions.shared import saved
from closegroups.model import GroupQuery
from closegroups.operators import baselines, grid, tree
from closegroups.operators.grid import best_of, candidates, initial_bound, query_table
from closegroups.plans.index import Index, build_index
from closegroups.plans.planner import JOIN_TERMS, STRATEGIES, Choice, choose

RESULT = "query_id long, rank int, d long, ids array<long>"


def flat(result: DataFrame, m: int) -> DataFrame:
    """d, id1..idm of a result."""
    return result.select("d", *[F.col("ids")[i].alias(f"id{i + 1}") for i in range(m)])


def closest_group(postings: DataFrame, query: GroupQuery, strategy: str = "auto", index: Index | None = None, how: str = "anchor", report: list[Choice] | None = None, **options) -> DataFrame:
    """(query_id, rank, d, ids): the k groups of smallest diameter, one tuple a keyword, ties by ids in query order.

    d is the squared diameter for l2.  A keyword that occurs nowhere gives no row.
    options go to the strategy: checks, keyword_check, cross, order, max_sets (tree); topdown, leaf (multiway); budget (nested_loop).
    """
    if strategy not in STRATEGIES:
        raise ValueError(f"{strategy}: one of {STRATEGIES}")
    if strategy == "auto":
        bound = None
        if index is not None or query.m <= JOIN_TERMS:
            head = initial_bound(candidates(postings, query_table(postings.sparkSession, {0: query}), query.k), query.m, query.metric, "cell" if query.k == 1 else "none", query.k).first()
            bound = head.bound if head else None
        pick = choose(postings, query, index is not None and query.k == 1, bound)
        if report is not None:
            report.append(pick)
        strategy = pick.strategy
    if strategy == "empty":
        return postings.sparkSession.createDataFrame([], RESULT)
    if strategy == "nested_loop":
        return baselines.nested_loop(postings, query, **options)
    if strategy == "multiway":
        return baselines.multiway(postings, query, how=how, **options)
    if strategy == "tree":
        return tree.search(index or build_index(postings), {0: query}, how=how, **options)
    return grid.closest_group(postings, query, how)


def closest_groups(postings: DataFrame, queries: DataFrame, metric: str = "l2", k: int = 1) -> DataFrame:
    """(query_id, rank, d, ids) for a table of queries (query_id, terms array<int>): one plan for each size of query."""
    flatq = queries.select("query_id", F.array_distinct("terms").alias("terms")).where(F.size("terms") > 0)
    flatq = saved(flatq, "queries")
    sizes = [r.m for r in flatq.select(F.size("terms").alias("m")).distinct().orderBy("m").collect()]  # at most 63 sizes
    out = None
    for m in sizes:
        terms = flatq.where(F.size("terms") == m).select("query_id", F.posexplode("terms").alias("pos", "term"))
        one = grid.closest_groups(postings, terms, m, metric, k)
        out = one if out is None else out.unionByName(one)
    return out if out is not None else postings.sparkSession.createDataFrame([], RESULT)


def partial_group(postings: DataFrame, query: GroupQuery, min_terms: int) -> DataFrame:
    """(terms, d, ids): the best group over any min_terms of the query's keywords; all subsets share one scan."""
    subsets = dict(enumerate(combinations(query.terms, min_terms)))
    spark = postings.sparkSession
    terms = query_table(spark, {i: query.with_terms(s) for i, s in subsets.items()})
    found = grid.closest_groups(postings, terms, min_terms, query.metric)
    named = spark.createDataFrame([(i, list(s)) for i, s in subsets.items()], "query_id long, terms array<int>")
    best = found.join(named, "query_id").agg(F.min(F.struct("d", "ids", "terms")).alias("g"))
    return best.where("g IS NOT NULL").select("g.terms", "g.d", "g.ids")


def expand_fuzzy(vocabulary: DataFrame, words: DataFrame, edits: int = 1) -> DataFrame:
    """(word, term): vocabulary terms within so many edits of a word.

    Both sides are keyed by their forms with up to `edits` letters left out, so that only likely pairs meet.
    """

    def keyed(df: DataFrame, col: str) -> DataFrame:
        forms = F.array(F.col(col))
        for _ in range(edits):
            shorter = F.flatten(F.transform(forms, lambda x: F.transform(F.sequence(F.lit(1), F.greatest(F.length(x), F.lit(1))), lambda i: F.concat(F.substring(x, F.lit(1), i - 1), F.substring(x, i + 1, F.length(x))))))
            forms = F.array_distinct(F.concat(forms, shorter))
        return df.select(col, F.explode(forms).alias("key"))

    pairs = keyed(words.select("word").distinct(), "word").join(keyed(vocabulary.select("term").distinct(), "term"), "key").select("word", "term").distinct()
    return pairs.where(F.levenshtein("word", "term") <= edits)


def sql_closest_group(spark: SparkSession, view: str, terms: list[int], metric: str = "l2") -> DataFrame:
    """Runs a query over a registered view with obj_id, c0.., term; the keywords are parameters of the SQL."""
    postings = spark.sql(f"SELECT * FROM {view} WHERE array_contains(:terms, term)", args={"terms": spark_array(terms)})
    return closest_group(postings, GroupQuery(tuple(terms), metric), "grid")


def spark_array(values: list[int]):
    return F.array(*[F.lit(v) for v in values])

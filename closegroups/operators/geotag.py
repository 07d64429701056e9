"""Geotagging: a text gives keywords, and their closest group a place."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from closegroups.api import closest_groups
from closegroups.functions.shared import saved
from closegroups.operators import packed
from closegroups.sources.views import axes_of

TOKEN = "[a-z]+"
LONG_TOKEN = "[a-z]{3,}"  # whole tokens that tokens_of keeps


def tokens_of(text: Column, least: int = 3) -> Column:
    """Distinct lower-case tokens of at least three letters; null texts have none."""
    return F.filter(F.array_distinct(F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(f"({TOKEN})"), 1)), lambda t: F.length(t) >= least)


def stripped(html: Column) -> Column:
    return F.regexp_replace(html, "<[^>]*>", " ")


def token_postings(places: DataFrame, text: str = "text") -> DataFrame:
    """(obj_id, c0.., token) of placed texts."""
    axes = [c for c in places.columns if c[0] == "c" and c[1:].isdigit()]
    return places.select("obj_id", *axes, F.explode(tokens_of(F.col(text))).alias("token"))


def unique(rows: DataFrame, key: str = "obj_id") -> bool:
    """Whether no key repeats; only the keys are read."""
    return not rows.select(key).groupBy(key).count().where("count > 1").limit(1).count()


def token_df(postings: DataFrame, one_row: bool = False) -> DataFrame:
    """(token, df); one_row says that each object is one text, so that its tokens are distinct and rows can be counted before any shuffle."""
    if one_row:
        return postings.groupBy("token").agg(F.count("obj_id").alias("df"))
    return postings.groupBy("token").agg(F.count_distinct("obj_id").alias("df"))


def pick_terms(queries: DataFrame, df: DataFrame, m: int = 3) -> DataFrame:
    """(query_id, pos, token): each query's m rarest tokens that occur in the corpus, by df then token; queries with fewer go."""
    own = queries.select("query_id", F.explode(tokens_of(F.col("text"))).alias("token")).join(df, "token")
    nth = F.row_number().over(Window.partitionBy("query_id").orderBy("df", "token"))
    picked = own.withColumn("pos", nth - 1).where(F.col("pos") < m)
    whole = picked.groupBy("query_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == m).select("query_id")
    return picked.join(whole, "query_id", "left_semi").select("query_id", "pos", "token", "df")


def asked_terms(queries: DataFrame, df: DataFrame, m: int = 3) -> DataFrame:
    """(query_id, terms, weight): pick_terms as one row a query, the tokens joined by a space from the rarest on; weight: the sum of df of all but the last."""
    own = queries.where("query_id IS NOT NULL").select("query_id", F.explode(tokens_of(F.col("text"))).alias("token")).join(df, "token")
    nth = F.row_number().over(Window.partitionBy("query_id").orderBy("df", "token"))
    picked = own.withColumn("pos", nth).where(F.col("pos") <= m).groupBy("query_id").agg(F.array_sort(F.collect_list(F.struct("pos", "token"))).alias("own"), F.sum(F.when(F.col("pos") < m, F.col("df")).otherwise(0)).alias("weight"))  # m tokens a query
    return picked.where(F.size("own") == m).select("query_id", F.array_join("own.token", " ").alias("terms"), "weight")


def by_lists(queries: DataFrame, places: DataFrame, m: int, metric: str) -> DataFrame:
    """geotag by packed lists: a token's places are sent to the sets that use it, and no row a query and place is made."""
    placed = places.dropna(subset=["obj_id", "c0", "c1"]).select("obj_id", "c0", "c1", F.lower(F.coalesce("text", F.lit(""))).alias("lowered"))
    layout = packed.layout_of(placed)
    if layout is None:
        return queries.limit(0).select("query_id", *[F.lit(None).cast(t).alias(n) for n, t in (("d", "long"), ("ids", "array<long>"), ("x", "double"), ("y", "double"))])
    vocabulary = queries.select(F.explode(tokens_of(F.col("text"))).alias("token")).distinct()
    lists = saved(packed.lists_of(packed.postings_of(placed, "lowered", LONG_TOKEN, layout), vocabulary, layout), "lists")
    asked = saved(asked_terms(queries, lists.where("part = 0").select("token", "df"), m), "asked")
    found = packed.closest_sets(asked.select("terms", "weight").distinct(), lists, placed, layout, metric)
    return asked.join(found, "terms").select("query_id", "d", "ids", "x", "y")


def geotag(queries: DataFrame, places: DataFrame, m: int = 3, metric: str = "l2", postings: DataFrame | None = None, picked: DataFrame | None = None) -> DataFrame:
    """(query_id, d, ids, x, y): the closest group of each text's rarest tokens, and the centre of its box.

    queries: query_id, text; places: obj_id, c0, c1, text; postings and picked, where the caller has them: token_postings and pick_terms of these.
    """
    if postings is None and picked is None and axes_of(places) == ["c0", "c1"]:
        return by_lists(queries, places, m, metric)
    if postings is None:
        postings = saved(token_postings(places), "tokens")  # texts are cut into tokens once
    if picked is None:
        picked = saved(pick_terms(queries, token_df(postings, unique(places)), m), "picked")
    # Numbers for the tokens that some query uses.
    used = picked.select("token").distinct().withColumn("term", F.xxhash64("token"))
    numbered = postings.join(used, "token").drop("token")
    asked = picked.join(used, "token").groupBy("query_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "term"))), lambda x: x["term"]).alias("terms"))  # m terms a query
    found = closest_groups(numbered, asked, metric)
    at = found.select("query_id", "d", "ids", F.explode("ids").alias("obj_id")).join(places.select("obj_id", "c0", "c1"), "obj_id")
    centre = at.groupBy("query_id").agg(*[((F.min(a) + F.max(a)) / 2).alias(n) for a, n in (("c0", "x"), ("c1", "y"))])
    return found.select("query_id", "d", "ids").join(centre, "query_id")


def hit_rate(tagged: DataFrame, truth: DataFrame, radius: float) -> DataFrame:
    """(n, hits, rate): tagged texts with a true place (query_id, tx, ty) within the radius of theirs."""
    near = (F.col("x") - F.col("tx")) ** 2 + (F.col("y") - F.col("ty")) ** 2 <= radius**2
    per = tagged.join(truth, "query_id").groupBy("query_id").agg(F.max(near.cast("int")).alias("hit"))
    return per.agg(F.count(F.lit(1)).alias("n"), F.sum("hit").alias("hits"), F.avg("hit").alias("rate"))

"""Quality classifier: hierarchical empirical Bayes.

Document evidence is a sum of log-odds, one for each binned measure of the text.
Site evidence is a chain of Beta posteriors: a host's share of good rows is
shrunk toward the global share, a path's (within its host) toward the host's.
The prior strengths are estimated from the spread of the groups themselves by moments, so a sparse
site follows its parent and a well-known one stands for itself.  All of it is
grouped aggregation; a hot host is summed before the shuffle.

By default `source` stands in for the host and `lang` for the path, since documents have no URL; `judged` takes other columns.

A null text counts as empty.  A null host or path is a group of its own.  Labels of the held-out fifth
are never read; the larger of several labels of a document wins.  Without labels every score is one
half.  Repeated rows keep a row each.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from closegroups.llm.common import crc_of, saved

FOLDS, HELD = 5, 0
BINS = 12
SMOOTH = 2.0  # labelled rows by which a bin's share is drawn to the global one


def measures(text: Column) -> dict[str, Column]:
    """Numbers that describe a text, all by built-in functions over the whole of it."""
    t = F.coalesce(text, F.lit(""))
    n = F.length(t) + 1.0
    words = F.split(t, r"\s+")
    letters = F.length(F.regexp_replace(t, r"[^\p{L}]+", ""))
    return {
        "size": F.log2(n),
        "letters": letters / n,
        "upper": F.length(F.regexp_replace(t, r"[^\p{Lu}]+", "")) / (letters + 1.0),
        "symbols": F.length(F.regexp_replace(t, r"[\p{L}\p{N}\s.,]+", "")) / n,
        "variety": F.size(F.array_distinct(words)) / F.sqrt(F.size(words) + 0.0),
        "line": F.log2(n / F.size(F.split(t, "\n"))),
    }


def measured(docs: DataFrame, host: str = "source", path: str = "lang", id_col: str = "doc_id") -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(host).cast("string").alias("host"), F.col(path).cast("string").alias("path"), *[c.alias(f"m_{k}") for k, c in measures(F.col("text")).items()])


def beta_strength(groups: DataFrame, share: float) -> float:
    """Strength of the Beta prior whose spread explains the groups' shares beyond chance; by moments, from sums."""
    r = groups.agg(F.sum("n").alias("n"), F.sum((F.col("k") - F.col("n") * share) ** 2 / F.col("n")).alias("chi"), F.sum(F.col("n") * F.col("n")).alias("nn"), F.count(F.lit(1)).alias("g")).first()
    if not r.n or not 0 < share < 1:
        return 50.0
    excess = r.chi / (share * (1 - share)) - r.g
    scale = r.n - r.nn / r.n if r.g > 1 else 1.0
    rho = min(0.9, max(0.0, excess / max(scale, 1.0)))
    return min(1e4, (1 - rho) / rho) if rho > 0 else 1e4


def logit(p: Column) -> Column:
    return F.log(p / (1 - p))


def train(rows: DataFrame, labels: DataFrame) -> dict | None:
    """Bin borders, log-odds of each bin, and shrunken site posteriors (as tables) from the learning labels."""
    marks = labels.where(F.col("quality").isNotNull() & (crc_of(F.col("doc_id")) % FOLDS != HELD)).groupBy("doc_id").agg(F.max((F.col("quality") > 0).cast("int")).alias("good"))
    known = rows.join(marks, "doc_id")
    names = [c for c in rows.columns if c.startswith("m_")]
    cuts = [F.percentile_approx(c, [i / BINS for i in range(1, BINS)], 2000).alias(c) for c in names]
    head = known.agg(F.count(F.lit(1)).alias("n"), F.sum("good").alias("k"), *cuts).first()
    if not head.n:
        return None
    share = (head.k + 1.0) / (head.n + 2.0)
    borders = {c: sorted(set(head[c])) for c in names}
    cells = known.select("good", F.explode(F.array(*[F.struct(F.lit(c).alias("m"), bin_of(F.col(c), borders[c]).alias("b")) for c in names])).alias("x")).groupBy("x.m", "x.b").agg(F.count(F.lit(1)).alias("n"), F.sum("good").alias("k"))
    odds = {}
    for r in cells.collect():  # a row for each bin: a fixed number
        p = (r.k + SMOOTH * share) / (r.n + SMOOTH)
        odds[r.m, r.b] = math.log(p / (1 - p)) - math.log(share / (1 - share))
    by_path = known.groupBy("host", "path").agg(F.count(F.lit(1)).alias("n"), F.sum("good").alias("k"))
    by_host = by_path.groupBy("host").agg(F.sum("n").alias("n"), F.sum("k").alias("k"))
    a, b = beta_strength(by_host, share), beta_strength(by_path, share)
    hosts = by_host.select("host", F.col("n").alias("host_n"), ((F.col("k") + a * share) / (F.col("n") + a)).alias("host_posterior"))
    both = by_path.alias("p").join(hosts.alias("h"), F.col("p.host").eqNullSafe(F.col("h.host")))
    paths = both.select("p.host", "p.path", F.col("p.n").alias("path_n"), ((F.col("p.k") + b * F.col("host_posterior")) / (F.col("p.n") + b)).alias("path_posterior"))
    return {"share": share, "borders": borders, "odds": odds, "hosts": hosts, "paths": paths}


def bin_of(x: Column, borders: list[float]) -> Column:
    return sum((F.when(x > float(c), 1).otherwise(0) for c in borders), F.lit(0))


def score(rows: DataFrame, model: dict | None) -> DataFrame:
    """(doc_id, held_out, score, predicted, evidence, host_posterior, path_posterior) for every measured row."""
    held = F.coalesce(crc_of(F.col("doc_id")) % FOLDS == HELD, F.lit(False)).alias("held_out")
    if model is None:
        none = F.lit(0.5)
        return rows.select("doc_id", held, none.alias("score"), F.lit(1).alias("predicted"), F.lit(0.0).alias("evidence"), none.alias("host_posterior"), none.alias("path_posterior"))
    evidence = F.lit(0.0)
    for c, borders in model["borders"].items():
        table = F.array(*[F.lit(model["odds"].get((c, b), 0.0)) for b in range(len(borders) + 1)])
        evidence = evidence + F.get(table, bin_of(F.col(c), borders))
    hosts, paths = model["hosts"], model["paths"]
    # Measures of one text overlap, so their sum is drawn in by the root of their number.
    own = rows.select("doc_id", "host", "path", (evidence / math.sqrt(len(model["borders"]))).alias("evidence")).alias("d")
    near = own.join(hosts.alias("h"), F.col("d.host").eqNullSafe(F.col("h.host")), "left").join(paths.alias("p"), F.col("d.host").eqNullSafe(F.col("p.host")) & F.col("d.path").eqNullSafe(F.col("p.path")), "left")
    host = F.coalesce("host_posterior", F.lit(model["share"]))
    path = F.coalesce("path_posterior", host)
    p = 1 / (1 + F.exp(-(F.col("evidence") + logit(path))))
    return near.select("doc_id", held, p.alias("score"), (p >= 0.5).cast("int").alias("predicted"), "evidence", host.alias("host_posterior"), path.alias("path_posterior"))


def judged(docs: DataFrame, labels: DataFrame, host: str = "source", path: str = "lang") -> DataFrame:
    rows = saved(measured(docs, host, path), "measures")  # the texts are read and measured once
    return score(rows, train(rows, labels))

"""URL filters: association rules over URL tokens, behind an explicit rule list.

FP-growth mines the token combinations of labelled URLs together with an item
that stands for the label.  Rules whose consequent is the blocking item are
kept by confidence, lift and a test against chance; no share of the table is asked for.  Matching goes through an inverted index:
a rule is filed under its rarest token, a URL looks up each of its tokens there, and
a rule fires if the URL holds all its other tokens.

Explicit rules (host, path prefix) come first: a rule fits its host and all
subdomains, and the longest that fits decides.

Null or odd URLs (without "://"): host and path are empty, no explicit rule fits,
and the verdict is the default.  Repeated rows keep a row each.  Ties between explicit rules of
one length: the smaller text.  Empty label tables: no mined rules.
"""

from __future__ import annotations

import math

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from closegroups.llm.common import saved

BAD = "=block"
MAX_RULES = 100_000
#: (rule host, rule path, verdict): fixed values of the contract.
RULES = (("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow"))
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
PARTS = r"(?s)^.*?://([^/?#]*)([^?#]*)"


def host_of(url: Column) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, PARTS, 1), F.lit("")), UPPER, LOWER)


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, PARTS, 2), F.lit(""))


def explicit_rule(host: Column, path: Column, rules=RULES) -> Column:
    """struct(size, rule, verdict) of the longest rule that fits, or null: one look-up for each label of the host."""
    if len(rules) > MAX_RULES:
        raise ValueError(f"{len(rules)} rules; at most {MAX_RULES} are put in the plan")
    by_host: dict[str, list] = {}
    for h, p, verdict in rules:
        by_host.setdefault(h, []).append((p, h + p, verdict))
    index = F.create_map(*[x for h, own in sorted(by_host.items()) for x in (F.lit(h), F.array(*[F.struct(F.lit(p).alias("path"), F.lit(r).alias("rule"), F.lit(v).alias("verdict")) for p, r, v in own]))])
    labels = F.split(host, r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    fitting = F.filter(F.flatten(F.transform(suffixes, lambda s: F.coalesce(F.try_element_at(index, s), F.array()))), lambda r: F.startswith(path, r["path"]))
    ranked = F.array_sort(F.transform(fitting, lambda r: F.struct((-F.length(r["rule"])).alias("size"), r["rule"].alias("rule"), r["verdict"].alias("verdict"))))
    return F.try_element_at(ranked, F.lit(1))


def url_tokens(url: Column) -> Column:
    """Distinct items of a URL: the host's labels (l:), or their parts (t:) where they have hyphens, path segments that are not numbers (p:), query keys (q:).

    No item says what others say together: a whole host is the set of its labels.
    """
    host, path = host_of(url), path_of(url)
    tag = lambda kind, xs: F.transform(xs, lambda x: F.concat(F.lit(kind), x))
    worded = lambda xs: F.filter(xs, lambda x: (x != "") & ~x.rlike(r"^[0-9]+(\.\w+)?$"))
    labels = worded(F.split(host, r"\."))
    parts = worded(F.flatten(F.transform(F.filter(labels, lambda x: x.rlike("[-_]")), lambda x: F.split(x, "[-_]"))))
    labels = F.filter(labels, lambda x: ~x.rlike("[-_]"))
    segments = worded(F.split(path, "/"))
    query = worded(F.regexp_extract_all(F.coalesce(url, F.lit("")), F.lit(r"[?&]([^=&#]+)="), 1))
    return F.array_distinct(F.concat(tag("l:", labels), tag("t:", parts), tag("p:", segments), tag("q:", query)))


def mine_rules(labelled: DataFrame, chance: float = 0.01, confidence: float = 0.5, lift: float = 1.5, support: float = 1e-4) -> DataFrame:
    """Rules (tokens, confidence, lift, support, rarest) from rows (url, bad boolean); bad null counts as unlabelled.

    A rule must be so unlikely at the base rate that among all sets tested fewer than `chance` pass by accident.  Sets are mined
    from the number of occurrences on below which even blocked ones alone can't pass, and from `support` of the labelled URLs on, so that
    there are at most items a URL / support frequent items at any size.  A rule goes if without one of its tokens it is as confident.
    """
    items = labelled.where(F.col("bad").isNotNull()).select("bad", F.concat(url_tokens(F.col("url")), F.when(F.col("bad"), F.array(F.lit(BAD))).otherwise(F.array())).alias("items"))
    total = items.agg(F.count(F.lit(1)).alias("n"), F.avg(F.col("bad").cast("double")).alias("base")).first()
    n, base = total.n, total.base or 0.0
    if not 0 < base < 1:  # no set can be worse than the rest
        return items.limit(0).select(F.col("items").alias("tokens"), *[F.lit(0.0).alias(c) for c in ("confidence", "lift", "support")], F.lit("").alias("rarest"))
    tests = items.select(F.explode("items").alias("item")).distinct().count()
    least = max(1, math.ceil(math.log(tests / chance) / -math.log(base) - 1e-9))
    model = FPGrowth(itemsCol="items", minSupport=min(1.0, max(support, (least - 0.5) / n)), minConfidence=confidence).fit(items)
    tests = max(tests, model.freqItemsets.count())
    bad = F.round(F.col("support") * n)
    seen = F.round(bad / F.col("confidence"))
    gain = bad * F.log(bad / (seen * base)) + F.when(seen > bad, (seen - bad) * F.log((seen - bad) / (seen * (1 - base)))).otherwise(0.0)
    rules = model.associationRules.where((F.element_at("consequent", 1) == BAD) & (F.col("lift") >= lift) & (gain >= math.log(tests / chance)))
    rules = saved(rules.select(F.array_sort("antecedent").alias("tokens"), "confidence", "lift", "support"), "rules")
    shorter = rules.select(F.col("tokens").alias("less"), F.col("confidence").alias("as_sure"))
    less = rules.select("tokens", "confidence", F.explode(F.transform("tokens", lambda t: F.array_remove("tokens", t))).alias("less")).join(shorter, "less").where("as_sure >= confidence")
    rules = rules.join(less.select("tokens").distinct(), "tokens", "left_anti")
    held = model.freqItemsets.where(F.size("items") == 1).select(F.col("items")[0].alias("token"), "freq")
    rarest = rules.select("tokens", F.explode("tokens").alias("token")).join(held, "token").groupBy("tokens").agg(F.min_by("token", F.struct("freq", "token")).alias("rarest"))
    return rules.join(rarest, "tokens").select("tokens", "confidence", "lift", "support", "rarest")


def matched(pages: DataFrame, rules: DataFrame, id_col: str = "page_id") -> DataFrame:
    """(id, url digest, score, n_rules) of URLs on which some mined rule fires."""
    filed = F.col("rarest") if "rarest" in rules.columns else F.element_at("tokens", 1)
    index = rules.select(filed.alias("token"), "tokens", "confidence")
    own = pages.select(F.col(id_col).alias("id"), F.xxhash64("url").alias("digest"), url_tokens(F.col("url")).alias("own")).dropDuplicates(["id", "digest"])
    hits = own.select("*", F.explode("own").alias("token")).join(index, "token").where(F.size(F.array_except("tokens", "own")) == 0)
    return hits.groupBy("id", "digest").agg(F.max("confidence").alias("score"), F.count(F.lit(1)).alias("n_rules"))


def judge(pages: DataFrame, mined: DataFrame, rules=RULES, id_col: str = "page_id", default: str = "allow") -> DataFrame:
    """(id_col, host, path, rule, verdict, score, n_rules) for every row."""
    base = pages.select(F.col(id_col), F.col("url"), host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"), F.xxhash64("url").alias("digest"))
    base = base.withColumn("hit", explicit_rule(F.col("host"), F.col("path"), rules))
    own = matched(pages, mined, id_col)
    out = base.join(own, base[id_col].eqNullSafe(own["id"]) & (base["digest"] == own["digest"]), "left")
    verdict = F.coalesce(F.col("hit.verdict"), F.when(F.col("score").isNotNull(), F.lit("block")), F.lit(default))
    return out.select(base[id_col], "host", "path", F.col("hit.rule").alias("rule"), verdict.alias("verdict"), F.coalesce("score", F.lit(0.0)).alias("score"), F.coalesce("n_rules", F.lit(0)).alias("n_rules"))


def labelled_urls(pages: DataFrame, labels: DataFrame) -> DataFrame:
    """(url, bad): a page is labelled by the document that its path's first number names."""
    number = F.regexp_extract(path_of(F.col("url")), r"/([0-9]{1,18})(?:[/.]|$)", 1)
    keyed = pages.select("url", F.when(number != "", number.cast("long")).alias("doc_id")).where(F.col("doc_id").isNotNull())
    marks = labels.groupBy("doc_id").agg(F.max(F.coalesce((F.col("quality") == 0) | (F.col("toxic") == 1), F.lit(False))).alias("bad"))
    return keyed.join(marks, "doc_id").select("url", "bad")

"""The registered queries of this subpackage: thin digests of the operators' outputs, over whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from closegroups.llm import decontam, html, langid, media, neardup, packing, quality, substrings, toxicity, urlfilter
from closegroups.llm.common import table


def op1_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.media_features(table(spark, sf_dir, "documents")).drop("digest", "shard", "offset")  # a shard's name differs from run to run


def op2_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    mined = urlfilter.mine_rules(urlfilter.labelled_urls(pages, table(spark, sf_dir, "labels")))
    return urlfilter.judge(pages, mined)


def op3_toxicity_grammar(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.judged(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_quality_bayes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judged(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed_pieces(table(spark, sf_dir, "documents"), keep_ids=False).drop("ids")


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("items")


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identified(table(spark, sf_dir, "documents"))


def op9_html_consensus(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html.extracted(table(spark, sf_dir, "pages"))


def op4_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substrings.deduplicated(table(spark, sf_dir, "documents"), digest_only=True).drop("text")


def op10_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(table(spark, sf_dir, "documents")).drop("digest")


QUERIES = {f.__name__: f for f in (op1_media_columns, op2_url_rules, op3_toxicity_grammar, op4_substring_dedup, op5_quality_bayes, op6_packing, op7_decontamination, op8_language_id, op9_html_consensus, op10_near_duplicates)}



def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES["pipeline"] = pipeline

ORACLES: dict[str, str] = {
    "op4_substring_dedup": r"""
WITH d AS MATERIALIZED (SELECT doc_id, coalesce(regexp_extract_all(text, '[^\x20\x09-\x0D]+'), []) AS w FROM documents),
  win AS MATERIALIZED (SELECT doc_id, s, md5(array_to_string(w[s:s + 49], ' ')) AS h FROM (SELECT doc_id, w, unnest(range(1, len(w) - 48)) AS s FROM d WHERE len(w) >= 50)),
  least AS MATERIALIZED (SELECT h, min(doc_id) AS owner FROM win GROUP BY h),
  gone AS MATERIALIZED (SELECT DISTINCT doc_id, unnest(range(s, s + 50)) AS i FROM win JOIN least USING (h) WHERE owner < doc_id),
  own AS MATERIALIZED (SELECT doc_id, i, w[i] AS x FROM (SELECT doc_id, w, unnest(range(1, len(w) + 1)) AS i FROM d)),
  kept AS (SELECT own.doc_id, string_agg(x, ' ' ORDER BY own.i) AS t, count(*) AS n FROM own LEFT JOIN gone USING (doc_id, i) WHERE gone.i IS NULL GROUP BY own.doc_id)
SELECT d.doc_id, cast(len(w) AS bigint) AS n_words, cast(len(w) - coalesce(n, 0) AS bigint) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256 FROM d LEFT JOIN kept USING (doc_id)""",
    "op7_decontamination": r"""
WITH lc AS (SELECT 'doc' AS kind, cast(doc_id AS varchar) AS id, text FROM documents UNION ALL SELECT 'item', cast(item_id AS varchar), text FROM benchmark),
  w AS MATERIALIZED (SELECT kind, id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'), []) AS w FROM lc),
  iw AS MATERIALIZED (SELECT DISTINCT id AS item, array_to_string(w[s:s + 9], ' ') AS x, least(len(w), 10) AS n FROM (SELECT id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS s FROM w WHERE kind = 'item' AND len(w) > 0)),
  dw AS MATERIALIZED (SELECT id, s, n, array_to_string(w[s:s + n - 1], ' ') AS x FROM (SELECT id, w, n, unnest(range(1, len(w) - n + 2)) AS s FROM w, (SELECT DISTINCT n FROM iw) WHERE kind = 'doc' AND len(w) >= n)),
  hit AS MATERIALIZED (SELECT dw.id, s, dw.n, item FROM dw JOIN iw ON dw.x = iw.x AND dw.n = iw.n),
  words AS (SELECT id, count(*) AS n_hit FROM (SELECT DISTINCT id, unnest(range(s, s + n)) AS i FROM hit) GROUP BY id),
  items AS (SELECT id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS l FROM (SELECT DISTINCT id, item FROM hit) GROUP BY id)
SELECT cast(w.id AS bigint) AS doc_id, cast(len(w.w) AS bigint) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(l, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM w LEFT JOIN words USING (id) LEFT JOIN items USING (id) WHERE kind = 'doc'""",
}

"""Registered queries of the operators around the methods, each with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from closegroups.catalog import ORACLES, QUERIES, SIDE, _bits, add, leaves
from closegroups.functions.bands import asof_join, pairs_within
from closegroups.functions.shared import saved
from closegroups.operators import geotag, grid
from closegroups.sources.views import postings, sql_of


def duck(view: str) -> str:
    return f"({sql_of(view, 'duck')}) {view}"


def ev(spark: SparkSession, sf_dir: str) -> DataFrame:
    return postings(spark, sf_dir, "ev")


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


EV = f"ev AS MATERIALIZED ({sql_of('ev', 'duck')})"
CELL = f"cast(floor(c0 / {SIDE}) AS bigint)"
WHEN = "cast(date_diff('minute', TIMESTAMP '2024-01-01 00:00:00', ts) AS bigint)"
SP_WHEN = "cast(timestampdiff(MINUTE, TIMESTAMP_NTZ'2024-01-01 00:00:00', cast(ts AS timestamp_ntz)) AS bigint)"


def cell(side: int = SIDE):
    return F.floor(F.col("c0") / side).cast("long")


# --- scans, projections, predicates ---
add("scan_events", lambda s, d: read(s, d, "events").select("event_id", "user_id", "event_type"), "SELECT event_id, user_id, event_type FROM events")
add("proj_points", lambda s, d: ev(s, d).select("obj_id", (F.col("c0") + F.col("c1")).alias("turned0"), (F.col("c0") - F.col("c1")).alias("turned1")), f"SELECT obj_id, c0 + c1 AS turned0, c0 - c1 AS turned1 FROM {duck('ev')}")
add("filter_box", lambda s, d: ev(s, d).where(F.col("c0").between(1000, 9000) & F.col("c1").between(0, 5000)), f"SELECT * FROM {duck('ev')} WHERE c0 BETWEEN 1000 AND 9000 AND c1 BETWEEN 0 AND 5000")
add("filter_terms", lambda s, d: ev(s, d).where(F.col("term").isin(1, 2, 3)), f"SELECT * FROM {duck('ev')} WHERE term IN (1, 2, 3)")
add("filter_quality", lambda s, d: read(s, d, "documents").select("doc_id", "lang").join(read(s, d, "labels").where("quality = 1").select("doc_id"), "doc_id", "left_semi"), "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
add("filter_like", lambda s, d: read(s, d, "part").where(F.col("p_type").like("%STEEL%") | F.col("p_name").rlike("^[a-c]")).select("p_partkey", "p_type"), "SELECT p_partkey, p_type FROM part WHERE p_type LIKE '%STEEL%' OR regexp_matches(p_name, '^[a-c]')")

# --- joins ---


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("l_orderkey", "l_linenumber").orderBy("l_partkey", "l_suppkey", "l_extendedprice", "l_quantity", "l_shipdate")
    return read(spark, sf_dir, "lineitem").withColumn("rn", F.row_number().over(w)).where("rn = 1").drop("rn")


LINES = "(SELECT * FROM lineitem QUALIFY row_number() OVER (PARTITION BY l_orderkey, l_linenumber ORDER BY l_partkey, l_suppkey, l_extendedprice, l_quantity, l_shipdate) = 1) l"
add("join_parts", lambda s, d: lines(s, d).join(read(s, d, "part"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n")), f"SELECT p_brand, count(*) AS n FROM {LINES} JOIN part ON l_partkey = p_partkey GROUP BY p_brand")
add(
    "pairs_within", lambda s, d: pairs_within(ev(s, d).where("term = 1"), ev(s, d).where("term = 2"), 1000),
    f"WITH {EV} SELECT a.obj_id AS a, b.obj_id AS b, (a.c0 - b.c0) * (a.c0 - b.c0) + (a.c1 - b.c1) * (a.c1 - b.c1) AS d FROM ev a, ev b WHERE a.term = 1 AND b.term = 2 AND (a.c0 - b.c0) * (a.c0 - b.c0) + (a.c1 - b.c1) * (a.c1 - b.c1) <= 1000000",
)


def _semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = ev(spark, sf_dir)
    near = [pairs_within(own.where("term = 1"), own.where(f"term = {t}"), 2000).select(F.col("a").alias("obj_id")) for t in (2, 3)]
    return own.where("term = 1").select("obj_id").join(near[0], "obj_id", "left_semi").join(near[1], "obj_id", "left_semi")


_WITHIN = "EXISTS (SELECT 1 FROM ev b WHERE b.term = {} AND (a.c0 - b.c0) * (a.c0 - b.c0) + (a.c1 - b.c1) * (a.c1 - b.c1) <= 4000000)"
add("semi_near", _semi, f"WITH {EV} SELECT obj_id FROM ev a WHERE term = 1 AND {_WITHIN.format(2)} AND {_WITHIN.format(3)}")
add("anti_unused_terms", lambda s, d: ev(s, d).select("term").distinct().join(read(s, d, "part").select(F.expr("cast(p_partkey % 100 AS int)").alias("term")).where("term < 60").distinct(), "term", "left_anti"), f"SELECT DISTINCT term FROM {duck('ev')} WHERE term NOT IN (SELECT cast(p_partkey % 100 AS int) FROM part WHERE p_partkey % 100 < 60)")
add("outer_labels", lambda s, d: read(s, d, "documents").select("doc_id", "lang").join(read(s, d, "labels"), "doc_id", "left").groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.count("quality").alias("labelled")), "SELECT lang, count(*) AS n, count(quality) AS labelled FROM documents LEFT JOIN labels USING (doc_id) GROUP BY lang")
add("full_outer_terms", lambda s, d: ev(s, d).where("term < 40").groupBy("term").agg(F.count(F.lit(1)).alias("a")).join(postings(s, d, "li100").where("term > 20").groupBy("term").agg(F.count(F.lit(1)).alias("b")), "term", "full"), f"SELECT term, a, b FROM (SELECT term, count(*) AS a FROM {duck('ev')} WHERE term < 40 GROUP BY term) FULL JOIN (SELECT term, count(*) AS b FROM {duck('li100')} WHERE term > 20 GROUP BY term) USING (term)")


def _nn(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nearest tuple of keyword 2 to each of keyword 1, by grid joins at a growing radius."""
    own = ev(spark, sf_dir)
    cand = grid.candidates(own, spark.createDataFrame([(0, 1, 2)], "query_id long, pos int, term int"))
    # Every tuple asks, also where several lie at one place; only the candidates are merged by place.
    anchors = own.where("term = 1").select(F.lit(0).cast("long").alias("query_id"), F.lit(0).alias("apos"), "obj_id", "c0", "c1")
    return grid.nearest(saved(cand, "candidates"), saved(anchors, "anchors")).select("anchor", F.col("gap").alias("d"), F.col("obj_id").alias("nearest"))


add("nn_per_term", _nn, f"WITH {EV} SELECT anchor, d, nearest FROM (SELECT a.obj_id AS anchor, (a.c0 - b.c0) * (a.c0 - b.c0) + (a.c1 - b.c1) * (a.c1 - b.c1) AS d, b.obj_id AS nearest FROM ev a, ev b WHERE a.term = 1 AND b.term = 2) QUALIFY row_number() OVER (PARTITION BY anchor ORDER BY d, nearest) = 1")


def timed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.expr(SP_WHEN).alias("minute"))


_KINDS = "SELECT min(event_type) FROM events"


def _asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = timed(spark, sf_dir)
    kind = own.agg(F.min("event_type").alias("k"))
    marked = own.crossJoin(F.broadcast(kind))  # one row
    return asof_join(marked.where("event_type <> k").select("user_id", "minute", "event_id"), marked.where("event_type = k").select("user_id", "minute", F.col("event_id").alias("prior")), "user_id", "minute", "prior")


add("asof_events", _asof, f"WITH e AS (SELECT event_id, user_id, event_type, {WHEN} AS minute FROM events) SELECT a.user_id, a.minute, a.event_id, (SELECT b.event_id FROM e b WHERE b.user_id = a.user_id AND b.event_type = ({_KINDS}) AND b.minute <= a.minute ORDER BY b.minute DESC, b.event_id DESC LIMIT 1) AS prior FROM e a WHERE a.event_type <> ({_KINDS})")


def _interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of one user's events at most 120 minutes apart, by minute buckets."""
    own = timed(spark, sf_dir)
    a = own.select("user_id", F.col("event_id").alias("a"), F.col("minute").alias("ma"), F.explode(F.array(*[F.floor(F.col("minute") / 120) + i for i in (0, 1)])).alias("bucket"))
    b = own.select("user_id", F.col("event_id").alias("b"), F.col("minute").alias("mb"), F.floor(F.col("minute") / 120).alias("bucket"))
    return a.join(b, ["user_id", "bucket"]).where((F.col("mb") >= F.col("ma")) & (F.col("mb") <= F.col("ma") + 120) & (F.col("a") != F.col("b"))).select("a", "b")


add("interval_events", _interval, f"WITH e AS (SELECT event_id, user_id, {WHEN} AS minute FROM events) SELECT a.event_id AS a, b.event_id AS b FROM e a JOIN e b ON a.user_id = b.user_id AND b.minute BETWEEN a.minute AND a.minute + 120 AND a.event_id <> b.event_id")

# --- aggregation ---
add("node_boxes", lambda s, d: leaves(s, d)[0].select("node", "lc0", "hc0", "lc1", "hc1"), f"SELECT cast(floor(c0 / {SIDE}) * 65536 + floor(c1 / {SIDE}) AS bigint) AS node, min(c0) AS lc0, max(c0) AS hc0, min(c1) AS lc1, max(c1) AS hc1 FROM {duck('ev')} GROUP BY 1")
add("term_boxes", lambda s, d: ev(s, d).groupBy("term").agg(F.min("c0").alias("lc0"), F.max("c0").alias("hc0"), F.min("c1").alias("lc1"), F.max("c1").alias("hc1")), f"SELECT term, min(c0) AS lc0, max(c0) AS hc0, min(c1) AS lc1, max(c1) AS hc1 FROM {duck('ev')} GROUP BY term")
add("term_freq", lambda s, d: postings(s, d, "ord").groupBy("term").agg(F.count(F.lit(1)).alias("n"), F.sum("c0").alias("s"), F.expr("cast(floor(avg(c1)) AS bigint)").alias("mean")), f"SELECT term, count(*) AS n, cast(sum(c0) AS bigint) AS s, cast(floor(avg(c1)) AS bigint) AS mean FROM {duck('ord')} GROUP BY term")
add("cell_masks", lambda s, d: leaves(s, d)[1].join(_bits(s, 20), "term").groupBy("node").agg(F.bit_or(F.expr("shiftleft(cast(1 AS bigint), bit)")).alias("mask")).select("node", "mask", F.bit_count("mask").cast("long").alias("n_terms")), f"SELECT cast(floor(c0 / {SIDE}) * 65536 + floor(c1 / {SIDE}) AS bigint) AS node, bit_or(cast(1 AS bigint) << (term - 1)) AS mask, cast(bit_count(bit_or(cast(1 AS bigint) << (term - 1))) AS bigint) AS n_terms FROM {duck('ev')} WHERE term BETWEEN 1 AND 20 GROUP BY 1")
add("tk_exact", lambda s, d: ev(s, d).agg(F.count_distinct("term").alias("tk"), F.count_distinct("c0", "c1").alias("places")), f"SELECT count(DISTINCT term) AS tk, count(DISTINCT (c0, c1)) AS places FROM {duck('ev')}")
add("tk_approx", lambda s, d: ev(s, d).agg(F.approx_count_distinct("term", 0.01).alias("tk"), F.percentile_approx("c0", [0.25, 0.5, 0.75]).alias("cuts")))
add("best_per_query", lambda s, d: ev(s, d).groupBy("term").agg(F.min_by("obj_id", F.struct("c1", "obj_id")).alias("lowest"), F.max_by("obj_id", F.struct("c1", "obj_id")).alias("highest")), f"SELECT term, arg_min(obj_id, (c1, obj_id)) AS lowest, arg_max(obj_id, (c1, obj_id)) AS highest FROM {duck('ev')} GROUP BY term")
add("collect_terms", lambda s, d: postings(s, d, "ev_kd3").groupBy("obj_id").agg(F.array_join(F.array_sort(F.collect_set("term")), ",").alias("terms"), F.count(F.lit(1)).alias("n")), f"SELECT obj_id, array_to_string(list_sort(list_distinct(list(term))), ',') AS terms, count(*) AS n FROM {duck('ev_kd3')} GROUP BY obj_id")
add("rollup_cells", lambda s, d: ev(s, d).where("term < 10").rollup("term", cell().alias("cell")).agg(F.count(F.lit(1)).alias("n")), f"SELECT term, cell, count(*) AS n FROM (SELECT term, {CELL} AS cell FROM {duck('ev')} WHERE term < 10) GROUP BY ROLLUP (term, cell)")
add("cube_parts", lambda s, d: read(s, d, "part").cube("p_brand", "p_size").agg(F.count(F.lit(1)).alias("n")), "SELECT p_brand, p_size, count(*) AS n FROM part GROUP BY CUBE (p_brand, p_size)")


def _grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    read(spark, sf_dir, "orders").createOrReplaceTempView("orders")
    return spark.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")


add("grouping_sets", _grouping_sets, "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
add("having_frequent", lambda s, d: postings(s, d, "ord").groupBy("term").agg(F.count(F.lit(1)).alias("n")).where("n >= 100"), f"SELECT term, count(*) AS n FROM {duck('ord')} GROUP BY term HAVING count(*) >= 100")
add("pivot_terms", lambda s, d: ev(s, d).groupBy(cell().alias("cell")).pivot("term", [1, 2, 3]).agg(F.count(F.lit(1))).select("cell", *[F.coalesce(F.col(str(i)), F.lit(0)).alias(f"t{i}") for i in (1, 2, 3)]), f"SELECT {CELL} AS cell, count(*) FILTER (term = 1) AS t1, count(*) FILTER (term = 2) AS t2, count(*) FILTER (term = 3) AS t3 FROM {duck('ev')} GROUP BY 1")

# --- windows and sorting ---


def _str_tiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = ev(spark, sf_dir).where("term < 5").withColumn("slab", F.ntile(5).over(Window.partitionBy("term").orderBy("c0", "obj_id")))
    return own.withColumn("tile", F.ntile(5).over(Window.partitionBy("term", "slab").orderBy("c1", "obj_id"))).select("obj_id", "term", F.col("slab").cast("long").alias("slab"), F.col("tile").cast("long").alias("tile"))


add("str_tiles", _str_tiles, f"SELECT obj_id, term, cast(slab AS bigint) AS slab, cast(ntile(5) OVER (PARTITION BY term, slab ORDER BY c1, obj_id) AS bigint) AS tile FROM (SELECT *, ntile(5) OVER (PARTITION BY term ORDER BY c0, obj_id) AS slab FROM {duck('ev')} WHERE term < 5)")


def _rank_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = postings(spark, sf_dir, "ord").groupBy("term").agg(F.count(F.lit(1)).alias("n"))
    w = Window.orderBy(F.desc("n"))  # over a row a keyword
    return n.select("term", F.rank().over(w).cast("long").alias("rank"), F.dense_rank().over(w).cast("long").alias("dense"), F.row_number().over(Window.orderBy(F.desc("n"), "term")).cast("long").alias("nth"), F.floor(F.cume_dist().over(w) * 1000).alias("cume"), F.floor(F.percent_rank().over(w) * 1000).alias("pct"))


add("rank_terms", _rank_terms, f"SELECT term, rank() OVER (ORDER BY n DESC) AS rank, dense_rank() OVER (ORDER BY n DESC) AS dense, row_number() OVER (ORDER BY n DESC, term) AS nth, cast(floor(cume_dist() OVER (ORDER BY n DESC) * 1000) AS bigint) AS cume, cast(floor(percent_rank() OVER (ORDER BY n DESC) * 1000) AS bigint) AS pct FROM (SELECT term, count(*) AS n FROM {duck('ord')} GROUP BY term)")


def _lag(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("term").orderBy("c0", "obj_id")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return ev(spark, sf_dir).where("term < 5").select("obj_id", (F.col("c0") - F.lag("c0").over(w)).alias("gap"), F.lead("obj_id").over(w).alias("next"), F.first("obj_id").over(w).alias("first"), F.last("obj_id").over(whole).alias("last"), F.nth_value("obj_id", 2).over(whole).alias("second"))


add("lag_zorder", _lag, f"SELECT obj_id, c0 - lag(c0) OVER w AS gap, lead(obj_id) OVER w AS next, first_value(obj_id) OVER w AS first, last_value(obj_id) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last, nth_value(obj_id, 2) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM {duck('ev')} WHERE term < 5 WINDOW w AS (PARTITION BY term ORDER BY c0, obj_id)")
add("cum_terms", lambda s, d: postings(s, d, "ord").groupBy("term").agg(F.count(F.lit(1)).alias("n")).withColumn("below", F.sum("n").over(Window.orderBy(F.desc("n"), "term").rowsBetween(Window.unboundedPreceding, -1))), f"SELECT term, n, cast(sum(n) OVER (ORDER BY n DESC, term ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS bigint) AS below FROM (SELECT term, count(*) AS n FROM {duck('ord')} GROUP BY term)")
add("range_events", lambda s, d: timed(s, d).withColumn("n", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy("minute").rangeBetween(-60, 0))).select("event_id", "n"), f"SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY minute RANGE BETWEEN 60 PRECEDING AND CURRENT ROW) AS n FROM (SELECT event_id, user_id, {WHEN} AS minute FROM events)")
add("top_orders", lambda s, d: read(s, d, "orders").select("o_orderkey", "o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(20), "SELECT o_orderkey, o_custkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5")

# --- sets, sampling, strings ---
_CELLS = lambda s, d, t: ev(s, d).where(f"term = {t}").select(cell(1024).alias("cell"))
_CELLS_SQL = "SELECT cast(floor(c0 / 1024) AS bigint) AS cell FROM ev WHERE term = {}"
for _name, _op, _sql in (("intersect_cells", "intersect", "INTERSECT"), ("except_cells", "subtract", "EXCEPT"), ("union_cells", "union", "UNION ALL"), ("except_all_cells", "exceptAll", "EXCEPT ALL")):
    add(_name, lambda s, d, op=_op: getattr(_CELLS(s, d, 1), op)(_CELLS(s, d, 2)), f"WITH {EV} {_CELLS_SQL.format(1)} {_sql} {_CELLS_SQL.format(2)}")


def hash_sample(rows: DataFrame, key: str, by: str, shares: dict) -> DataFrame:
    """About a share of the rows of each value of `by`, chosen by a hash of their key: the same rows in any run, order or partitioning."""
    least = F.create_map(*[F.lit(x) for v, share in shares.items() for x in (v, f"{min(int(share * (1 << 32)), (1 << 32) - 1):08x}")])
    return rows.where(F.substring(F.md5(F.col(key).cast("string").cast("binary")), 1, 8) < F.try_element_at(least, F.col(by)))


add("sample_terms", lambda s, d: hash_sample(ev(s, d), "obj_id", "term", {1: 0.5, 2: 0.25}), f"SELECT * FROM {duck('ev')} WHERE (term = 1 AND substr(md5(cast(obj_id AS varchar)), 1, 8) < '80000000') OR (term = 2 AND substr(md5(cast(obj_id AS varchar)), 1, 8) < '40000000')")
add("token_df", lambda s, d: geotag.token_df(read(s, d, "documents").select(F.col("doc_id").alias("obj_id"), F.explode(geotag.tokens_of(F.col("text"))).alias("token"))), "SELECT token, count(DISTINCT doc_id) AS df FROM (SELECT doc_id, unnest(list_distinct(list_filter(regexp_extract_all(lower(text), '([a-z]+)', 1), lambda t: length(t) >= 3))) AS token FROM documents) GROUP BY token")
add("pages_tokens", lambda s, d: read(s, d, "pages").select("page_id", F.size(geotag.tokens_of(geotag.stripped(F.col("html")))).cast("long").alias("n")), "SELECT page_id, len(list_distinct(list_filter(regexp_extract_all(lower(regexp_replace(html, '<[^>]*>', ' ', 'g')), '([a-z]+)', 1), lambda t: length(t) >= 3))) AS n FROM pages")
add("string_parts", lambda s, d: read(s, d, "part").select("p_partkey", F.upper(F.trim("p_name")).alias("u"), F.concat_ws("|", "p_brand", F.substring("p_type", 1, 5)).alias("key"), F.translate("p_brand", "#", "-").alias("b"), F.split("p_name", " ")[0].alias("w")), "SELECT p_partkey, upper(trim(p_name)) AS u, concat_ws('|', p_brand, substring(p_type, 1, 5)) AS key, translate(p_brand, '#', '-') AS b, split_part(p_name, ' ', 1) AS w FROM part")

# --- dates, maths, arrays, maps, json ---
add("time_axes", lambda s, d: read(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01").cast("date")).cast("long").alias("days"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month")), "SELECT o_orderkey, year(o_orderdate) AS y, date_diff('day', DATE '1995-01-01', cast(o_orderdate AS date)) AS days, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month FROM orders")
add("math_metrics", lambda s, d: ev(s, d).select("obj_id", F.abs(F.col("c0") - F.col("c1")).alias("l1"), F.greatest("c0", "c1").alias("linf"), F.floor(F.sqrt((F.col("c0") * F.col("c0") + F.col("c1") * F.col("c1")).cast("double"))).alias("l2"), F.pmod(F.col("c0") - 20000, F.lit(7)).alias("m")), f"SELECT obj_id, abs(c0 - c1) AS l1, greatest(c0, c1) AS linf, cast(floor(sqrt(cast(c0 * c0 + c1 * c1 AS double))) AS bigint) AS l2, ((c0 - 20000) % 7 + 7) % 7 AS m FROM {duck('ev')}")


def _arrays(spark: SparkSession, sf_dir: str) -> DataFrame:
    sets = postings(spark, sf_dir, "ev_kd3").groupBy("obj_id").agg(F.array_sort(F.collect_set("term")).alias("t"))
    return sets.select(
        "obj_id", F.array_join(F.transform("t", lambda x: x * 2), ",").alias("doubled"), F.exists("t", lambda x: x > 90).alias("high"), F.forall("t", lambda x: x > 5).alias("all5"),
        F.aggregate("t", F.lit(0), lambda s, x: s + x).cast("long").alias("total"), F.array_join(F.slice("t", 1, 2), ",").alias("head"), F.size(F.array_union("t", F.array(F.lit(1), F.lit(2)))).cast("long").alias("n"),
    )


add("array_sets", _arrays, f"SELECT obj_id, array_to_string(list_transform(t, lambda x: x * 2), ',') AS doubled, len(list_filter(t, lambda x: x > 90)) > 0 AS high, len(list_filter(t, lambda x: x > 5)) = len(t) AS all5, cast(list_sum(t) AS bigint) AS total, array_to_string(t[1:2], ',') AS head, cast(len(list_distinct(list_concat(t, [1, 2]))) AS bigint) AS n FROM (SELECT obj_id, list_sort(list_distinct(list(term))) AS t FROM {duck('ev_kd3')} GROUP BY obj_id)")


def _maps(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = ev(spark, sf_dir).where("term < 8").groupBy(cell().alias("cell"), "term").agg(F.count(F.lit(1)).alias("n"))
    maps = n.groupBy("cell").agg(F.map_from_entries(F.collect_list(F.struct("term", "n"))).alias("m"))
    big = F.map_filter("m", lambda k, v: v >= 8)
    return maps.select("cell", F.size("m").cast("long").alias("terms"), F.size(big).cast("long").alias("big"), F.coalesce(F.array_max(F.map_values(F.transform_values("m", lambda k, v: v * 10))), F.lit(0)).alias("most"))


add("doc_term_map", _maps, f"SELECT cell, count(*) AS terms, count(*) FILTER (n >= 8) AS big, max(n) * 10 AS most FROM (SELECT {CELL} AS cell, term, count(*) AS n FROM {duck('ev')} WHERE term < 8 GROUP BY 1, 2) GROUP BY cell")
add("json_props", lambda s, d: read(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k int")["k"].cast("long").alias("parsed"), F.to_json(F.struct(F.col("event_id").alias("id"))).alias("j")), "SELECT event_id, cast(json_extract_string(props, '$.k') AS bigint) AS k, cast(json_extract_string(props, '$.k') AS bigint) AS parsed, '{\"id\":' || event_id || '}' AS j FROM events")


def _exists(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev(spark, sf_dir).createOrReplaceTempView("placed")
    return spark.sql(f"SELECT term, count(*) AS n FROM placed a WHERE c1 > (SELECT avg(c1) FROM placed) AND EXISTS (SELECT 1 FROM placed b WHERE b.term = 7 AND floor(b.c0 / {SIDE}) = floor(a.c0 / {SIDE})) AND term IN (SELECT term FROM placed WHERE c0 < 2000) GROUP BY term")


add("sql_exists_terms", _exists, f"WITH {EV} SELECT term, count(*) AS n FROM ev a WHERE c1 > (SELECT avg(c1) FROM ev) AND EXISTS (SELECT 1 FROM ev b WHERE b.term = 7 AND floor(b.c0 / {SIDE}) = floor(a.c0 / {SIDE})) AND term IN (SELECT term FROM ev WHERE c0 < 2000) GROUP BY term")

# --- batch twins of the streaming operators ---
add("tumble_terms", lambda s, d: timed(s, d).groupBy(F.floor(F.col("minute") / 1440).alias("day"), "event_type").agg(F.count(F.lit(1)).alias("n")), f"SELECT cast(floor(minute / 1440) AS bigint) AS day, event_type, count(*) AS n FROM (SELECT event_type, {WHEN} AS minute FROM events) GROUP BY 1, 2")
add("slide_terms", lambda s, d: timed(s, d).select(F.explode(F.sequence(F.floor(F.col("minute") / 720) - 1, F.floor(F.col("minute") / 720))).alias("w")).groupBy("w").agg(F.count(F.lit(1)).alias("n")), f"SELECT w, count(*) AS n FROM (SELECT unnest([cast(floor(minute / 720) AS bigint) - 1, cast(floor(minute / 720) AS bigint)]) AS w FROM (SELECT {WHEN} AS minute FROM events)) GROUP BY w")


def _sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("minute", "event_id")
    gaps = timed(spark, sf_dir).withColumn("new", F.coalesce((F.col("minute") - F.lag("minute").over(w) > 720).cast("int"), F.lit(1)))
    return gaps.withColumn("nth", F.sum("new").over(w)).groupBy("user_id", "nth").agg(F.min("minute").alias("begin"), F.max("minute").alias("last"), F.count(F.lit(1)).alias("n")).drop("nth")


add("session_users", _sessions, f"WITH e AS (SELECT event_id, user_id, {WHEN} AS minute FROM events), g AS (SELECT *, CASE WHEN minute - lag(minute) OVER w > 720 OR lag(minute) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM e WINDOW w AS (PARTITION BY user_id ORDER BY minute, event_id)), n AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY minute, event_id) AS nth FROM g) SELECT user_id, min(minute) AS begin, max(minute) AS last, count(*) AS n FROM n GROUP BY user_id, nth")


def _udaf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Smallest group of keywords 1..3 within each cell, by a grouped Arrow kernel: the check of the leaf solve."""
    from closegroups.functions.kernels import minimal_diameters

    return minimal_diameters(ev(spark, sf_dir).where("term BETWEEN 1 AND 3"), SIDE, (1, 2, 3))


add("cell_groups", _udaf, f"WITH {EV}, e AS (SELECT *, cast(floor(c0 / {SIDE}) * 65536 + floor(c1 / {SIDE}) AS bigint) AS node FROM ev) SELECT a.node, min(greatest((a.c0 - b.c0) * (a.c0 - b.c0) + (a.c1 - b.c1) * (a.c1 - b.c1), (a.c0 - c.c0) * (a.c0 - c.c0) + (a.c1 - c.c1) * (a.c1 - c.c1), (b.c0 - c.c0) * (b.c0 - c.c0) + (b.c1 - c.c1) * (b.c1 - c.c1))) AS d FROM e a JOIN e b ON a.node = b.node JOIN e c ON a.node = c.node WHERE a.term = 1 AND b.term = 2 AND c.term = 3 GROUP BY a.node")


def _udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    from closegroups.functions.kernels import register_tight_group

    register_tight_group(spark)
    ev(spark, sf_dir).where("term BETWEEN 1 AND 3").withColumn("node", F.expr(f"cast(floor(c0 / {SIDE}) * 65536 + floor(c1 / {SIDE}) AS bigint)")).createOrReplaceTempView("celled")
    return spark.sql("SELECT node, d FROM tight_group(TABLE(SELECT node, obj_id, c0, c1, term FROM celled) PARTITION BY (node), '1,2,3')")



add("udtf_tight_group", _udtf, ORACLES["cell_groups"])

__all__ = ["ORACLES", "QUERIES"]

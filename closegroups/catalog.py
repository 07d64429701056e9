"""Registered queries of the methods, variants, baselines and workloads, with their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from closegroups import oracles
from closegroups.api import closest_group, expand_fuzzy, flat, partial_group, sql_closest_group
from closegroups.functions.shared import saved
from closegroups.model import GroupQuery, to_postings
from closegroups.operators import experimental, geotag, grid, lattice_frames, tree
from closegroups.plans.index import build_index
from closegroups.sources.views import axes_of, class_ranges, postings, register, sql_of

Run = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Run] = {}
ORACLES: dict[str, str] = {}

SIDE, NEAR = 4096, 4096 * 4096  # tiling and squared threshold of the queries on fixed leaves


def add(name: str, run: Run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql is not None:
        ORACLES[name] = sql


def axes_count(view: str) -> int:
    return int(view[4:]) if view.startswith("li4_") else int(view[3:]) if view.startswith("emb") else 2


def group(name: str, view: str, terms, metric: str = "l2", k: int = 1, strategy: str = "grid", oracle=oracles.chain, leaf: int = 512, **options) -> None:
    terms = list(terms)

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        own = postings(spark, sf_dir, view)
        query = GroupQuery(tuple(terms), metric, k)
        if strategy == "tree":
            index = build_index(own, 30, leaf)
            return flat(tree.search(index, {0: query}, **options), query.m)
        return flat(closest_group(own, query, strategy, **options), query.m)

    add(name, run, oracle(view, terms, axes_count(view), metric, k))


def first(m: int) -> list[int]:
    return list(range(1, m + 1))


# --- methods and variants ---------------------------------------------------------------------------------------

for _metric in ("l2", "l1", "linf"):
    group(f"ckg_m3_{_metric}", "ev", first(3), _metric, oracle=oracles.product)
for _m in (2, 5, 8):
    group(f"ckg_m{_m}", "ev", first(_m))
group("ckg_auto_m4", "ev", first(4), strategy="auto")
for _m in (2, 3):
    group(f"nl_m{_m}", "ev", first(_m), strategy="nested_loop", oracle=oracles.product)
for _m in (3, 5):
    group(f"multiway_m{_m}", "ev", first(_m), strategy="multiway")
group("multiway_topdown_m3", "ev", first(3), strategy="multiway", topdown=True)
for _m in (3, 5, 8):
    group(f"tree_m{_m}", "ev", first(_m), strategy="tree")
group("tree_m5_bestfirst", "ev", first(5), strategy="tree", order="best_first")
group("tree_m5_falling", "ev", first(5), strategy="tree", order="falling", how="cell")
for _checks in ("none", "distance", "keyword", "both"):
    group(f"tree_checks_{_checks}_m4", "ev", first(4), strategy="tree", leaf=1024, checks=_checks)
group("tree_exact_m4", "ev", first(4), strategy="tree", leaf=1024, keyword_check="exact")
group("tree_pooled_m4", "ev", first(4), strategy="tree", leaf=1024, cross="lattice")
group("tree_bound_cell_m4", "ev", first(4), strategy="tree", how="cell")
group("tree_bound_sample_m4", "ev", first(4), strategy="tree", how="sample")
group("grid_m5", "ev", first(5))
group("grid_zero_diameter", "ev_kd3", first(3))
group("topk_groups", "ev", first(3), k=10, oracle=oracles.product)


def _zorder(spark: SparkSession, sf_dir: str) -> DataFrame:
    return flat(tree.search(build_index(postings(spark, sf_dir, "ev"), 30, 512, "zorder"), {0: GroupQuery(tuple(first(5)))}), 5)


add("tree_zorder_m5", _zorder, oracles.chain("ev", first(5)))


def _sql_ckg(spark: SparkSession, sf_dir: str) -> DataFrame:
    postings(spark, sf_dir, "ev").createOrReplaceTempView("placed_events")
    return flat(sql_closest_group(spark, "placed_events", first(3)), 3)


add("sql_ckg_m3", _sql_ckg, oracles.product("ev", first(3)))


def _batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    terms = grid.query_table(spark, {q: GroupQuery((q, q + 1, q + 2)) for q in range(20)})
    found = grid.closest_groups(postings(spark, sf_dir, "ev"), terms, 3)
    return found.select("query_id", "d", *[F.col("ids")[i].alias(f"id{i + 1}") for i in range(3)])


add("batch_queries", _batch, " UNION ALL ".join(f"SELECT cast({q} AS bigint) AS query_id, * FROM ({oracles.product('ev', [q, q + 1, q + 2])})" for q in range(20)))

# --- first thresholds --------------------------------------------------------------------------------------------


def _bound_anchor(spark: SparkSession, sf_dir: str) -> DataFrame:
    cand = grid.candidates(postings(spark, sf_dir, "ev"), grid.query_table(spark, {0: GroupQuery(tuple(first(5)))}))
    anchors = cand.join(grid.rarest(cand), "query_id").where(F.col("pos") == F.col("apos")).drop("pos")
    # The anchor of the cell's group has all keywords within its diameter, so the best anchor's group is within twice that.
    twice = grid.cell_bound(cand, 5).withColumn("bound", F.col("bound") * 4)
    found = grid.anchor_bound(grid.near_anchors(cand, anchors, twice, "l2"), 5, axes_of(cand), "l2")
    return flat(found.withColumnRenamed("bound", "d"), 5)


def _bound_anchor_sql() -> str:
    pairs = ", ".join(oracles.dist(f"g{i}", f"g{j}", 2) for i in range(5) for j in range(i + 1, 5))
    joins = " ".join(f"JOIN near g{i} ON g{i}.anchor = g0.anchor AND g{i}.pos = {i}" for i in range(1, 5))
    return f"""WITH v AS MATERIALIZED (SELECT min(obj_id) AS obj_id, c0, c1, term - 1 AS pos FROM ({sql_of('ev', 'duck')}) WHERE term BETWEEN 1 AND 5 GROUP BY c0, c1, term),
      r AS (SELECT pos FROM v GROUP BY pos ORDER BY count(*), pos LIMIT 1),
      a AS MATERIALIZED (SELECT * FROM v WHERE pos = (SELECT pos FROM r)),
      near AS MATERIALIZED (SELECT anchor, pos, obj_id, c0, c1 FROM (
        SELECT a.obj_id AS anchor, v.pos, v.obj_id, v.c0, v.c1, row_number() OVER (PARTITION BY a.obj_id, v.pos ORDER BY CASE WHEN v.pos = a.pos THEN CASE WHEN v.obj_id = a.obj_id THEN 0 ELSE 1 END ELSE {oracles.dist('a', 'v', 2)} END, v.obj_id) AS nth FROM a, v) WHERE nth = 1)
      SELECT cast(greatest({pairs}) AS bigint) AS d, {', '.join(f'g{i}.obj_id AS id{i + 1}' for i in range(5))} FROM (SELECT * FROM near WHERE pos = 0) g0 {joins} ORDER BY d, id1, id2, id3, id4, id5 LIMIT 1"""


add("bound_anchor_m5", _bound_anchor, _bound_anchor_sql())


def _bound_cell(spark: SparkSession, sf_dir: str) -> DataFrame:
    cand = grid.candidates(postings(spark, sf_dir, "ev"), grid.query_table(spark, {0: GroupQuery(tuple(first(5)))}))
    return flat(grid.cell_bound(cand, 5).withColumnRenamed("bound", "d"), 5)


def _bound_cell_sql() -> str:
    levels = " UNION ALL ".join(f"SELECT {i} AS lv, cast({s} AS bigint) AS side" for i, s in enumerate(grid.LEVELS))
    pairs = ", ".join(oracles.dist(f"g{i}", f"g{j}", 2) for i in range(5) for j in range(i + 1, 5))
    members = ", ".join(f"(SELECT w.* FROM w WHERE term = {i + 1} ORDER BY obj_id LIMIT 1) g{i}" for i in range(5))
    return f"""WITH v AS MATERIALIZED (SELECT * FROM ({sql_of('ev', 'duck')}) WHERE term BETWEEN 1 AND 5),
      cells AS (SELECT lv, cast(floor(c0 / side) AS bigint) AS g0, cast(floor(c1 / side) AS bigint) AS g1, any_value(side) AS side FROM v, ({levels}) GROUP BY 1, 2, 3 HAVING count(DISTINCT term) = 5),
      b AS MATERIALIZED (SELECT * FROM cells ORDER BY lv, g0, g1 LIMIT 1),
      w AS MATERIALIZED (SELECT v.* FROM v, b WHERE floor(c0 / side) = b.g0 AND floor(c1 / side) = b.g1)
      SELECT cast(greatest({pairs}) AS bigint) AS d, {', '.join(f'g{i}.obj_id AS id{i + 1}' for i in range(5))} FROM {members}"""


add("bound_cell_m5", _bound_cell, _bound_cell_sql())

# --- data model --------------------------------------------------------------------------------------------------

_OBJECTS = "SELECT obj_id, c0, c1, collect_set(term) AS terms FROM ({}) GROUP BY obj_id, c0, c1"


def _split(spark: SparkSession, sf_dir: str) -> DataFrame:
    register(spark, sf_dir, "events")
    return to_postings(spark.sql(_OBJECTS.format(sql_of("ev_kd3")))).select("obj_id", "c0", "c1", "term")


add("postings_split", _split, f"SELECT DISTINCT obj_id, c0, c1, term FROM ({sql_of('ev_kd3', 'duck')})")


def _multi_object(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = closest_group(postings(spark, sf_dir, "ev_kd3"), GroupQuery((1, 2, 3)), "grid")
    return found.select("d", F.size(F.array_distinct("ids")).cast("long").alias("n_objects"))


add("multi_object_answer", _multi_object, f"SELECT d, cast(len(list_distinct([id1, id2, id3])) AS bigint) AS n_objects FROM ({oracles.chain('ev_kd3', [1, 2, 3])})")

# --- index summaries on a fixed tiling ---------------------------------------------------------------------------

_NODE = f"cast(floor(c0 / {SIDE}) * 65536 + floor(c1 / {SIDE}) AS bigint)"
_BOX = "min(c0) AS lc0, max(c0) AS hc0, min(c1) AS lc1, max(c1) AS hc1"
_EV = f"ev AS MATERIALIZED (SELECT *, {_NODE} AS node FROM ({sql_of('ev', 'duck')}))"


def leaves(spark: SparkSession, sf_dir: str, terms: int | None = None) -> tuple[DataFrame, DataFrame]:
    own = postings(spark, sf_dir, "ev")
    return lattice_frames.grid_leaves(own if terms is None else own.where(F.col("term").between(1, terms)), SIDE)


def _bits(spark: SparkSession, m: int) -> DataFrame:
    return spark.createDataFrame([(t, t - 1) for t in range(1, m + 1)], "term int, bit int")


add("index_leaf_boxes", lambda s, d: leaves(s, d)[0].select("node", "cnt", "lc0", "hc0", "lc1", "hc1"), f"WITH {_EV} SELECT node, count(*) AS cnt, {_BOX} FROM ev GROUP BY node")
add("index_term_boxes", lambda s, d: leaves(s, d)[1].select("node", "term", "cnt", "lc0", "hc0", "lc1", "hc1"), f"WITH {_EV} SELECT node, term, count(*) AS cnt, {_BOX} FROM ev GROUP BY node, term")
add(
    "index_masks",
    lambda s, d: leaves(s, d)[1].join(_bits(s, 5), "term").groupBy("node").agg(F.bit_or(F.expr("shiftleft(cast(1 AS bigint), bit)")).alias("mask")),
    f"WITH {_EV} SELECT node, cast(sum(DISTINCT cast(power(2, term - 1) AS bigint)) AS bigint) AS mask FROM ev WHERE term BETWEEN 1 AND 5 GROUP BY node",
)

_GAP = "(greatest({0}.lc0 - {1}.hc0, {1}.lc0 - {0}.hc0, 0) * greatest({0}.lc0 - {1}.hc0, {1}.lc0 - {0}.hc0, 0) + greatest({0}.lc1 - {1}.hc1, {1}.lc1 - {0}.hc1, 0) * greatest({0}.lc1 - {1}.hc1, {1}.lc1 - {0}.hc1, 0))"
_NODES = f"n AS MATERIALIZED (SELECT node, {_BOX} FROM ev WHERE term BETWEEN 1 AND 3 GROUP BY node)"
_TERMS = f"t AS MATERIALIZED (SELECT node, term, {_BOX} FROM ev WHERE term BETWEEN 1 AND 3 GROUP BY node, term)"


def _near_pairs(nodes: DataFrame) -> DataFrame:
    return lattice_frames.lattice_levels(nodes, NEAR, 2)[1].select(F.col("members")[0].alias("x"), F.col("members")[1].alias("y"))


def _matrix_pair(spark: SparkSession, sf_dir: str) -> DataFrame:
    nodes, terms = leaves(spark, sf_dir, 3)
    rows = lattice_frames.pair_matrices(terms, _near_pairs(nodes), _bits(spark, 3), 3, NEAR)
    return rows.select("x", "y", ((F.col("m0") != 0) | (F.col("m1") != 0) | (F.col("m2") != 0)).alias("alive"))


_NEAR = f"SELECT a.node AS x, b.node AS y FROM n a JOIN n b ON a.node < b.node WHERE {_GAP.format('a', 'b')} <= {NEAR}"
add("matrix_pair", _matrix_pair, f"WITH {_EV}, {_NODES}, {_TERMS}, p AS ({_NEAR}) SELECT x, y, EXISTS (SELECT 1 FROM t a, t b WHERE a.node = x AND b.node = y AND a.term <> b.term AND {_GAP.format('a', 'b')} <= {NEAR}) AS alive FROM p")


def _matrix_chain3(spark: SparkSession, sf_dir: str) -> DataFrame:
    nodes, terms = leaves(spark, sf_dir, 3)
    levels = lattice_frames.lattice_levels(nodes, NEAR, 3)
    pairs = levels[1].select(F.col("members")[0].alias("x"), F.col("members")[1].alias("y"))
    rows = lattice_frames.pair_matrices(terms, pairs, _bits(spark, 3), 3, NEAR)
    triples = levels[2].select(*[F.col("members")[i].alias(c) for i, c in enumerate("xyz")])
    return lattice_frames.chain3(rows, triples, 3)


_TRIPLES = "q AS (SELECT p.x, p.y, r.y AS z FROM p JOIN p r ON p.y = r.x WHERE EXISTS (SELECT 1 FROM p s WHERE s.x = p.x AND s.y = r.y))"
add(
    "matrix_chain3", _matrix_chain3,
    f"WITH {_EV}, {_NODES}, {_TERMS}, p AS MATERIALIZED ({_NEAR}), {_TRIPLES}, "
    f"ok AS MATERIALIZED (SELECT a.node AS na, a.term AS ta, b.node AS nb, b.term AS tb FROM t a, t b WHERE a.node < b.node AND a.term <> b.term AND {_GAP.format('a', 'b')} <= {NEAR}), "
    "alive AS (SELECT DISTINCT u.na AS x, u.nb AS y, w.nb AS z FROM ok u JOIN ok w ON u.nb = w.na AND u.tb = w.ta JOIN ok e ON e.na = u.na AND e.ta = u.ta AND e.nb = w.nb AND e.tb = w.tb) "
    "SELECT q.x, q.y, q.z, alive.x IS NOT NULL AS alive FROM q LEFT JOIN alive ON q.x = alive.x AND q.y = alive.y AND q.z = alive.z",
)


def _feasible(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of leaves whose grown boxes meet within both leaves' reach, in the largest-axis metric."""
    pairs = lattice_frames.lattice_levels(leaves(spark, sf_dir, 3)[0], SIDE, 2, "linf")[1]
    return pairs.select(F.col("members")[0].alias("x"), F.col("members")[1].alias("y"))


add("feasible_pairs", _feasible, f"WITH {_EV}, {_NODES} SELECT a.node AS x, b.node AS y FROM n a JOIN n b ON a.node < b.node WHERE greatest(a.lc0 - b.hc0, b.lc0 - a.hc0, a.lc1 - b.hc1, b.lc1 - a.hc1) <= {SIDE}")


def _level(size: int) -> Run:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        sets = lattice_frames.lattice_levels(leaves(spark, sf_dir, 3)[0], NEAR, size)[-1]
        return sets.select(*[F.col("members")[i].alias(c) for i, c in zip(range(size), "xyz", strict=False)])

    return run


add("lattice_level2", _level(2), f"WITH {_EV}, {_NODES} {_NEAR}")
add("lattice_level3", _level(3), f"WITH {_EV}, {_NODES}, p AS MATERIALIZED ({_NEAR}), {_TRIPLES} SELECT * FROM q")


def _leaf_solve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The best group of keywords 1..3 inside the first two leaves of the fixed tiling."""
    from closegroups.plans.index import Index

    own = postings(spark, sf_dir, "ev").withColumn("leaf", F.expr(_NODE))
    two = [0, 1]
    index = Index(own, None, None, 1, "str", 30, SIDE)
    terms = grid.query_table(spark, {0: GroupQuery((1, 2, 3))})
    frontier = spark.createDataFrame([(0, 1 << 60, two)], "query_id long, delta long, members array<long>")
    return flat(tree.solve_leaves(frontier, index, terms, 3, "l2"), 3)


add("leaf_solve", _leaf_solve, f"SELECT d, id1, id2, id3 FROM (SELECT greatest({oracles.dist('a', 'b', 2)}, {oracles.dist('a', 'c', 2)}, {oracles.dist('b', 'c', 2)}) AS d, a.obj_id AS id1, b.obj_id AS id2, c.obj_id AS id3, len(list_distinct([a.node, b.node, c.node])) AS k FROM ev a, ev b, ev c WHERE a.term = 1 AND b.term = 2 AND c.term = 3 AND a.node IN (0, 1) AND b.node IN (0, 1) AND c.node IN (0, 1)) WHERE k = 2 ORDER BY d, id1, id2, id3 LIMIT 1".replace("SELECT d, id1", f"WITH {_EV} SELECT d, id1", 1))

# --- workloads ---------------------------------------------------------------------------------------------------

_BY_M = {3: "multiway", 5: "grid", 7: "tree", 8: "tree"}
for _tk in (50, 100, 200, 400):
    for _m in (3, 5, 7):
        group(f"w1_tk{_tk}_m{_m}", f"li{_tk}", first(_m), strategy=_BY_M[_m], leaf=4096)
for _m in (3, 5):
    for _how in ("multiway", "tree"):
        group(f"w1_tk100_{_how}_m{_m}", "li100", first(_m), strategy=_how, leaf=4096)
for _m in (3, 5, 7, 8):
    group(f"w2_ds_m{_m}", "ev", first(_m), strategy=_BY_M[_m])
    group(f"w2_li_m{_m}", "li4_2", first(_m), strategy="grid")
    for _how in ("multiway", "tree"):  # the two methods that the size sweep compares
        group(f"w2_li_{_how}_m{_m}", "li4_2", first(_m), strategy=_how, leaf=4096)
for _kd in range(1, 7):
    group(f"w3_kd{_kd}_m3", f"ev_kd{_kd}", [10, 13, 16], strategy="tree", leaf=4096)
    group(f"w3_kd{_kd}_m5", f"ev_kd{_kd}", first(5), strategy="grid")
for _d in (2, 3, 4):
    for _m in (3, 5, 7):
        group(f"w4_dm{_d}_m{_m}", f"li4_{_d}", first(_m), strategy="grid" if _m != 5 else "tree", leaf=4096)
    group(f"w4_emb_d{_d}", f"emb{_d}", [0, 1, 2])
_FACETS = ["brand:Brand#2", "name:small", "noun:ring", "type:ECONOMY", "flag:R", "status:O"]


def _parts_kd6(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Six natural keywords an object; the text keywords are numbered by a hash on both sides."""
    register(spark, sf_dir, "lineitem", "part")
    own = spark.sql(sql_of("lp")).dropna().withColumn("term", F.xxhash64("term"))
    asked = spark.createDataFrame([(0, i, w) for i, w in enumerate(_FACETS)], "query_id long, pos int, word string")
    return flat(grid.closest_groups(own, asked.select("query_id", "pos", F.xxhash64("word").alias("term")), len(_FACETS)), len(_FACETS))


add("w3_parts_kd6", _parts_kd6, oracles.chain("lp", [f"'{w}'" for w in _FACETS]))
group("w4_emb_d8", "emb8", [0, 1, 2])
group("w4_products", "prod", [1, 2, 3])
group("w4_customers", "cu", [0, 1, 2])
_TOP = [c for c, _, _ in class_ranges()]
for _m in range(2, 9):
    group(f"w5_top{_m}", "ord", _TOP[:_m][::-1], strategy="tree" if _m in (3, 5) else "grid", leaf=2048)
group("w5_mid3", "ord", [43, 61, 21], strategy="multiway")
group("w5_ps_top5", "ord_ps", [0, 3, 6, 9, 12])
group("w5_docs_top", "doc", [0, 5, 9], strategy="auto")

# --- geotagging --------------------------------------------------------------------------------------------------


def places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(obj_id, c0, c1, text) of the documents; where no doc_id repeats, which is the rule, each row has its own place and nothing is joined."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    if geotag.unique(docs, "doc_id"):
        register(spark, sf_dir, "documents")
        return spark.sql(sql_of("doc_text")).dropna(subset=["obj_id", "c0", "c1", "term"]).drop("term")
    own = postings(spark, sf_dir, "doc").select("obj_id", "c0", "c1")
    return own.join(docs.select(F.col("doc_id").alias("obj_id"), "text"), "obj_id")


TURNS = 1 << 20  # turns that a conversation may have


def query_texts(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    own = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    if table == "benchmark":
        return own.select(F.col("item_id").alias("query_id"), "text")
    if table == "pages":
        return own.select(F.col("page_id").alias("query_id"), geotag.stripped(F.col("html")).alias("text"))
    return own.select((F.col("conv_id") * TURNS + F.col("turn")).alias("query_id"), "text")


def _geotag(table: str) -> Run:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        found = geotag.geotag(query_texts(spark, sf_dir, table), places(spark, sf_dir))
        return found.select("query_id", "d", *[F.col("ids")[i].alias(f"id{i + 1}") for i in range(3)])

    return run


_TOKENS = "list_distinct(list_filter(regexp_extract_all(lower(text), '([a-z]+)', 1), lambda t: length(t) >= 3))"
_QTEXT = {"pages": "SELECT page_id AS query_id, regexp_replace(html, '<[^>]*>', ' ', 'g') AS text FROM pages", "benchmark": "SELECT item_id AS query_id, text FROM benchmark", "conversations": f"SELECT conv_id * {TURNS} + turn AS query_id, text FROM conversations"}


def _picked_sql(table: str) -> str:
    return f"""pl AS MATERIALIZED (SELECT obj_id, c0, c1 FROM ({sql_of('doc', 'duck')})),
      tk AS MATERIALIZED (SELECT doc_id AS obj_id, unnest({_TOKENS}) AS token FROM documents),
      df AS MATERIALIZED (SELECT token, count(DISTINCT obj_id) AS df FROM tk GROUP BY token),
      qt AS (SELECT query_id, unnest({_TOKENS}) AS token FROM ({_QTEXT[table]})),
      pk AS (SELECT query_id, token, df, row_number() OVER (PARTITION BY query_id ORDER BY df, token) - 1 AS pos FROM qt JOIN df USING (token)),
      p3 AS MATERIALIZED (SELECT * FROM pk WHERE pos < 3 AND query_id IN (SELECT query_id FROM pk WHERE pos = 2))"""


def _geotag_sql(table: str) -> str:
    member = lambda i: f"(SELECT p3.query_id, tk.obj_id, pl.c0, pl.c1 FROM p3 JOIN tk USING (token) JOIN pl USING (obj_id) WHERE p3.pos = {i})"
    d = f"greatest({oracles.dist('a', 'b', 2)}, {oracles.dist('a', 'c', 2)}, {oracles.dist('b', 'c', 2)})"
    return f"""WITH {_picked_sql(table)}, m0 AS MATERIALIZED {member(0)}, m1 AS MATERIALIZED {member(1)}, m2 AS MATERIALIZED {member(2)},
      ab AS MATERIALIZED (SELECT a.query_id, min(greatest(r1, r2)) * 4 AS bound FROM (SELECT a.query_id, a.obj_id, min({oracles.dist('a', 'b', 2)}) AS r1 FROM m0 a JOIN m1 b USING (query_id) GROUP BY 1, 2) a JOIN (SELECT a.query_id, a.obj_id, min({oracles.dist('a', 'b', 2)}) AS r2 FROM m0 a JOIN m2 b USING (query_id) GROUP BY 1, 2) b USING (query_id, obj_id) GROUP BY 1),
      two AS MATERIALIZED (SELECT a.query_id, bound, a.obj_id AS i1, a.c0 AS a0, a.c1 AS a1, b.obj_id AS i2, b.c0 AS b0, b.c1 AS b1 FROM m0 a JOIN ab USING (query_id) JOIN m1 b ON a.query_id = b.query_id AND {oracles.dist('a', 'b', 2)} <= bound),
      g AS (SELECT query_id, cast(greatest((a0 - b0) * (a0 - b0) + (a1 - b1) * (a1 - b1), (a0 - c.c0) * (a0 - c.c0) + (a1 - c.c1) * (a1 - c.c1), (b0 - c.c0) * (b0 - c.c0) + (b1 - c.c1) * (b1 - c.c1)) AS bigint) AS d, i1, i2, c.obj_id AS i3 FROM two JOIN m2 c USING (query_id) WHERE (a0 - c.c0) * (a0 - c.c0) + (a1 - c.c1) * (a1 - c.c1) <= bound),
      r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY d, i1, i2, i3) AS nth FROM g)
      SELECT query_id, d, i1 AS id1, i2 AS id2, i3 AS id3 FROM r WHERE nth = 1""".replace(d, d)


add("w6_geotag_benchmark", _geotag("benchmark"), _geotag_sql("benchmark"))
add("w6_geotag_turns", _geotag("conversations"), _geotag_sql("conversations"))
add(
    "geotag_terms",
    lambda s, d: geotag.pick_terms(query_texts(s, d, "benchmark"), geotag.token_df(geotag.token_postings(places(s, d)))).select("query_id", F.col("pos").cast("long").alias("pos"), "token", "df"),
    f"WITH {_picked_sql('benchmark')} SELECT query_id, cast(pos AS bigint) AS pos, token, df FROM p3",
)
add("w6_geotag_pages", _geotag("pages"), _geotag_sql("pages"))


def _hit_rate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of benchmark passages placed within 10 of a document that holds their text."""
    texts, place = query_texts(spark, sf_dir, "benchmark"), places(spark, sf_dir)
    own = saved(geotag.token_postings(place), "tokens")
    picked = saved(geotag.pick_terms(texts, geotag.token_df(own, geotag.unique(place))), "picked")
    tagged = geotag.geotag(texts, place, postings=own, picked=picked)
    # A document can hold a passage only if it has the passage's rarest token; texts are joined to these pairs, not to all tokens.
    pairs = saved(own.join(picked.where("pos = 0"), "token").select("query_id", "obj_id").distinct(), "pairs")
    holding = place.join(pairs, "obj_id").join(texts.withColumnRenamed("text", "item"), "query_id").where(F.expr("contains(text, item)"))
    return geotag.hit_rate(tagged, holding.select("query_id", F.col("c0").alias("tx"), F.col("c1").alias("ty")), 10.0).select(F.col("n"), F.col("hits").cast("long").alias("hits"))


add(
    "geotag_hit_rate", _hit_rate,
    f"""WITH tagged AS MATERIALIZED ({_geotag_sql('benchmark')}), {_picked_sql('benchmark')},
      placed AS (SELECT query_id, unnest([id1, id2, id3]) AS obj_id FROM tagged),
      centre AS (SELECT query_id, (min(c0) + max(c0)) / 2 AS x, (min(c1) + max(c1)) / 2 AS y FROM placed JOIN pl USING (obj_id) GROUP BY query_id),
      truth AS (SELECT p3.query_id, pl.c0, pl.c1 FROM p3 JOIN tk USING (token) JOIN pl USING (obj_id) JOIN documents ON doc_id = obj_id JOIN benchmark ON item_id = query_id WHERE pos = 0 AND contains(documents.text, benchmark.text)),
      hit AS (SELECT query_id, max(CASE WHEN (x - c0) * (x - c0) + (y - c1) * (y - c1) <= 100 THEN 1 ELSE 0 END) AS hit FROM centre JOIN truth USING (query_id) GROUP BY query_id)
      SELECT count(*) AS n, cast(sum(hit) AS bigint) AS hits FROM hit""",
)

# --- named future directions -------------------------------------------------------------------------------------


def _partial(spark: SparkSession, sf_dir: str) -> DataFrame:
    best = partial_group(postings(spark, sf_dir, "ev"), GroupQuery((1, 2, 3)), 2)
    return best.select("d", F.col("terms")[0].cast("long").alias("t1"), F.col("terms")[1].cast("long").alias("t2"), F.col("ids")[0].alias("id1"), F.col("ids")[1].alias("id2"))


add("partial_2of3", _partial, "SELECT d, t1, t2, id1, id2 FROM (" + " UNION ALL ".join(f"SELECT d, cast({a} AS bigint) AS t1, cast({b} AS bigint) AS t2, id1, id2 FROM ({oracles.product('ev', [a, b])})" for a, b in ((1, 2), (1, 3), (2, 3))) + ") ORDER BY d, id1, id2 LIMIT 1")


def _fuzzy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Corpus tokens within one edit of a benchmark token."""
    vocab = geotag.token_df(geotag.token_postings(places(spark, sf_dir))).select(F.col("token").alias("term"))
    words = query_texts(spark, sf_dir, "benchmark").select(F.explode(geotag.tokens_of(F.col("text"))).alias("word"))
    return expand_fuzzy(vocab, words)


add("fuzzy_terms", _fuzzy, f"WITH v AS MATERIALIZED (SELECT DISTINCT unnest({_TOKENS}) AS term FROM documents), w AS MATERIALIZED (SELECT DISTINCT unnest({_TOKENS}) AS word FROM benchmark) SELECT word, term FROM w JOIN v ON abs(length(word) - length(term)) <= 1 AND levenshtein(word, term) <= 1")
add("hybrid_split", lambda s, d: experimental.hybrid_split(postings(s, d, "ord"), 100), f"SELECT term, count(DISTINCT obj_id) AS df, CASE WHEN count(DISTINCT obj_id) >= 100 THEN 'tree' ELSE 'list' END AS side FROM ({sql_of('ord', 'duck')}) GROUP BY term")


def _hybrid(spark: SparkSession, sf_dir: str) -> DataFrame:
    index, rare = experimental.build_hybrid(postings(spark, sf_dir, "ord"), 400, leaf_capacity=2048)
    return flat(experimental.hybrid_group(index, rare, GroupQuery((51, 61, 44))), 3)


add("hybrid_group", _hybrid, oracles.chain("ord", [51, 61, 44]))


def _turn_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    return query_texts(spark, sf_dir, "conversations").select("query_id", geotag.tokens_of(F.col("text")).alias("terms"))


add("cooccur_terms", lambda s, d: experimental.cooccurring(_turn_terms(s, d), 5), f"WITH q AS MATERIALIZED (SELECT query_id, unnest({_TOKENS}) AS t FROM ({_QTEXT['conversations']})) SELECT a.t AS a, b.t AS b, count(*) AS n FROM q a JOIN q b ON a.query_id = b.query_id AND a.t < b.t GROUP BY 1, 2 HAVING count(*) >= 5")
add(
    "term_groups", lambda s, d: experimental.group_terms(_turn_terms(s, d), 20),
    f"""WITH RECURSIVE q AS MATERIALIZED (SELECT query_id, unnest({_TOKENS}) AS t FROM ({_QTEXT['conversations']})),
      p AS MATERIALIZED (SELECT a.t AS a, b.t AS b FROM q a JOIN q b ON a.query_id = b.query_id AND a.t <> b.t GROUP BY a.t, b.t HAVING count(*) >= 20),
      r(term, grp) AS (SELECT DISTINCT a, a FROM p UNION SELECT p.b, r.grp FROM r JOIN p ON p.a = r.term WHERE r.grp < p.b),
      g AS (SELECT term, min(grp) AS grp FROM r GROUP BY term)
      SELECT t AS term, coalesce(grp, t) AS grp FROM (SELECT DISTINCT t FROM q) LEFT JOIN g ON term = t""",
)


def _grouped(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An index for the keywords 1..5 and one for 6..9, next to that of all; the query goes to the first."""
    own = postings(spark, sf_dir, "ev")
    groups = spark.createDataFrame([(t, 1 if t < 6 else 6) for t in range(1, 10)], "term int, grp int")
    indexes = experimental.build_grouped(own, groups, leaf_capacity=512)
    return flat(indexes.search(GroupQuery((1, 2, 3, 4))), 4)


add("grouped_index_m4", _grouped, oracles.chain("ev", first(4)))
_EDGES = "SELECT cast(c_custkey AS bigint) AS a, cast(1000000000 + c_nationkey AS bigint) AS b FROM customer UNION ALL SELECT cast(2000000000 + o_orderkey AS bigint), cast(o_custkey AS bigint) FROM orders"


def _edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    register(spark, sf_dir, "customer", "orders")
    return spark.sql(_EDGES)


_MARKS = [1000000001, 1000000007]
add(
    "landmark_axes", lambda s, d: experimental.landmark_axes(_edges(s, d), _MARKS, 3),
    f"WITH RECURSIVE e AS (SELECT a, b FROM ({_EDGES}) UNION SELECT b, a FROM ({_EDGES})), r(node, mark, hops) AS (SELECT x, x, 0 FROM (VALUES ({_MARKS[0]}), ({_MARKS[1]})) v(x) UNION SELECT e.b, r.mark, r.hops + 1 FROM r JOIN e ON e.a = r.node WHERE r.hops < 3) "
    f"SELECT node AS obj_id, cast(coalesce(min(hops) FILTER (mark = {_MARKS[0]}), 4) AS bigint) AS c0, cast(coalesce(min(hops) FILTER (mark = {_MARKS[1]}), 4) AS bigint) AS c1 FROM r GROUP BY node",
)


def _graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers of three market segments that are few hops apart."""
    own = postings(spark, sf_dir, "cu").select("obj_id", "term")
    found = experimental.graph_search(_edges(spark, sf_dir), own, _MARKS, GroupQuery((0, 1, 2)), depth=4, k=10)
    return found.select("d", F.size("ids").cast("long").alias("n"), "certain")


add(
    "graph_groups", _graph,
    f"""WITH RECURSIVE e AS MATERIALIZED (SELECT a, b FROM ({_EDGES}) UNION SELECT b, a FROM ({_EDGES})), t AS MATERIALIZED (SELECT obj_id, term FROM ({sql_of('cu', 'duck')})),
      r(start, node, hops) AS (SELECT obj_id, obj_id, 0 FROM t WHERE term = 0 UNION SELECT r.start, e.b, r.hops + 1 FROM r JOIN e ON e.a = r.node WHERE r.hops < 4),
      near AS MATERIALIZED (SELECT start, node, min(hops) AS hops FROM r GROUP BY start, node),
      s(start, node, hops) AS (SELECT obj_id, obj_id, 0 FROM t WHERE term = 1 UNION SELECT s.start, e.b, s.hops + 1 FROM s JOIN e ON e.a = s.node WHERE s.hops < 4),
      far AS MATERIALIZED (SELECT start, node, min(hops) AS hops FROM s GROUP BY start, node)
      SELECT cast(min(greatest(x.hops, y.hops, z.hops)) AS bigint) AS d, cast(3 AS bigint) AS n, true AS certain FROM near x JOIN t tb ON tb.obj_id = x.node AND tb.term = 1 JOIN near y ON y.start = x.start JOIN t tc ON tc.obj_id = y.node AND tc.term = 2 JOIN far z ON z.start = x.node AND z.node = y.node""",
)


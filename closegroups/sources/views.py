"""Postings views over the given tables: obj_id, integer axes c0..c(d-1), term.

Every axis is a BIGINT, so squared distances are exact.  Each view is a pair of
a Spark builder and the SQL text that states the same rows for the oracle.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: Counts of the 38 landmark classes of the paper's real data set, by class number.
CLASS_COUNTS = {
    1: 4, 10: 3, 20: 23, 21: 872, 22: 2, 23: 167, 24: 2, 25: 20, 26: 26, 27: 44, 28: 206, 29: 1, 31: 266, 32: 3, 33: 34, 35: 6, 36: 17, 37: 5, 41: 2,
    42: 2, 43: 1956, 44: 6092, 51: 364, 53: 2, 61: 929, 62: 21, 63: 21, 64: 21, 65: 120, 66: 9, 71: 75, 73: 1, 81: 177, 82: 3291, 83: 21, 84: 1, 85: 295, 90: 78,
}
N_CLASSED = sum(CLASS_COUNTS.values())


def class_ranges() -> list[tuple[int, int, int]]:
    """(class, lo, hi) half-open ranges of the cumulated counts: larger classes first, then by number."""
    out, at = [], 0
    for c, n in sorted(CLASS_COUNTS.items(), key=lambda x: (-x[1], x[0])):
        out.append((c, at, at + n))
        at += n
    return out


# SQL that both engines read alike.  {minutes:...} and the like are filled per dialect.
_SPARK = {"minutes": "timestampdiff(MINUTE, TIMESTAMP_NTZ'{0}', cast({1} AS timestamp_ntz))", "days": "datediff(cast({1} AS date), DATE'{0}')", "key": "cast(get_json_object({0}, '$.k') AS int)"}
_DUCK = {"minutes": "date_diff('minute', TIMESTAMP '{0}', {1})", "days": "date_diff('day', DATE '{0}', cast({1} AS date))", "key": "cast(json_extract_string({0}, '$.k') AS int)"}

_DEDUP = "(SELECT *, row_number() OVER (PARTITION BY l_orderkey, l_linenumber ORDER BY l_partkey, l_suppkey, l_extendedprice, l_quantity, l_shipdate) AS rn FROM lineitem)"


def numbered_keys(table: str, *keys: str) -> str:
    """Distinct keys of a table, numbered in their order: only these few rows are sorted in one place."""
    own = ", ".join(keys)
    return f"(SELECT {own}, cast(row_number() OVER (ORDER BY {own}) - 1 AS int) AS term FROM (SELECT DISTINCT {own} FROM {table}) k)"


def sql_of(view: str, dialect: str = "spark") -> str:
    """The SELECT of a view: ev, ev_kd<n>, li<TK>, li4_<d>, ord, ord_ps, emb<d>, prod, cu, doc, doc_text (with the text); lp has text terms."""
    f = _SPARK if dialect == "spark" else _DUCK
    key = f["key"].format("props")
    if view == "ev":
        return f"SELECT event_id AS obj_id, cast({f['minutes'].format('2024-01-01 00:00:00', 'ts')} AS bigint) AS c0, cast(round(value * 100) AS bigint) AS c1, {key} AS term FROM events"
    if view.startswith("ev_kd"):
        n = int(view[5:])
        shifts = " UNION ALL ".join(f"SELECT {j} AS j" for j in range(n))
        return f"SELECT obj_id, c0, c1, cast((term + s.j * (1 + obj_id % 16)) % 100 AS int) AS term FROM ({sql_of('ev', dialect)}) e CROSS JOIN ({shifts}) s"
    if view == "lp":
        days = f["days"].format("1995-01-01", "l_shipdate")
        first, second = ("split(p_name, ' ')[0]", "split(p_name, ' ')[1]") if dialect == "spark" else ("split_part(p_name, ' ', 1)", "split_part(p_name, ' ', 2)")
        facets = {"brand": "p_brand", "type": "p_type", "name": first, "noun": second, "flag": "l_returnflag", "status": "l_linestatus"}
        base = f"SELECT 8 * l_orderkey + l_linenumber AS obj_id, cast(floor(l_extendedprice) AS bigint) AS c0, cast(40 * {days} AS bigint) AS c1, q.*, part.* FROM {_DEDUP} q JOIN part ON l_partkey = p_partkey WHERE rn = 1"
        return " UNION ALL ".join(f"SELECT obj_id, c0, c1, concat('{k}:', {x}) AS term FROM ({base}) b" for k, x in facets.items())
    if view.startswith("li4_"):
        d = int(view[4:])
        axes = ["cast(2000 * l_quantity AS bigint)", "cast(floor(l_extendedprice) AS bigint)", "cast(10000 * round(100 * l_discount) AS bigint)", "cast(12500 * round(100 * l_tax) AS bigint)"][:d]
        return f"SELECT 8 * l_orderkey + l_linenumber AS obj_id, {', '.join(f'{a} AS c{i}' for i, a in enumerate(axes))}, cast(l_partkey % 100 AS int) AS term FROM {_DEDUP} q WHERE rn = 1"
    if view.startswith("li"):
        tk = int(view[2:] or 400)
        return f"SELECT 8 * l_orderkey + l_linenumber AS obj_id, cast(floor(l_extendedprice) AS bigint) AS c0, cast(40 * {f['days'].format('1995-01-01', 'l_shipdate')} AS bigint) AS c1, cast(l_partkey % 400 AS int) AS term FROM {_DEDUP} q WHERE rn = 1 AND l_partkey % 400 < {tk}"
    if view == "ord":
        when = " ".join(f"WHEN (7919 * o_orderkey) % {N_CLASSED} < {hi} THEN {c}" for c, _, hi in class_ranges())
        return f"SELECT o_orderkey AS obj_id, cast({f['days'].format('1995-01-01', 'o_orderdate')} AS bigint) AS c0, cast(floor(o_totalprice / 200) AS bigint) AS c1, CASE {when} END AS term FROM orders"
    if view == "ord_ps":
        numbered = numbered_keys("orders", "o_orderpriority", "o_orderstatus")
        return f"SELECT o_orderkey AS obj_id, cast({f['days'].format('1995-01-01', 'o_orderdate')} AS bigint) AS c0, cast(floor(o_totalprice / 200) AS bigint) AS c1, q.term FROM orders JOIN {numbered} q USING (o_orderpriority, o_orderstatus)"
    if view.startswith("emb"):
        d = int(view[3:])
        item = "embedding[{0}]" if dialect == "spark" else "embedding[{0} + 1]"
        axes = ", ".join(f"cast(floor(1000000 * cast({item.format(i)} AS double)) AS bigint) AS c{i}" for i in range(d))
        return f"SELECT vec_id AS obj_id, {axes}, label AS term FROM embeddings"
    if view == "prod":
        return "SELECT p_partkey AS obj_id, cast(20 * p_size AS bigint) AS c0, cast(floor(10 * p_retailprice) AS bigint) AS c1, cast(regexp_replace(p_brand, '[^0-9]', '', 'g') AS int) AS term FROM part" if dialect != "spark" else "SELECT p_partkey AS obj_id, cast(20 * p_size AS bigint) AS c0, cast(floor(10 * p_retailprice) AS bigint) AS c1, cast(regexp_replace(p_brand, '[^0-9]', '') AS int) AS term FROM part"
    if view == "cu":
        return f"SELECT c_custkey AS obj_id, cast(floor(c_acctbal) AS bigint) AS c0, cast(400 * c_nationkey AS bigint) AS c1, q.term FROM customer JOIN {numbered_keys('customer', 'c_mktsegment')} q USING (c_mktsegment)"
    if view in ("doc", "doc_text"):
        text = ", text" if view == "doc_text" else ""
        s = "cast(regexp_replace(source, '[^0-9]', '') AS bigint)" if dialect == "spark" else "cast(regexp_replace(source, '[^0-9]', '', 'g') AS bigint)"
        return f"SELECT doc_id AS obj_id, 5000 * (s % 5) + (7919 * doc_id) % 4001 AS c0, cast(5000 * floor(s / 5) AS bigint) + (104729 * doc_id) % 4001 AS c1, cast(s AS int) AS term{text} FROM (SELECT doc_id, {s} AS s{text} FROM documents) q"
    raise KeyError(view)


TABLE_OF = {"ev": "events", "li": "lineitem", "or": "orders", "em": "embeddings", "pr": "part", "cu": "customer", "do": "documents"}


def table_of(view: str) -> str:
    return TABLE_OF[view[:2]]


def register(spark: SparkSession, sf_dir: str, *names: str) -> None:
    for name in names:
        spark.read.parquet(f"{sf_dir}/{name}.parquet").createOrReplaceTempView(name)


def postings(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    """obj_id, c0.., term of a view; rows with a null axis or term are dropped at this boundary."""
    register(spark, sf_dir, table_of(view))
    return spark.sql(sql_of(view)).dropna()


def axes_of(postings: DataFrame) -> list[str]:
    return [c for c in postings.columns if c[0] == "c" and c[1:].isdigit()]

"""Queries on tables whose rows are repeated with shifted keys, against plain computation."""

import random

import duckdb
import pytest

from closegroups import catalog
from closegroups.functions import shared
from closegroups.model import GroupQuery
from closegroups.operator_queries import ORACLES, QUERIES
from closegroups.operators import baselines, geotag, grid, packed, tree
from closegroups.operators.lattice import Child, Rules, lattice
from closegroups.plans.index import build_index

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def repeated(tmp_path_factory):
    """events and lineitem of the smallest tables, three times with shifted keys: several tuples of a keyword at each place."""
    at = tmp_path_factory.mktemp("repeated")
    for table, key in (("events", "event_id"), ("lineitem", "l_orderkey")):
        duckdb.sql(f"COPY (SELECT * REPLACE ({key} + i * 1000000 AS {key}) FROM range(3) r(i), '{SF}/{table}.parquet') TO '{at}/{table}.parquet' (FORMAT parquet)")
    return str(at)


def by_sql(name, sf_dir):
    con = duckdb.connect()
    for table in ("events", "lineitem"):
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{sf_dir}/{table}.parquet'")
    return sorted(con.execute(ORACLES[name]).fetchall())


def test_nn_per_term_answers_every_tuple_at_a_place(spark, repeated):
    got = sorted(tuple(r) for r in QUERIES["nn_per_term"](spark, repeated).collect())
    assert got == by_sql("nn_per_term", repeated)


def test_nested_loop_takes_lists_of_any_length(spark):
    # 900 tuples a keyword: 729 million combinations, at 9 places a keyword
    rows = [(1000 * t + i, 40 * (i % 9) + t * t, 7 * (i % 9) * t, t) for t in (1, 2, 3) for i in range(900)]
    own = spark.createDataFrame(rows, "obj_id long, c0 long, c1 long, term int")
    places = [{p: min(r[0] for r in rows if r[3] == t and r[1:3] == p) for p in {r[1:3] for r in rows if r[3] == t}} for t in (1, 2, 3)]
    gap = lambda p, q: (p[0] - q[0]) ** 2 + (p[1] - q[1]) ** 2
    want = min((max(gap(a, b), gap(a, c), gap(b, c)), (i, j, k)) for a, i in places[0].items() for b, j in places[1].items() for c, k in places[2].items())
    assert [(r.d, tuple(r.ids)) for r in baselines.nested_loop(own, GroupQuery((1, 2, 3))).collect()] == [want]


@pytest.mark.parametrize("axes", [3, 4])
def test_first_threshold_counts_all_axes(spark, axes):
    # at one place of the first two axes, far apart on the last; and near each other at another place
    far = [(t, 0, 0, *[0] * (axes - 3), t * 1_000_000, t) for t in (1, 2, 3)]
    near = [(10 + t, 5000 + 100 * t, 0, *[0] * (axes - 3), 0, t) for t in (1, 2, 3)]
    own = spark.createDataFrame(far + near, "obj_id long, " + ", ".join(f"c{i} long" for i in range(axes)) + ", term int")
    cand = grid.candidates(own, grid.query_table(spark, {0: GroupQuery((1, 2, 3))}))
    assert grid.initial_bound(cand, 3, "l2", "cell").first().bound == 200 * 200


def test_texts_meet_their_places_and_passages_without_a_join_of_all_texts(spark):
    place = catalog.places(spark, SF)
    assert "Join" not in place._jdf.queryExecution().executedPlan().toString()
    want = duckdb.sql(f"SELECT doc_id, text FROM '{SF}/documents.parquet' WHERE source IS NOT NULL").fetchall()
    assert sorted((r.obj_id, r.text) for r in place.select("obj_id", "text").collect()) == sorted(want)


def test_no_checks_still_leave_out_members_further_apart_than_the_threshold():
    nodes = [Child(i, {b: ((100 * i, 0), (100 * i + 10, 10)) for b in range(4)}) for i in range(25)]
    rules = Rules(4, 95 * 95, "l2", "none")
    assert len(lattice(nodes, rules)) == 25 + 24  # each node, and each with its neighbour
    assert rules.counts["made"] == 25 * 24 // 2


def test_waves_of_best_first_double(spark):
    rows = [(i, 10 * i, 0, i % 3) for i in range(90)]
    own = spark.createDataFrame(rows, "obj_id long, c0 long, c1 long, term int")
    stats = tree.SearchStats()
    found = tree.search(build_index(own, 9, 3), {0: GroupQuery((0, 1, 2))}, order="best_first", wave=1, stats=stats).collect()
    assert [(r.d, tuple(r.ids)) for r in found] == [(400, (0, 1, 2))]
    assert stats.waves < stats.leaf_sets // 2


def test_geotag_makes_no_row_a_query_and_place(spark, tmp_path, monkeypatch):
    # 400 texts ask for the same three words, which 300 documents have
    places = spark.createDataFrame([(i, 7 * i % 101, 11 * i % 103, f"{'alpha' if i % 2 else 'beta'} gamma") for i in range(300)], "obj_id long, c0 long, c1 long, text string")
    asked = spark.createDataFrame([(q, "Alpha beta, gamma!") for q in range(400)], "query_id long, text string")
    monkeypatch.setattr(shared, "root", lambda _: f"file://{tmp_path}")
    got = geotag.geotag(asked, places).collect()
    assert len(got) == 400 and len({(r.d, tuple(r.ids), r.x, r.y) for r in got}) == 1
    written = sum(duckdb.sql(f"SELECT count(*) FROM '{p}'").fetchall()[0][0] for p in tmp_path.rglob("*.parquet"))
    assert written < 1000  # the texts times the places would be 240,000


@pytest.mark.parametrize(("m", "metric", "reaches"), [(1, "l2", 0), (2, "l1", 2), (3, "l2", 0), (3, "l2", 2), (3, "linf", 1), (4, "l2", 8)])
def test_packed_lists_find_the_group_of_all_combinations(spark, m, metric, reaches, monkeypatch):
    monkeypatch.setattr(packed, "CHUNK", 8)
    if reaches:  # tiles first, whose reach is this part of the narrowest
        monkeypatch.setattr(packed, "FREQUENT", 5)
        monkeypatch.setattr(packed, "REACHES", reaches)
    rng = random.Random(m)
    words = ["ape", "bee", "cat", "dog", "eel", "fox"]
    rows = [(rng.randrange(10**12), rng.randrange(-900, 900) * 37 % 2500 - 900, rng.randrange(60) * 40, " ".join(w for k, w in enumerate(words) if rng.random() < (0.04, 0.05, 0.08, 0.3, 0.4, 0.5)[k])) for _ in range(150)]
    rows += [(rng.randrange(10**12), *r[1:]) for r in rows[:40]]  # the same words at the same place
    texts = [" ".join(rng.sample(words, m + i % 2)) for i in range(40)]
    own = {w: {} for w in words}
    for i, x, y, text in rows:
        for w in text.split():
            own[w][(x, y)] = min(i, own[w].get((x, y), i))
    df = {w: sum(w in r[3].split() for r in rows) for w in words}

    def gap(a, b):
        dx, dy = abs(a[0] - b[0]), abs(a[1] - b[1])
        return dx * dx + dy * dy if metric == "l2" else dx + dy if metric == "l1" else max(dx, dy)

    want = {}
    for q, text in enumerate(texts):
        terms = sorted(set(text.split()), key=lambda w: (df[w], w))[:m]
        best = None

        def grow(group, d, terms=terms):
            nonlocal best
            if best is not None and d > best[0]:
                return
            if len(group) == len(terms):
                got = (d, [i for _, i in group])
                best = got if best is None else min(best, got)
                return
            for at, i in own[terms[len(group)]].items():
                grow([*group, (at, i)], max([d, *(gap(at, b) for b, _ in group)]))

        grow([], 0)
        want[q] = best
    places = spark.createDataFrame(rows, "obj_id long, c0 long, c1 long, text string")
    got = geotag.geotag(spark.createDataFrame(list(enumerate(texts)), "query_id long, text string"), places, m, metric).collect()
    assert {r.query_id: (r.d, list(r.ids)) for r in got} == want


def test_geotag_without_places_or_words(spark):
    none = spark.createDataFrame([], "obj_id long, c0 long, c1 long, text string")
    one = spark.createDataFrame([(5, 1, 2, "one two six"), (6, None, 2, "one two six"), (7, 3, 4, None)], none.schema)
    texts = spark.createDataFrame([(1, "one two six"), (2, "one two"), (3, None), (None, "one two six")], "query_id long, text string")
    assert geotag.geotag(texts, none).collect() == []
    assert [tuple(r) for r in geotag.geotag(texts, one).collect()] == [(1, 0, [5, 5, 5], 1.0, 2.0)]

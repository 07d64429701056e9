"""The engine on the given tables and on small inline data."""

import itertools
import os
import random

import pytest
from pyspark.sql import functions as F

from closegroups import api, measures
from closegroups.api import closest_group
from closegroups.functions.bands import pairs_within
from closegroups.functions.shared import saved
from closegroups.model import GroupQuery, to_postings, vocabulary
from closegroups.operators import baselines, grid, tree
from closegroups.plans.index import append, build_index, open_index
from closegroups.plans.planner import choose
from closegroups.sources.points import keyword_points, load_objects
from closegroups.sources.views import N_CLASSED, class_ranges, postings

SF = "/root/testdata/sf0.001"
MID = "/root/testdata/sf0.01"


def answer(df):
    return [(r.d, tuple(r.ids)) for r in df.orderBy("rank").collect()]


def points(spark, rows):
    return spark.createDataFrame(rows, "obj_id long, c0 long, c1 long, term int")


def brute(rows, terms, k=1):
    """The k best of all groups; a group is given up only once its diameter is over that of the k-th best so far."""
    lists, found = [[r for r in rows if r[3] == t] for t in terms], []

    def go(chosen, d):
        if len(found) == k and d > found[-1][0]:
            return
        if len(chosen) < len(lists):
            for r in lists[len(chosen)]:
                go([*chosen, r], max([d, *((r[1] - c[1]) ** 2 + (r[2] - c[2]) ** 2 for c in chosen)]))
            return
        got = (d, tuple(r[0] for r in chosen))
        if got not in found:
            found[:] = sorted([*found, got])[:k]

    go([], 0)
    return found


@pytest.fixture(scope="module")
def random_rows():
    rng = random.Random(8)
    return [(i, rng.randrange(60) - 30, rng.randrange(60) - 30, rng.randrange(5)) for i in range(160)] + [(i, 0, 0, i % 5) for i in range(200, 215)]


@pytest.fixture(scope="module")
def small_index(spark, random_rows):
    return build_index(points(spark, [r for r in random_rows if r[0] < 200]), 9, 12)


def test_golden_events(spark):
    ev = postings(spark, SF, "ev")
    assert answer(closest_group(ev, GroupQuery((1, 2, 3)), "grid")) == [(6237153, (488, 477, 529))]
    assert answer(closest_group(ev, GroupQuery((1, 2, 3), "linf"), "nested_loop")) == [(2487, (488, 477, 529))]


@pytest.mark.parametrize(("view", "terms", "want"), [("ev_kd3", (10, 13, 16), (0, (962, 962, 962)))])
def test_goldens_of_workloads(spark, view, terms, want):
    assert answer(closest_group(postings(spark, MID, view), GroupQuery(terms), "grid")) == [want]


def test_class_counts():
    assert N_CLASSED == 15179 and len(class_ranges()) == 38 and class_ranges()[0] == (44, 0, 6092)


def test_strategies_agree(spark, random_rows, small_index):
    rows = [r for r in random_rows if r[0] < 200]
    own, query = points(spark, rows), GroupQuery((0, 1, 2, 3))
    want = brute(rows, query.terms)
    assert answer(closest_group(own, query, "grid")) == want
    assert answer(baselines.nested_loop(own, query)) == want
    assert answer(baselines.multiway(own, query, leaf=6)) == want
    assert answer(baselines.multiway(own, query, topdown=True, leaf=4)) == want
    assert answer(tree.search(small_index, {0: query})) == want


def test_options_of_the_tree_agree(spark, random_rows, small_index):
    rows = [r for r in random_rows if r[0] < 200]
    query = GroupQuery((1, 2, 4))
    want, counted = brute(rows, query.terms), {}
    for options in ({"checks": "none", "cross": "lattice"}, {"checks": "distance", "how": "cell"}, {"checks": "both", "keyword_check": "exact"}, {"order": "best_first", "wave": 500}, {"how": "none"}, {"how": "none", "order": "falling", "wave": 4}):
        stats = tree.SearchStats()
        assert answer(tree.search(small_index, {0: query}, stats=stats, **options)) == want, options
        counted[str(options)] = stats.leaf_sets
    assert counted["{'how': 'none', 'order': 'falling', 'wave': 4}"] < counted["{'how': 'none'}"]  # the threshold fell on the way
    assert counted["{'checks': 'both', 'keyword_check': 'exact'}"] <= counted["{'checks': 'none', 'cross': 'lattice'}"]


def test_batch_top_k_and_ties(spark, random_rows):
    own = points(spark, random_rows)
    queries = spark.createDataFrame([(7, [0, 1]), (9, [0, 99]), (10, [3]), (11, [4, 4, 1])], "query_id long, terms array<int>")
    got = {}
    for r in api.closest_groups(own, queries, k=3).collect():
        got.setdefault(r.query_id, []).append((r.d, tuple(r.ids)))
    assert sorted(got) == [7, 10, 11]
    assert sorted(got[7]) == brute(random_rows, (0, 1), 3)
    assert sorted(got[11]) == brute(random_rows, (4, 1), 3) and sorted(got[10]) == brute(random_rows, (3,), 3)


def test_a_tighter_bound_keeps_the_answer(spark, monkeypatch):
    rng = random.Random(4)
    rows = [(i, rng.randrange(40), rng.randrange(40), i % 5) for i in range(400)]  # a hot place of all keywords
    own, query = points(spark, rows), GroupQuery((0, 1, 2, 3))
    terms = grid.query_table(spark, {0: query, 1: GroupQuery((4, 2, 1, 0))})
    axes = ["c0", "c1"]
    cand = saved(grid.candidates(own, terms), "cand")
    start = grid.extent_bound(cand, "l2").withColumn("bound", F.lit(200).cast("long"))
    anchors = cand.join(grid.rarest(cand), "query_id").where("pos = apos").drop("pos")
    near = saved(grid.near_anchors(cand, anchors, start, "l2"), "near")
    whole = grid.grow(near, anchors, start, 4, axes, "l2")
    n = {r.query_id: r["count"] for r in whole.groupBy("query_id").count().collect()}
    assert grid.most_groups(near) >= sum(n.values())
    best = {q: brute(rows, t)[0][0] for q, t in ((0, (0, 1, 2, 3)), (1, (4, 2, 1, 0)))}
    lower = grid.tightened(start, grid.grow(near, anchors, start, 4, axes, "l2", 2), 1)
    got = {r.query_id: r.bound for r in lower.collect()}
    assert all(best[q] <= got[q] < 200 for q in best)
    left = {r.query_id: r["count"] for r in grid.grow(near, anchors, lower, 4, axes, "l2").groupBy("query_id").count().collect()}
    assert all(1 <= left[q] < n[q] / 10 for q in n)
    monkeypatch.setattr(grid, "MANY_GROUPS", 0)
    monkeypatch.setattr(grid, "BEAM", 1)
    for k, terms in ((1, (0, 1, 2, 3)), (4, (4, 2, 1))):
        assert answer(closest_group(own, GroupQuery(terms, k=k), "grid")) == brute(rows, terms, k)


def test_edges(spark):
    own = points(spark, [(1, 0, 0, 1), (2, None, 0, 2), (3, 5, 5, 1)]).dropna()
    assert answer(closest_group(own, GroupQuery((1,)), "grid")) == [(0, (1,))]
    assert answer(closest_group(own, GroupQuery((1, 2)))) == [] and answer(closest_group(own, GroupQuery((1, 2)), "grid")) == []
    assert answer(closest_group(points(spark, []), GroupQuery((1, 2)), "grid")) == []
    assert GroupQuery((1, 1, 2)).terms == (1, 2)
    with pytest.raises(ValueError):
        GroupQuery(())
    with pytest.raises(ValueError):
        baselines.nested_loop(own, GroupQuery((1,)), budget=1)
    with pytest.raises(ValueError):
        closest_group(own, GroupQuery((1,)), "other")


def test_metamorphic(spark, random_rows):
    q = GroupQuery((0, 2, 3))
    base = answer(closest_group(points(spark, random_rows[:120]), q, "grid"))[0]
    moved = answer(closest_group(points(spark, [(i, 3 * x + 1000, 3 * y - 700, t) for i, x, y, t in random_rows[:120]]), q, "grid"))[0]
    assert moved == (9 * base[0], base[1])
    assert answer(closest_group(points(spark, random_rows[:120]), GroupQuery((0, 2, 3, 4)), "grid"))[0][0] >= base[0]


def test_anchor_bound_is_within_twice_the_optimum(spark, random_rows):
    for terms in ((0, 1, 2, 3, 4),):
        cand = saved(grid.candidates(points(spark, random_rows[:160]), grid.query_table(spark, {0: GroupQuery(terms)})), "candidates")
        bound = grid.initial_bound(cand, len(terms)).first()
        best = brute(random_rows[:160], terms)[0][0]
        assert best <= bound.bound and measures.bound_ratio(bound.bound, best) <= 2


def test_index_invariants(small_index):
    nodes, terms = small_index.nodes, small_index.node_terms
    up = nodes.alias("c").join(nodes.alias("p"), (F.col("c.level") + 1 == F.col("p.level")) & (F.col("c.parent") == F.col("p.node")))
    outside = up.where("c.lc0 < p.lc0 OR c.hc0 > p.hc0 OR c.lc1 < p.lc1 OR c.hc1 > p.hc1").count()
    top = nodes.agg(F.max("level")).first()[0]
    assert outside == 0 and up.count() == nodes.where(F.col("level") < top).count() and nodes.where(F.col("level") == top).count() == 1
    sums = nodes.groupBy("level").agg(F.sum("n").alias("n")).collect()
    assert {r.n for r in sums} == {160} and small_index.levels == top + 1
    masks = terms.groupBy("level", "node").agg(F.sort_array(F.collect_set("term")).alias("t"))
    kids = terms.withColumn("level", F.col("level") + 1).groupBy("level", F.col("parent").alias("node")).agg(F.sort_array(F.collect_set("term")).alias("k"))
    assert masks.join(kids, ["level", "node"]).where("t != k").count() == 0


def test_append_equals_rebuild(spark, random_rows, small_index, tmp_path):
    more = points(spark, [(500 + i, x + 1, y, t) for i, x, y, t in random_rows[:30]])
    grown = append(small_index, more, f"file://{tmp_path}/v2")
    query = {0: GroupQuery((0, 1, 2, 3))}
    rebuilt = build_index(small_index.tuples.drop("leaf").unionByName(more), 9, 12)
    assert answer(tree.search(grown, query)) == answer(tree.search(rebuilt, query))
    again = open_index(spark, f"file://{tmp_path}/v2")
    assert again.tuples.count() == 190 and again.levels == grown.levels


def test_planner(spark, random_rows):
    own = points(spark, random_rows)
    assert choose(own, GroupQuery((0, 99))).strategy == "empty"
    assert choose(own, GroupQuery((0, 1))).strategy == "nested_loop"
    big = keyword_points(spark, size=20000, terms=5)
    assert choose(big, GroupQuery((0, 1, 2))).strategy == "grid"
    assert choose(big, GroupQuery((0, 1, 2)), True, 10**12).strategy == "tree"


def test_generator(spark):
    a, b = keyword_points(spark, size=300, terms=9, per=2, dims=3), keyword_points(spark, size=300, terms=9, per=2, dims=3)
    assert a.count() == 600 and a.exceptAll(b).count() == 0 and a.columns == ["obj_id", "c0", "c1", "c2", "term"]
    assert vocabulary(a).count() == 9


def test_load_objects(spark, tmp_path):
    path = f"file://{tmp_path}/o"
    spark.sql("SELECT 1 AS id, 1.5D AS x, 2.25D AS y, map('a', array('p', 'q'), 'b', array('p')) AS m UNION ALL SELECT 2, double('nan'), 1.0D, map('a', array('p'))").write.json(path)
    got = load_objects(spark, path, "json", {"id": "id", "axes": ["x", "y"], "terms": "m"}, "id long, x double, y double, m map<string,array<string>>", 100)
    assert sorted(map(tuple, got.collect())) == [(1, 150, 225, "a:p"), (1, 150, 225, "a:q"), (1, 150, 225, "b:p")]


def test_postings_split(spark):
    own = spark.createDataFrame([(1, 0, 0, [1, 1, 2]), (2, 1, 1, []), (3, 2, 2, None)], "obj_id long, c0 long, c1 long, terms array<int>")
    assert sorted((r.obj_id, r.term) for r in to_postings(own).collect()) == [(1, 1), (1, 2)]


def test_partial_and_fuzzy(spark, random_rows):
    best = api.partial_group(points(spark, random_rows[:160]), GroupQuery((0, 1, 2, 77)), 2).first()
    assert (best.d, tuple(best.ids)) == min(brute(random_rows[:160], p)[0] for p in itertools.combinations((0, 1, 2), 2))
    vocab = spark.createDataFrame([("park",), ("parks",), ("bark",), ("school",)], "term string")
    got = api.expand_fuzzy(vocab, spark.createDataFrame([("park",), ("schol",)], "word string"))
    assert sorted(map(tuple, got.collect())) == [("park", "bark"), ("park", "park"), ("park", "parks"), ("schol", "school")]


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark):
    ev = postings(spark, SF, "ev")
    text = plan(pairs_within(ev.where("term = 1"), ev.where("term = 2"), 100))
    assert "CartesianProduct" not in text and "BroadcastNestedLoop" not in text
    cand = grid.candidates(ev, grid.query_table(spark, {0: GroupQuery((1, 2, 3))}))
    anchors = cand.where("pos = 0").select("query_id", F.col("pos").alias("apos"), "obj_id", "c0", "c1")
    text = plan(grid.near_anchors(cand, anchors, grid.extent_bound(cand, "l2"), "l2"))
    assert "CartesianProduct" not in text and "BroadcastNestedLoop" not in text
    text = plan(spark.read.parquet(f"{SF}/events.parquet").where("event_id > 5").select("event_id"))
    assert "PushedFilters: [IsNotNull(event_id), GreaterThan(event_id,5)]" in text and "ReadSchema: struct<event_id:bigint>" in text


def test_measures(spark, random_rows, small_index):
    own = points(spark, random_rows)
    sizes = [sum(r[3] == t for r in random_rows) for t in (0, 1)]
    assert measures.combinations_examined(own, GroupQuery((0, 1))) == sizes[0] * sizes[1]
    stats = tree.SearchStats()
    tree.search(small_index, {0: GroupQuery((0, 1, 2))}, stats=stats).collect()
    size = measures.index_size(small_index)
    assert measures.pruning_power(stats)["made"] > 0 and size["tuples"] == 160
    assert all(b > 0 for b in size["bytes"].values()) and size["seconds"]["tiling"] > 0
    assert stats.tuples_read > 0 and sum(level["read"] for level in stats.levels) > 0
    assert measures.data_touched(spark, lambda: small_index.tuples.groupBy("term").count())["input"] > 0
    took = measures.response_time(lambda: own.limit(1), 2, 1)
    assert took["n"] == 2 and took["mean"] > 0


def test_entry_imports_without_the_llm_package():
    import subprocess
    import sys

    code = "import sys; sys.modules['closegroups.llm'] = None; import __spark_entry__ as e; q = e.queries(); assert 'ckg_m3_l2' in q and not any(x.startswith('op') and x[2].isdigit() for x in q); assert set(e.oracle_sql()) <= set(q)"
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    assert subprocess.run([sys.executable, "-c", code], cwd=root, capture_output=True, timeout=120).returncode == 0


def test_graph_groups_see_nodes_that_no_landmark_reaches(spark):
    from closegroups.model import GroupQuery
    from closegroups.operators import experimental

    chain = [(1, 2), (2, 3), (3, 4), (4, 5)]  # landmark 1; its keywords 0 and 1 lie three hops apart
    edges = spark.createDataFrame([*chain, (11, 12)], "a long, b long")
    terms = lambda rows: spark.createDataFrame(rows, "obj_id long, term long")
    run = lambda rows, k: experimental.graph_groups(edges, terms(rows), [1], GroupQuery((0, 1)), depth=4, k=k).first()
    got = run([(2, 0), (5, 1), (11, 0), (12, 1)], 50)
    assert got.d == 1 and got.ids == [11, 12] and got.certain
    crowd = [(100 + i, i % 2) for i in range(8)]  # nodes without edges, at one place with 11 and 12
    got = run([(2, 0), (5, 1), *crowd], 3)
    assert got.d == 3 and not got.certain
    assert run([(2, 0), (5, 1)], 50).certain


def test_graph_search_is_exact(spark):
    """Against all combinations, on graphs whose landmarks say little."""
    from itertools import product as every

    from closegroups.operators import experimental

    rng = random.Random(3)
    for n, m in ((14, 2), (16, 3)):
        links = {(rng.randrange(n), rng.randrange(n)) for _ in range(n + 4)}
        links = {(a, b) for a, b in links if a != b}
        hops = {(a, b): 0 if a == b else 99 for a in range(n) for b in range(n)} | {e: 1 for a, b in links for e in ((a, b), (b, a))}
        for c, a, b in every(range(n), repeat=3):
            hops[a, b] = min(hops[a, b], hops[a, c] + hops[c, b])
        terms = [(i, rng.randrange(m)) for i in range(n)]
        lists = [[i for i, t in terms if t == k] for k in range(m)]
        want = min((max(hops[a, b] for a in ids for b in ids) for ids in every(*lists)), default=99)
        got = experimental.graph_search(spark.createDataFrame(sorted(links), "a long, b long"), spark.createDataFrame(terms, "obj_id long, term long"), [0], GroupQuery(tuple(range(m))), 6, 2).collect()
        assert [(r.d, r.certain) for r in got] == ([(want, True)] if want <= 6 else [])
        for r in got:
            assert [dict(terms)[i] for i in r.ids] == list(range(m)) and max(hops[a, b] for a in r.ids for b in r.ids) == want


def test_queries_go_to_the_index_of_their_group(spark, random_rows):
    from closegroups.operators import experimental

    own = points(spark, random_rows)
    indexes = experimental.build_grouped(own, spark.createDataFrame([(0, 0), (1, 0), (2, 2), (3, 2), (4, 4)], "term int, grp int"), fanout=4, leaf_capacity=16)
    assert set(indexes.of_group) == {0, 2} and indexes.route(GroupQuery((1, 0))) is indexes.of_group[0]
    assert indexes.route(GroupQuery((1, 2))) is indexes.common and indexes.route(GroupQuery((4,))) is indexes.common
    for terms in ((0, 1), (1, 2)):
        assert answer(indexes.search(GroupQuery(terms))) == brute(random_rows, terms)


def test_nearest_and_places_in_cuts(spark, random_rows):
    from closegroups.operators import grid
    from closegroups.plans.index import place_in

    cand = points(spark, random_rows).where("term < 2").select(F.lit(0).cast("long").alias("query_id"), F.col("term").alias("pos"), "obj_id", "c0", "c1")
    anchors = cand.where("pos = 0").withColumnRenamed("pos", "apos")
    got = {r.anchor: (r.gap, r.obj_id) for r in grid.nearest(cand.where("pos = 1"), anchors).collect()}
    a, b = [[r for r in random_rows if r[3] == t] for t in (0, 1)]
    assert got == {o: min(((x - u) ** 2 + (y - v) ** 2, p) for p, u, v, _ in b) for o, x, y, _ in a}
    rng = random.Random(8)
    for n in (0, 1, 2, 3, 10, 97):
        cuts = sorted(rng.sample(range(500), n))
        rows = spark.createDataFrame([(x, cuts) for x in range(-1, 502, 7)], "x int, cuts array<int>")
        assert all(r.at == sum(c < r.x for c in cuts) for r in rows.select("x", place_in(F.col("x"), F.col("cuts")).alias("at")).collect())


def test_lattice_and_append_plans_have_no_nested_loops(spark, small_index):
    from closegroups.operators import lattice_frames
    from closegroups.plans.index import placed

    nodes = lattice_frames.grid_leaves(postings(spark, SF, "ev"), 4096)[0]
    for df in (lattice_frames.lattice_levels(nodes, 4096 * 4096, 2)[1], placed(small_index, small_index.tuples.drop("leaf"))):
        text = plan(df)
        assert "CartesianProduct" not in text and "BroadcastNestedLoop" not in text

"""Baselines, index, waves, streaming, generators, forms and edge cases."""

import pytest

from edgejoin.baselines.methods import BASELINES, SEARCHES, recursive_calls, stars
from edgejoin.measures import measures as M
from edgejoin.operators import candidates as C
from edgejoin.operators import forms, primitives
from edgejoin.operators.match import as_map, as_pairs, count_matches, diff_matches, match, match_in_waves
from edgejoin.plans.query import CATALOGUE, FIGURE_QUERY, QueryGraph, parse_pattern
from edgejoin.sources import views
from edgejoin.sources.generate import extracted_queries, random_queries, rmat
from edgejoin.sources.graph import LabeledGraph, degrees
from edgejoin.sources.label_index import LabelIndex, build_label_index, match_indexed
from edgejoin.streaming.incremental import replay
from edgejoin.workloads.experiments import figure_trace


@pytest.fixture(scope="module")
def graph(spark, sf):
    return views.coline(spark, sf, ("l_discount",)).kept()


@pytest.mark.parametrize("name", BASELINES)
def test_baselines_agree(figure, graph, name):
    assert [tuple(r) for r in BASELINES[name](FIGURE_QUERY, figure).collect()] == [(1, 2, 3, 6, 7, 8)]
    q = CATALOGUE["triangle"]
    assert diff_matches(BASELINES[name](q, graph), match(q, graph)).count() == 0


@pytest.mark.parametrize("name", SEARCHES)
def test_search_nodes(figure, name):
    assert recursive_calls(name, FIGURE_QUERY, figure) >= 6


def test_stars_cover(figure):
    assert {tuple(sorted((r, x))) for r, leaves in stars(FIGURE_QUERY) for x in leaves} == set(FIGURE_QUERY.edges)


def test_index_waves_and_stream(spark, figure, graph, tmp_path):
    q = CATALOGUE["triangle"]
    whole = match(q, graph)
    build_label_index(graph, str(tmp_path / "index"))
    for tier in ("broadcast", "memory", "memory_disk", "disk"):
        index = LabelIndex(spark, str(tmp_path / "index"), hot=2, tier=tier)
        index.warm()
        assert diff_matches(match_indexed(q, index), whole).count() == 0
    plan = index.fetch(q).edges._jdf.queryExecution().executedPlan().toString()
    assert "label_bucket" in plan and "PartitionFilters: [" in plan
    with pytest.raises(ValueError):
        LabelIndex(spark, "x", tier="tape")
    for _ in range(2):  # the second run finds every wave written
        assert diff_matches(match_in_waves(q, graph, 3, str(tmp_path / "waves")), whole).count() == 0
    assert diff_matches(replay(q, graph, str(tmp_path / "stream"), 3), whole).count() == 0


def test_worked_example_trace(spark):
    assert [tuple(r) for r in figure_trace(spark).collect()] == [("static", 0, 15), ("tree", 0, 14), ("round", 1, 12), ("round", 2, 9), ("round", 3, 9)]


def test_occupancy_of_the_worked_example(spark):
    rows = spark.createDataFrame([(1, i, i + 1, f) for i, f in enumerate([True, False, True, True, False, False])], "q int, pos long, id long, flag boolean")
    assert sorted(r.occupancy for r in forms.occupancy(rows, 3).collect()) == [pytest.approx(1 / 3), pytest.approx(2 / 3)]
    slots = forms.compact(rows)
    assert sorted((r.slot, r.id) for r in slots.collect()) == [(0, 1), (1, 3), (2, 4)] and forms.no_compaction(rows).count() == 6


def test_csr_round_trip(figure):
    offsets, ends = forms.to_csr(figure)
    back = forms.from_csr(offsets, ends)
    assert sorted(map(tuple, back.edges.collect())) == sorted(map(tuple, figure.edges.collect()))
    assert [r.start for r in offsets.orderBy("id").collect()][:3] == [0, 2, 5]


def test_generators(spark, graph):
    for q in random_queries(7, 2, 10, 5):
        assert len(q.labels) == 7 and len(q.edges) == 14
    assert [q.edges for q in random_queries(7, 2, 10, 3)] == [q.edges for q in random_queries(7, 2, 10, 3)]
    with pytest.raises(ValueError):
        random_queries(4, 2)
    g = rmat(spark, 500, 4, 5)
    g.validate()
    assert sorted(map(tuple, g.edges.collect())) == sorted(map(tuple, rmat(spark, 500, 4, 5, partitions=3).edges.collect()))
    for q in extracted_queries(graph, 4, 1.25, 3):
        assert count_matches(q, graph) >= 1


def test_degenerate_queries(spark, figure):
    assert match(QueryGraph({1: "Z", 2: "A"}, ((1, 2),)), figure).collect() == []
    assert sorted(r.u1 for r in match(QueryGraph({1: "B"}, ()), figure).collect()) == [1, 3, 4]
    assert match(QueryGraph({1: "B", 2: "B"}, ((1, 2),)), figure).count() == 0
    with pytest.raises(ValueError):
        QueryGraph({1: "A", 2: "B"}, ())
    with pytest.raises(ValueError):
        QueryGraph({1: "A"}, ((1, 1),))
    assert parse_pattern("(a:0)-(b:1)-(c:2)-(a)") == CATALOGUE["triangle"]
    assert parse_pattern("(a:0)->(b:1)").directed
    pairs = as_pairs(FIGURE_QUERY, match(FIGURE_QUERY, figure)).first()[0]
    assert [tuple(p) for p in pairs][0] == (1, 1) and as_map(FIGURE_QUERY, match(FIGURE_QUERY, figure)).first()[0][6] == 8


def test_dirty_input(spark):
    v = spark.createDataFrame([(1, "A"), (2, "B"), (2, "B"), (3, None), (None, "A")], "id long, label string")
    e = spark.createDataFrame([(1, 2), (1, 2), (1, 1), (2, 9), (None, 1)], "src long, dst long")
    g = LabeledGraph.of(v, e)
    g.validate()
    assert sorted(map(tuple, g.edges.collect())) == [(1, 2), (2, 1)] and {r.id: r.degree for r in degrees(g).collect()} == {1: 1, 2: 1}
    for bad in (LabeledGraph(v, e), LabeledGraph(v.limit(2), spark.createDataFrame([(1, 2)], "src long, dst long"))):
        with pytest.raises(ValueError):
            bad.validate()
    empty = LabeledGraph(v.limit(0), e.limit(0))
    assert match(CATALOGUE["triangle"], empty).count() == 0


def test_semantics(graph):
    q = CATALOGUE["path3"]
    iso, homo, induced = (match(q, graph, semantics=s) for s in ("isomorphism", "homomorphism", "induced"))
    assert iso.exceptAll(homo).count() == 0 and induced.exceptAll(iso).count() == 0
    assert homo.count() - iso.count() == homo.where("u1 = u3").count()


def test_more_than_a_word_of_query_vertices(spark):
    n = 70
    v = spark.createDataFrame([(i, str(i)) for i in range(1, n + 1)], "id long, label string")
    g = LabeledGraph.of(v, spark.createDataFrame([(i, i + 1) for i in range(1, n)], "src long, dst long"))
    q = QueryGraph({i: str(i) for i in range(1, n + 1)}, tuple((i, i + 1) for i in range(1, n)))
    cand = C.refine_candidates(C.static_candidates(q, g), q, g, 1)
    assert C.words(q) == ["m0", "m1"] and C.candidate_total(q, cand) == n
    assert {(r.q, r.v) for r in C.long_form(q, cand).collect()} == {(i, i) for i in range(1, n + 1)}


def test_plans_have_no_nested_loops(graph):
    plan = match(CATALOGUE["diamond"], graph)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_salted_join_changes_nothing(figure):
    plain = figure.edges.join(figure.vertices.withColumnRenamed("id", "src"), "src").select("src", "dst", "label")
    salted = forms.salted_join(figure.edges, figure.vertices, 2).select("src", "dst", "label")
    assert diff_matches(plain, salted).count() == 0


def test_primitives(spark):
    e = spark.createDataFrame([(1, 2, 1.0), (2, 3, 2.0), (1, 3, 5.0), (3, 4, 1.0), (5, 6, 1.0)], "src long, dst long, weight double")
    both = e.union(e.select("dst", "src", "weight"))
    g = LabeledGraph.of(spark.createDataFrame([(i, "x") for i in range(1, 7)], "id long, label string"), e)
    assert {r.id: r.level for r in primitives.bfs(g, 1).collect()} == {1: 0, 2: 1, 3: 1, 4: 2}
    assert {r.id: r.distance for r in primitives.sssp(both, 1).collect()} == {1: 0.0, 2: 1.0, 3: 3.0, 4: 4.0}
    assert {(r.src, r.dst): r.distance for r in primitives.apsp(both).collect()}[1, 4] == 4.0
    assert {(r.a, r.b) for r in primitives.mst(e).collect()} == {(1, 2), (2, 3), (3, 4), (5, 6)}


def test_measures(spark, figure):
    q = FIGURE_QUERY
    cand = C.refine_candidates(C.initialize_candidates(q, figure, __import__("edgejoin.plans.planning", fromlist=["x"]).plan_spanning_tree(q, {1: 1 / 3, 2: 1.5, 3: 1, 4: 2 / 3, 5: 2, 6: 1 / 3})), q, figure, None)
    row = M.filter_precision(q, cand, match(q, figure)).first()
    assert (row.candidates, row.used, row.recall) == (9, 6, 1.0)
    points = spark.createDataFrame([(1.0, 2.0), (2.0, 4.1), (3.0, 6.0)], "x double, y double")
    assert M.growth(points).first().slope == pytest.approx(2.0)
    assert M.graph_stats(figure).first().mean_adjacency == 3.0

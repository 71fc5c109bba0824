"""The worked example, step by step."""

import pytest

from edgejoin.operators import candidates as C
from edgejoin.operators import joining as J
from edgejoin.operators.match import count_matches, has_match, match, partial_trace, plan_match
from edgejoin.plans.planning import plan_join_order, plan_spanning_tree, rank_query_vertices
from edgejoin.plans.query import FIGURE_QUERY as Q

FREQ = {"A": 2, "B": 3, "C": 3, "D": 2}


def sets(cand):
    out = {}
    for q, v in C.long_form(Q, cand).collect():
        out.setdefault(q, set()).add(v)
    return out


def test_rank_and_tree():
    f = rank_query_vertices(Q, FREQ)
    assert {k: round(v, 6) for k, v in f.items()} == {1: 0.333333, 2: 1.5, 3: 1.0, 4: 0.666667, 5: 2.0, 6: 0.333333}
    tree = plan_spanning_tree(Q, f)
    assert tree.order == (5, 2) and tree.children == {5: (2, 3, 4, 6), 2: (1,)}


def test_filtering(figure):
    static = C.static_candidates(Q, figure)
    assert sets(static) == {1: {1, 3, 4}, 2: {2, 5}, 3: {3, 4}, 4: {6, 8, 9}, 5: {7, 10}, 6: {6, 8, 9}}
    tree = plan_spanning_tree(Q, rank_query_vertices(Q, FREQ))
    cand = C.initialize_candidates(Q, figure, tree)
    assert sets(cand) == {1: {1, 3}, 2: {2, 5}, 3: {3, 4}, 4: {6, 8, 9}, 5: {7, 10}, 6: {6, 8, 9}}
    assert Q.without_low_connectivity(1) == ((2, 3, 4, 5), ((2, 3), (2, 5), (3, 4), (3, 5), (4, 5)))
    for options, lost in (({"sweep": "sequential"}, [5, 0]), ({}, [2, 3, 0]), ({"low_conn": 0}, [2, 3, 1, 0])):
        trace = []
        last = C.refine_candidates(cand, Q, figure, rounds=None, trace=trace, **options)
        assert [a - b for a, b in zip([14, *trace], trace)] == lost
    assert sets(last)[6] == {6, 8}


def test_joining(figure):
    plan = plan_match(Q, figure, rounds=None)
    ce = {(Q.edges[r[0]], r[1], r[2]) for r in plan.candidate_edges.collect()}
    assert ce == {((1, 2), 1, 2), ((1, 2), 3, 2), ((2, 3), 2, 3), ((2, 5), 2, 7), ((3, 4), 3, 6), ((3, 5), 3, 7), ((4, 5), 6, 7), ((5, 6), 7, 6), ((5, 6), 7, 8)}
    assert [(Q.edges[s.edge], s.kind) for s in plan.steps] == [((2, 3), "seed"), ((2, 5), "expand"), ((3, 5), "close"), ((3, 4), "expand"), ((4, 5), "close"), ((1, 2), "expand"), ((5, 6), "expand")]
    assert [n for *_, n in partial_trace(plan)] == [1] * 7
    table = {(Q.edges[r[0]], r[1]): (r[2], r[3]) for r in J.candidate_edge_table(plan.candidate_edges).collect()}
    assert table[(1, 2), 1] == (0, 1) and table[(1, 2), 3] == (1, 1)


@pytest.mark.parametrize("options", [{}, {"init": "static"}, {"rounds": 0}, {"rounds": None, "low_conn": 0}, {"sweep": "sequential"}, {"order": "mincard"}, {"order": "input"}, {"order": "rank"}, {"tree": "bfs"}, {"init_adj": "query"}, {"prune_labels": False}])
def test_match_does_not_depend_on_options(figure, options):
    assert [tuple(r) for r in match(Q, figure, **options).collect()] == [(1, 2, 3, 6, 7, 8)]


def test_counts(figure):
    assert count_matches(Q, figure) == 1 and has_match(Q, figure)


def test_join_order_is_deterministic():
    steps = plan_join_order(Q, {i: 1 for i in range(7)})
    assert [s.edge for s in steps] == [0, 1, 2, 4, 3, 5, 6]

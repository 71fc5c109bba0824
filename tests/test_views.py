"""Golden counts on the given tables, and options that must not change them."""

import os

import duckdb
import pytest

from edgejoin import catalog
from edgejoin.functions.session import checkpoint_dir
from edgejoin.operators.match import count_matches, match, match_typed
from edgejoin.plans.planning import expected_partials, plan_join_order, plan_least_expected
from edgejoin.plans.query import CATALOGUE, DIRECTED
from edgejoin.plans import sqlgen
from edgejoin.sources import views

GOLDEN = {"edge": 15, "path3": 10, "triangle": 10, "triangle_same": 0, "square": 4, "diamond": 3, "tailed_triangle": 19, "star3": 56, "clique4": 2, "figure6": 0, "oct6x12": 0}


@pytest.fixture(scope="session")
def copart(spark, sf):
    return views.copart(spark, sf, 8).kept()


@pytest.mark.parametrize("name", GOLDEN)
def test_catalogue(copart, name):
    assert match(CATALOGUE[name], copart).count() == GOLDEN[name]


@pytest.mark.parametrize("name", ["star3", "tailed_triangle"])
def test_count_only(copart, name):
    assert count_matches(CATALOGUE[name], copart) == GOLDEN[name]


@pytest.mark.parametrize("name,expected", [("d_edge", 6), ("d_path3", 2), ("d_transitive", 2), ("d_cycle3", 0), ("d_square", 0)])
def test_directed(spark, sf, name, expected):
    assert match(DIRECTED[name], views.copart_directed(spark, sf, 8)).count() == expected


def test_views_against_sql(spark, sf):
    con = duckdb.connect()
    for t in ("part", "lineitem", "orders", "customer", "supplier", "nation", "region", "events", "conversations"):
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    pairs = [
        (views.coline(spark, sf), sqlgen.coline("l_linenumber")), (views.coline_directed(spark, sf), sqlgen.coline_directed("l_linenumber")), (views.peer(spark, sf), sqlgen.PEER),
        (views.contact(spark, sf, 200_000_000), sqlgen.contact(200_000_000)), (views.trade(spark, sf), sqlgen.TRADE), (views.dialog(spark, sf), sqlgen.DIALOG),
    ]
    for view, (v, e) in pairs:
        assert sorted(map(tuple, view.vertices.collect())) == sorted(con.execute(v).fetchall())
        assert sorted(map(tuple, view.edges.collect())) == sorted(con.execute(e).fetchall())
        view.validate()


def test_typed_trade_is_joined_where_it_lies(spark, sf, tmp_path):
    # Lines twice, a line without an order and one without a supplier change nothing.
    for t in ("customer", "orders", "part", "supplier", "nation", "region"):
        os.symlink(f"{sf}/{t}.parquet", tmp_path / f"{t}.parquet")
    duckdb.execute(f"copy (select * from '{sf}/lineitem.parquet' union all select * from '{sf}/lineitem.parquet' union all (select * replace (null as l_orderkey) from '{sf}/lineitem.parquet' limit 1) union all (select * replace (null as l_suppkey) from '{sf}/lineitem.parquet' limit 1)) to '{tmp_path}/lineitem.parquet' (format parquet)")
    con = duckdb.connect()
    for t in ("customer", "orders", "supplier", "lineitem"):
        con.execute(f"create view {t} as select * from '{tmp_path}/{t}.parquet'")
    folder = checkpoint_dir(spark).removeprefix("file:")
    before = set(os.listdir(folder))
    for name, q in (("match_trade_local4", catalog.TRADE4), ("match_trade_local5", catalog.TRADE5)):
        columns = ", ".join(f"u{v}" for v in q.vertices)
        want = sorted(con.execute(f"select {columns} from ({catalog.ORACLE[name]})").fetchall())
        for tables in (sf, str(tmp_path)):
            assert want and sorted(map(tuple, catalog.QUERIES[name](spark, tables).collect())) == want
    assert set(os.listdir(folder)) == before  # the graph is not written
    whole = views.trade(spark, sf).kept()
    assert sorted(map(tuple, match(q, whole).collect())) == want
    assert match_typed(catalog.pattern("none", "customer,region", "12"), views.trade_typed(spark, sf)).count() == 0
    two = catalog.pattern("two", "orders,nation,customer,orders", "13 23 34")
    assert sorted(map(tuple, match_typed(two, views.trade_typed(spark, sf)).collect())) == sorted(map(tuple, match(two, whole).collect()))


def test_order_of_fewest_expected_partials():
    # Rows of 60 times sf0.1: by fewest edges first, every supplier meets every customer of its nation.
    q, edges, vertices = catalog.TRADE5, {0: 9e6, 1: 9e5, 2: 36e6, 3: 36e6, 4: 60e3, 5: 36e6}, {1: 9e5, 2: 9e6, 3: 60e3, 4: 25, 5: 12e5}
    steps = plan_least_expected(q, edges, vertices)
    assert sorted(s.edge for s in steps) == list(range(6)) and [s.kind for s in steps].count("close") == 2
    assert expected_partials(q, steps, edges, vertices) < 6e7 < 2e9 < expected_partials(q, plan_join_order(q, edges), edges, vertices)

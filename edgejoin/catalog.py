"""Registered queries over the given tables, whole, and their SQL."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgejoin.baselines.methods import BASELINES, SEARCHES, calls_of, quicksi_order, stars
from edgejoin.functions.session import checkpoint_dir
from edgejoin.measures import measures as M
from edgejoin.operators import candidates as C
from edgejoin.operators import forms, joining, primitives
from edgejoin.operators.match import count_matches, distinct_subgraphs, explain_match, has_match, match, match_in_waves, match_typed, plan_match
from edgejoin.plans import sqlgen as S
from edgejoin.plans.planning import join_order_table, label_frequencies, plan_spanning_tree, rank_query_vertices, rank_table
from edgejoin.plans.query import CATALOGUE, DIRECTED, QueryGraph, pattern
from edgejoin.sources import views
from edgejoin.sources.generate import rmat
from edgejoin.sources.graph import LabeledGraph, adjacency, degrees, label_pairs
from edgejoin.sources.label_index import LabelIndex, build_label_index, match_indexed
from edgejoin.streaming.incremental import replay

Query = Callable[[SparkSession, str], DataFrame]
MICROS = 20_000_000

TRADE4 = pattern("local4", "customer,orders,supplier,nation", "12 23 34 14")
TRADE5 = pattern("local5", "customer,orders,supplier,nation,part", "12 23 34 14 25 35")
TALK3 = pattern("user_assistant_user", "user,assistant,user", "12 23", True)
TALK_SYSTEM = pattern("system_user_assistant", "system,user,assistant", "12 23", True)
BRAND3 = pattern("brand3", "4,5,6", "12 23", True)

VIEWS: dict[str, tuple[Callable[[SparkSession, str], LabeledGraph], tuple[str, str]]] = {
    "coline": (lambda s, d: views.coline(s, d), S.coline("l_linenumber")),
    "coline_discount": (lambda s, d: views.coline(s, d, ("l_discount",)), S.coline("l_discount")),
    "coline_tax": (lambda s, d: views.coline(s, d, ("l_tax",)), S.coline("l_tax")),
    "coline_quantity": (lambda s, d: views.coline(s, d, ("l_quantity",)), S.coline("l_quantity")),
    "coline_directed": (lambda s, d: views.coline_directed(s, d), S.coline_directed("l_linenumber")),
    "coline_directed10": (lambda s, d: views.coline_directed(s, d, scheme="size"), S.coline_directed("l_linenumber", scheme="size")),
    "peer": (lambda s, d: views.peer(s, d), S.PEER),
    "contact": (lambda s, d: views.contact(s, d, MICROS), S.contact(MICROS)),
    "trade": (lambda s, d: views.trade(s, d), S.TRADE),
    "dialog": (lambda s, d: views.dialog(s, d), S.DIALOG),
}


def _kept(spark: SparkSession, sf_dir: str, view: str) -> LabeledGraph:
    """The view from reliable storage, made once for a session and directory."""
    return _cached(id(spark), spark.sparkContext.applicationId, sf_dir, view, _Hold(spark))


class _Hold:
    """Carries the session past the cache, which goes by the other arguments."""

    def __init__(self, spark: SparkSession):
        self.spark = spark

    def __hash__(self) -> int:
        return 0

    def __eq__(self, other) -> bool:
        return True


@lru_cache(maxsize=32)
def _cached(_: int, __: str, sf_dir: str, view: str, hold: _Hold) -> LabeledGraph:
    return VIEWS[view][0](hold.spark, sf_dir).kept()


def _folder(spark: SparkSession, name: str) -> str:
    return f"{checkpoint_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"


QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}


def add(name: str, run: Query, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql is not None:
        ORACLE[name] = sql


def on(view: str, run: Callable[[LabeledGraph], DataFrame]) -> Query:
    return lambda spark, sf_dir: run(_kept(spark, sf_dir, view))


def over(view: str, sql: str) -> str:
    return S.with_graph(VIEWS[view][1], sql)


# ---- views and forms

for _name, (_make, _sql) in VIEWS.items():
    add(f"view_{_name}_edges", (lambda make: lambda spark, sf_dir: make(spark, sf_dir).edges)(_make), _sql[1])
add("view_coline_vertices", lambda s, d: VIEWS["coline"][0](s, d).vertices, VIEWS["coline"][1][0])
add("graph_stats", on("coline", M.graph_stats), over("coline", "SELECT (SELECT count(*) FROM vertices) AS vertices, (SELECT count(DISTINCT label) FROM vertices) AS labels, count(*) AS edges, count(*) / (SELECT count(*) FROM vertices) AS mean_adjacency FROM edges"))
_DEGREES = "degrees AS (SELECT v.id, v.label, count(e.dst) AS degree FROM vertices v LEFT JOIN edges e ON e.src = v.id GROUP BY v.id, v.label)"
add("degrees", on("coline", degrees), over("coline", f"WITH {_DEGREES} SELECT id, degree FROM degrees"))
add("label_frequencies", on("coline", lambda g: label_frequencies(g.vertices)), over("coline", "SELECT label, count(*) AS freq FROM vertices GROUP BY label"))
add("label_pair_counts", on("coline", label_pairs), over("coline", "SELECT a.label AS src_label, b.label AS dst_label, count(*) AS edges FROM edges JOIN vertices a ON a.id = src JOIN vertices b ON b.id = dst GROUP BY 1, 2"))
add("max_label_size", on("coline", M.max_label_size), over("coline", "SELECT max(n) AS vertices FROM (SELECT count(*) AS n FROM vertices GROUP BY label)"))
add("degree_histogram", on("coline", forms.degree_histogram), over("coline", f"WITH {_DEGREES} SELECT degree, count(*) AS vertices FROM degrees GROUP BY degree"))
add("hubs_topk", on("coline", lambda g: forms.hubs(g, 20)), over("coline", f"WITH {_DEGREES} SELECT id, degree FROM degrees ORDER BY degree DESC, id LIMIT 20"))
add("csr_offsets", on("coline", lambda g: forms.to_csr(g)[0]), over("coline", f"WITH {_DEGREES} SELECT id, label, CAST(sum(degree) OVER (ORDER BY id) - degree AS BIGINT) AS start, CAST(degree AS INTEGER) AS degree FROM degrees"))
add("csr_edges", on("coline", lambda g: forms.to_csr(g)[1]), over("coline", "SELECT row_number() OVER (ORDER BY src, dst) - 1 AS pos, dst FROM edges"))
add("adjacency_lists", on("coline", lambda g: adjacency(g).select("id", F.concat_ws(",", F.transform("adj", lambda x: x.cast("string"))).alias("adj"))), over("coline", "SELECT src AS id, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS adj FROM edges GROUP BY src"))
add("compact_slots", on("coline", lambda g: forms.compact(forms.flags(g, "3", 10))), over("coline", f"WITH {_DEGREES} SELECT 1 AS q, row_number() OVER (ORDER BY id) - 1 AS slot, id FROM degrees WHERE label = '3' AND degree >= 10"))
_FLAGS = f"WITH {_DEGREES}, f AS (SELECT row_number() OVER (ORDER BY id) - 1 AS pos, label = '3' AND degree >= 10 AS flag FROM degrees)"
add("occupancy_naive", on("coline", lambda g: forms.occupancy(forms.flags(g, "3", 10), 32)), over("coline", f"{_FLAGS} SELECT 1 AS q, pos // 32 AS grp, sum(CAST(flag AS INTEGER)) / 32 AS occupancy FROM f GROUP BY pos // 32"))
add("occupancy_compact", on("coline", lambda g: forms.occupancy(forms.compact(forms.flags(g, "3", 10)).withColumn("flag", F.lit(True)), 32, "slot")), over("coline", f"{_FLAGS}, s AS (SELECT row_number() OVER (ORDER BY pos) - 1 AS slot FROM f WHERE flag) SELECT 1 AS q, slot // 32 AS grp, count(*) / 32 AS occupancy FROM s GROUP BY slot // 32"))
add("salted_hub_join", on("coline", lambda g: forms.salted_join(g.edges, g.vertices, 30).groupBy("label").agg(F.count("*").alias("edges"))), over("coline", "SELECT label, count(*) AS edges FROM edges JOIN vertices ON id = src GROUP BY label"))
add("lane_balance", on("coline", lambda g: M.lane_balance(g, 32).select("grp", F.round("imbalance", 9).alias("imbalance"))), over("coline", f"WITH {_DEGREES}, p AS (SELECT row_number() OVER (ORDER BY id) - 1 AS pos, degree FROM degrees) SELECT pos // 32 AS grp, round(max(degree) / greatest(avg(degree), 1e-9), 9) AS imbalance FROM p GROUP BY pos // 32"))

# ---- planning


def _rank_sql(q: QueryGraph) -> str:
    rows = ", ".join(f"({v}, '{label}', {q.degree(v)})" for v, label in q.labels.items())
    return f"SELECT t.q, t.label, t.degree, count(v.id) AS freq, round(t.degree / count(v.id), 9) AS f FROM (VALUES {rows}) t(q, label, degree) LEFT JOIN vertices v ON v.label = t.label GROUP BY t.q, t.label, t.degree"


def _tree(q: QueryGraph, g: LabeledGraph, heuristic: str = "rank"):
    freq = {r[0]: r[1] for r in label_frequencies(g.vertices).collect()}
    return plan_spanning_tree(q, rank_query_vertices(q, freq), heuristic)


def _triangle_tree_sql(first: str) -> str:
    """The tree of a triangle: `first` chooses the vertex that adopts the other two, from the ranks r(q, f)."""
    q = CATALOGUE["triangle"]
    ranks = f"r AS (SELECT q, degree / freq AS f FROM ({_rank_sql(q)}))"
    pairs = ", ".join(f"({a}, {b})" for a, b in q.edges)
    return f"WITH {ranks}, e(a, b) AS (VALUES {pairs}), top AS ({first}) SELECT 1 AS ord, top.q AS q, r.q AS child FROM top JOIN r ON r.q <> top.q"


#: What the drawings of the queries say, by hand: (ord, vertex, child) of the tree from vertex 1.
_FIRST_TREES = {"triangle": "(1, 1, 2), (1, 1, 3)", "figure6": "(1, 1, 2), (2, 2, 3), (2, 2, 5), (3, 3, 4), (4, 5, 6)"}
_TREES = {(p, "first"): f"SELECT * FROM (VALUES {rows}) t(ord, q, child)" for p, rows in _FIRST_TREES.items()}
_TREES["triangle", "bfs"] = over("coline", _triangle_tree_sql("SELECT q FROM r ORDER BY f DESC, q LIMIT 1"))
_TREES["triangle", "rank"] = over(
    "coline", _triangle_tree_sql("SELECT CASE WHEN x.f >= y.f THEN x.q ELSE y.q END AS q FROM e JOIN r x ON x.q = a JOIN r y ON y.q = b ORDER BY x.f + y.f DESC, a, b LIMIT 1")
)

for _p in ("triangle", "figure6"):
    _q = CATALOGUE[_p]
    add(f"vertex_rank_{_p}", on("coline", lambda g, q=_q: rank_table(g.spark, q, g.vertices).withColumn("f", F.round("f", 9))), over("coline", _rank_sql(_q)))
    for _h in ("rank", "bfs", "first"):
        add(f"spanning_tree_{_h}_{_p}", on("coline", lambda g, q=_q, h=_h: _tree(q, g, h).table(g.spark)), _TREES.get((_p, _h)))
    add(f"join_order_{_p}", on("coline", lambda g, q=_q: join_order_table(g.spark, q, plan_match(q, g).steps)))
    add(f"explain_{_p}", on("coline", lambda g, q=_q: explain_match(q, g)))

# ---- filtering


def _static_sql(q: QueryGraph) -> str:
    return " UNION ALL ".join(f"SELECT {u} AS q, id AS v FROM degrees WHERE label = '{label}' AND degree >= {q.degree(u)}" for u, label in q.labels.items())


def refine_sql(q: QueryGraph, rounds: int, low_conn: int = 1, only: tuple[tuple[int, int], ...] | None = None) -> str:
    """The static candidates and so many simultaneous rounds, unrolled; `only` some edges prune."""
    kept, edges = q.without_low_connectivity(low_conn)
    edges = tuple(e for e in edges if only is None or e in only)
    near = ", ".join(f"({a}, {b})" for e in edges for a, b in (e, e[::-1]))
    text = f"WITH {_DEGREES}, c0 AS ({_static_sql(q)})"
    if edges:
        text += f", near(q, w) AS (VALUES {near}), need AS (SELECT q, count(*) AS n FROM near GROUP BY q)"
        for k in range(1, rounds + 1):
            text += f""", c{k} AS (SELECT c.q, c.v FROM c{k - 1} c JOIN near ON near.q = c.q JOIN edges e ON e.src = c.v JOIN c{k - 1} d ON d.v = e.dst AND d.q = near.w JOIN need ON need.q = c.q
  GROUP BY c.q, c.v, need.n HAVING count(DISTINCT near.w) = need.n UNION ALL SELECT q, v FROM c{k - 1} WHERE q NOT IN (SELECT q FROM near))"""
    return text


def init_sql(q: QueryGraph, heuristic: str = "first") -> str:
    """Initial candidates along a tree that does not depend on the data, a statement for each visit."""
    tree = plan_spanning_tree(q, {v: 0.0 for v in q.vertices}, heuristic)
    text, ready, name = f"WITH {_DEGREES}, s AS ({_static_sql(q)})", set(), {}
    for k, u in enumerate(tree.order):
        source = name.get(u, "s")
        tests = "".join(f" AND EXISTS (SELECT 1 FROM edges e JOIN {name.get(w, 's')} d ON d.v = e.dst AND d.q = {w} WHERE e.src = c.v)" for w in tree.neighbours(u))
        text += f", x{k}_{u} AS (SELECT {u} AS q, c.v FROM {source} c WHERE c.q = {u}{tests})"
        name[u] = f"x{k}_{u}"
        ready.add(u)
        for c in tree.children[u]:
            text += f", x{k}_{c} AS (SELECT {c} AS q, s.v FROM s WHERE s.q = {c} AND EXISTS (SELECT 1 FROM edges e JOIN x{k}_{u} p ON p.v = e.dst WHERE e.src = s.v))"
            name[c] = f"x{k}_{c}"
    return text + " " + " UNION ALL ".join(f"SELECT q, v FROM {n}" for n in name.values())


def _refined(q: QueryGraph, g: LabeledGraph, rounds: int | None, low_conn: int = 1, **options) -> DataFrame:
    return C.long_form(q, C.refine_candidates(C.static_candidates(q, g), q, g, rounds, low_conn, **options))


for _p in ("triangle", "square", "figure6"):
    _q = CATALOGUE[_p]
    add(f"static_candidates_{_p}", on("coline_discount", lambda g, q=_q: C.long_form(q, C.static_candidates(q, g))), over("coline_discount", f"WITH {_DEGREES} {_static_sql(_q)}"))
    add(f"init_candidates_{_p}", on("coline_discount", lambda g, q=_q: C.long_form(q, C.initialize_candidates(q, g, _tree(q, g, "first")))), over("coline_discount", init_sql(_q)))
    for _k in (1, 2, 3):
        add(f"refine_round{_k}_{_p}", on("coline_discount", lambda g, q=_q, k=_k: _refined(q, g, k)), over("coline_discount", refine_sql(_q, _k) + f" SELECT q, v FROM c{_k}"))
_q = CATALOGUE["triangle"]
#: Rounds after which the oracle takes the candidates to be the fixpoint; at sf0.01 the thirteenth and the twelfth are equal.
_ENOUGH = 20
_fixpoint = over("coline_discount", refine_sql(_q, _ENOUGH) + f" SELECT q, v FROM c{_ENOUGH}")
add("refine_fixpoint_triangle", on("coline_discount", lambda g: _refined(CATALOGUE["triangle"], g, None)), _fixpoint)
add("refine_sequential_triangle", on("coline_discount", lambda g: _refined(CATALOGUE["triangle"], g, None, sweep="sequential")), _fixpoint)
add("init_candidates_rank_figure6", on("coline_discount", lambda g: C.long_form(CATALOGUE["figure6"], C.initialize_candidates(CATALOGUE["figure6"], g, _tree(CATALOGUE["figure6"], g)))))
for _low in (0, 1, 2):
    add(f"low_connectivity_{_low}_figure6", on("coline_discount", lambda g, low=_low: _refined(CATALOGUE["figure6"], g, 2, low)), over("coline_discount", refine_sql(CATALOGUE["figure6"], 2, _low) + (" SELECT q, v FROM c2" if CATALOGUE["figure6"].without_low_connectivity(_low)[1] else " SELECT q, v FROM c0")))
_TREE_EDGES = ((1, 2), (1, 4), (2, 3))
add(
    "refine_tree_edges_square",
    on("coline_discount", lambda g: _refined(CATALOGUE["square"], g, 2, edges=_TREE_EDGES)),
    over("coline_discount", refine_sql(CATALOGUE["square"], 2, only=_TREE_EDGES) + " SELECT q, v FROM c2"),
)


def _trace(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    static = C.static_candidates(q, g)
    stages, cand = [("static", 0, static)], static
    for k in (1, 2, 3):
        cand = C.refine_candidates(cand, q, g, 1)
        stages.append(("round", k, cand))
    return M.candidate_trace(q, stages)


add("candidate_trace_triangle", on("coline_discount", lambda g: _trace(CATALOGUE["triangle"], g)), over("coline_discount", refine_sql(_q, 3) + " SELECT 'static' AS stage, 0 AS round, q, count(*) AS n FROM c0 GROUP BY q" + "".join(f" UNION ALL SELECT 'round', {k}, q, count(*) FROM c{k} GROUP BY q" for k in (1, 2, 3))))

# ---- joining


def _ce_sql(q: QueryGraph, rounds: int) -> str:
    parts = " UNION ALL ".join(f"SELECT {i} AS qe, e.src, e.dst FROM edges e JOIN c{rounds} x ON x.v = e.src AND x.q = {a} JOIN c{rounds} y ON y.v = e.dst AND y.q = {b}" for i, (a, b) in enumerate(q.edges))
    return refine_sql(q, rounds) + f", ce AS ({parts})"


def _ce(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    return joining.candidate_edges(q, g, C.refine_candidates(C.static_candidates(q, g), q, g, 2))


for _p in ("triangle", "square"):
    _q = CATALOGUE[_p]
    add(f"candidate_edges_{_p}", on("coline_discount", lambda g, q=_q: _ce(q, g)), over("coline_discount", _ce_sql(_q, 2) + " SELECT qe, src, dst FROM ce"))
    add(f"candidate_edge_table_{_p}", on("coline_discount", lambda g, q=_q: joining.candidate_edge_table(_ce(q, g))), over("coline_discount", _ce_sql(_q, 2) + ", k AS (SELECT qe, src, count(*) AS cnt FROM ce GROUP BY qe, src) SELECT qe, src, CAST(sum(cnt) OVER (PARTITION BY qe ORDER BY src) - cnt AS BIGINT) AS start, cnt FROM k"))
    add(f"candidate_edge_counts_{_p}", on("coline_discount", lambda g, q=_q: M.candidate_edge_counts(_ce(q, g))), over("coline_discount", _ce_sql(_q, 2) + " SELECT qe, count(*) AS n FROM ce GROUP BY qe"))
    add(f"join_cost_model_{_p}", on("coline_discount", lambda g, q=_q: M.join_cost_model(_ce(q, g), g, 64).select(F.round("log_operations", 6).alias("log_operations"))), over("coline_discount", _ce_sql(_q, 2) + ", k AS (SELECT count(*) AS n FROM ce GROUP BY qe) SELECT round(sum(ln(n)) + ln(log2((SELECT count(*) FROM vertices))) - ln(64.0), 6) AS log_operations FROM k"))
    add(f"partial_trace_{_p}", on("coline_discount", lambda g, q=_q: M.partial_trace(plan_match(q, g))))


def _matching(name: str, view: str, q: QueryGraph, **options) -> None:
    semantics = options.get("semantics", "isomorphism")
    add(name, on(view, lambda g: match(q, g, **options)), over(view, S.to_sql(q, semantics=semantics)))


for _p, _q in CATALOGUE.items():
    _matching(f"match_{_p}", "coline_discount" if _p in ("star3", "oct6x12") else "coline", _q)
for _p in ("triangle", "square", "figure6"):
    # The whole filter, whatever the planner expects of it.
    _matching(f"match_filtered_{_p}", "coline_discount", CATALOGUE[_p], init="tree", rounds=3)
for _p, _q in DIRECTED.items():
    _matching(f"match_directed_{_p}", "coline_directed10", _q)
_matching("match_directed_brand3", "coline_directed", BRAND3)
for _p in ("edge", "triangle", "square", "tailed_triangle"):
    _matching(f"match_peer_{_p}", "peer", CATALOGUE[_p])
    _matching(f"match_contact_{_p}", "contact", CATALOGUE[_p])
# The same mappings as typed joins of the tables that the view is made of.
_LOCAL4 = """
  FROM customer JOIN orders ON o_custkey = c_custkey JOIN (SELECT DISTINCT l_orderkey, l_suppkey FROM lineitem) w ON w.l_orderkey = o_orderkey
  JOIN supplier ON s_suppkey = w.l_suppkey AND s_nationkey = c_nationkey"""
_LOCAL5 = f"""{_LOCAL4}
  JOIN (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) x ON x.l_orderkey = o_orderkey
  JOIN (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem) y ON y.l_partkey = x.l_partkey AND y.l_suppkey = s_suppkey"""
_u = "SELECT {s} + c_custkey AS u1, 2 * {s} + o_orderkey AS u2, 4 * {s} + s_suppkey AS u3, 5 * {s} + c_nationkey AS u4".format(s=1_000_000_000_000)
add("match_trade_local4", lambda s, d: match_typed(TRADE4, views.trade_typed(s, d)), _u + _LOCAL4)
add("match_trade_local5", lambda s, d: match_typed(TRADE5, views.trade_typed(s, d)), _u + f", 3 * {1_000_000_000_000} + x.l_partkey AS u5" + _LOCAL5)
_matching("match_dialog_user_assistant_user", "dialog", TALK3)
_matching("match_dialog_system_user_assistant", "dialog", TALK_SYSTEM)
_matching("homomorphic_path3", "coline_discount", CATALOGUE["path3"], semantics="homomorphism")
_matching("homomorphic_square", "coline_discount", CATALOGUE["square"], semantics="homomorphism")
_matching("induced_square", "coline_discount", CATALOGUE["square"], semantics="induced")
_matching("induced_path3", "coline_discount", CATALOGUE["path3"], semantics="induced")
for _name, _options in {"input_order": {"order": "input"}, "mincard_order": {"order": "mincard"}, "rank_order": {"order": "rank"}, "static_only": {"init": "static", "rounds": 0}, "sequential": {"sweep": "sequential", "rounds": 2}, "fixpoint": {"rounds": None}, "auto_threshold": {"low_conn": "auto"}, "tree_bfs": {"tree": "bfs"}}.items():
    _matching(f"match_diamond_{_name}", "coline_discount", CATALOGUE["diamond"], **_options)
add("distinct_subgraphs_triangle_same", on("coline", lambda g: distinct_subgraphs(CATALOGUE["triangle_same"], match(CATALOGUE["triangle_same"], g)).select(F.concat_ws(",", F.transform("vertices", lambda x: x.cast("string"))).alias("vertices"))), over("coline", f"SELECT DISTINCT u1 || ',' || u2 || ',' || u3 AS vertices FROM ({S.to_sql(CATALOGUE['triangle_same'])}) WHERE u1 < u2 AND u2 < u3"))
for _p in ("star3", "tailed_triangle", "figure6"):
    _q = CATALOGUE[_p]
    add(f"count_{_p}", on("coline_discount", lambda g, q=_q: g.spark.createDataFrame([(count_matches(q, g),)], "matches bigint")), over("coline_discount", S.to_sql(_q, select="count(*) AS matches")))
add("exists_clique4", on("coline", lambda g: g.spark.createDataFrame([(has_match(CATALOGUE["clique4"], g),)], "found boolean")), over("coline", f"SELECT count(*) > 0 AS found FROM ({S.to_sql(CATALOGUE['clique4'])})"))
add("match_in_waves_square", on("coline_discount", lambda g: match_in_waves(CATALOGUE["square"], g, 4, _folder(g.spark, "waves"))), over("coline_discount", S.to_sql(CATALOGUE["square"])))
add("incremental_match_triangle", on("coline_discount", lambda g: replay(CATALOGUE["triangle"], g, _folder(g.spark, "stream"), 3)), over("coline_discount", S.to_sql(CATALOGUE["triangle"])))

# ---- label index


def _index(g: LabeledGraph, **options) -> LabelIndex:
    path = _folder(g.spark, "index")
    build_label_index(g, path)
    return LabelIndex(g.spark, path, directed=g.directed, **options)


def _warm(g: LabeledGraph) -> LabelIndex:
    index = _index(g, hot=2)
    index.warm()
    return index


add("index_entry", on("coline", lambda g: _index(g).entry(["3"]).select("id", "degree", F.concat_ws(",", F.transform("adj", lambda x: x.cast("string"))).alias("adj"))), over("coline", "SELECT v.id, count(e.dst) AS degree, coalesce(string_agg(CAST(e.dst AS VARCHAR), ',' ORDER BY e.dst), '') AS adj FROM vertices v LEFT JOIN edges e ON e.src = v.id WHERE v.label = '3' GROUP BY v.id"))
add("index_stats", on("coline", lambda g: _index(g).stats), over("coline", f"WITH {_DEGREES} SELECT label, count(*) AS vertices, CAST(sum(degree) AS BIGINT) AS edges, max(degree) AS max_degree FROM degrees GROUP BY label"))
add("index_fetch_triangle", on("coline", lambda g: _index(g).fetch(CATALOGUE["triangle"]).edges), over("coline", "SELECT src, dst FROM edges JOIN vertices a ON a.id = src JOIN vertices b ON b.id = dst WHERE a.label IN ('0', '1', '2') AND b.label IN ('0', '1', '2') AND a.label <> b.label"))
add("index_estimate_triangle", on("coline", lambda g: _index(g).estimate(CATALOGUE["triangle"])), over("coline", f"WITH {_DEGREES} SELECT label, count(*) AS vertices, CAST(sum(degree) AS BIGINT) AS edges, CAST((count(*) * 2 + sum(degree)) * 8 AS BIGINT) AS bytes FROM degrees WHERE label IN ('0', '1', '2') GROUP BY label"))
add("match_indexed_clique4", on("coline", lambda g: match_indexed(CATALOGUE["clique4"], _warm(g))), over("coline", S.to_sql(CATALOGUE["clique4"])))
for _tier in ("broadcast", "memory", "disk"):
    add(f"match_indexed_{_tier}_triangle", on("coline", lambda g, t=_tier: match_indexed(CATALOGUE["triangle"], _index(g, tier=t))), over("coline", S.to_sql(CATALOGUE["triangle"])))
add("match_indexed_directed", on("coline_directed", lambda g: match_indexed(BRAND3, _index(g))), over("coline_directed", S.to_sql(BRAND3)))

# ---- baselines

for _b, _run in BASELINES.items():
    for _p in ("square", "tailed_triangle") if _b not in ("shared_neighbourhood", "filter_verify") else ("square",):
        add(f"{_b}_{_p}", on("coline_discount", lambda g, run=_run, q=CATALOGUE[_p]: run(q, g)), over("coline_discount", S.to_sql(CATALOGUE[_p])))
for _b, _search in SEARCHES.items():
    add(f"recursive_calls_{_b}_square", on("coline_discount", lambda g, b=_b, search=_search: g.spark.createDataFrame([(b, calls_of(search(CATALOGUE["square"], g)))], "method string, calls bigint")))
add("quicksi_order_square", on("coline_discount", lambda g: join_order_table(g.spark, CATALOGUE["square"], quicksi_order(CATALOGUE["square"], g))))
add(
    "star_cover_figure6",
    on("coline_discount", lambda g: g.spark.createDataFrame([(i, r, x) for i, (r, leaves) in enumerate(stars(CATALOGUE["figure6"])) for x in leaves], "star int, root int, leaf int")),
    "SELECT * FROM (VALUES (0, 5, 2), (0, 5, 3), (0, 5, 4), (0, 5, 6), (1, 2, 1), (1, 2, 3), (2, 3, 4)) t(star, root, leaf)",
)

# ---- measures and primitives


def _precision(g: LabeledGraph) -> DataFrame:
    q = CATALOGUE["triangle"]
    cand = C.refine_candidates(C.static_candidates(q, g), q, g, 2)
    out = M.filter_precision(q, cand, match(q, g))
    return out.select("candidates", "used", F.round("precision", 9).alias("precision"), F.round("recall", 9).alias("recall"))


_TRI = S.to_sql(CATALOGUE["triangle"])
add("filter_precision_triangle", on("coline_discount", _precision), over("coline_discount", refine_sql(CATALOGUE["triangle"], 2) + f", m AS ({_TRI}), used AS (SELECT DISTINCT 1 AS q, u1 AS v FROM m UNION SELECT 2, u2 FROM m UNION SELECT 3, u3 FROM m) SELECT (SELECT count(*) FROM c2) AS candidates, (SELECT count(*) FROM used) AS used, round((SELECT count(*) FROM used JOIN c2 USING (q, v)) / (SELECT count(*) FROM c2), 9) AS precision, round((SELECT count(*) FROM used JOIN c2 USING (q, v)) / (SELECT count(*) FROM used), 9) AS recall"))
add("space_model_figure6", on("coline", lambda g: M.space_model(CATALOGUE["figure6"], g)), over("coline", "SELECT count(*) AS vertices, count(*) * 6 AS flag_bits, count(*) AS collected, count(*) * 16 AS mask_bytes FROM vertices"))
add("filter_cost_model_figure6", on("coline", lambda g: M.filter_cost_model(CATALOGUE["figure6"], g, 3, 448).select(F.round("operations", 6).alias("operations"))), over("coline", "SELECT round(18 * ((SELECT count(*) FROM vertices) * log2((SELECT count(*) FROM vertices)) + count(*)) / 448, 6) AS operations FROM edges"))
add("bfs_levels", on("coline_quantity", lambda g: primitives.bfs(g, 0)), over("coline_quantity", "WITH RECURSIVE r(id, level) AS (SELECT CAST(0 AS BIGINT), 0 UNION SELECT e.dst, r.level + 1 FROM r JOIN edges e ON e.src = r.id WHERE r.level < 14) SELECT id, min(level) AS level FROM r GROUP BY id"))
add("rmat_small", lambda s, d: rmat(s, 4096, 8, 10).edges)

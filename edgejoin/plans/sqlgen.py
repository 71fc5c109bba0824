"""SQL text for queries: the plain self-join that every method is held against, in Spark and DuckDB alike."""

from __future__ import annotations

from edgejoin.plans.query import QueryGraph


def to_sql(q: QueryGraph, vertices: str = "vertices", edges: str = "edges", semantics: str = "isomorphism", select: str | None = None) -> str:
    """One row u1 ... un for each match; `vertices` and `edges` name relations, as in a WITH clause before this text."""
    froms, wheres = [], []
    for v, label in q.labels.items():
        froms.append(f"{vertices} v{v}")
        wheres.append(f"v{v}.label = '{label}'")
    for i, (a, b) in enumerate(q.edges):
        froms.append(f"{edges} e{i}")
        wheres += [f"e{i}.src = v{a}.id", f"e{i}.dst = v{b}.id"]
    order = q.vertices
    if semantics != "homomorphism":
        wheres += [f"v{a}.id <> v{b}.id" for i, a in enumerate(order) for b in order[i + 1 :] if q.labels[a] == q.labels[b]]
    if semantics == "induced":
        have = set(q.edges)
        for a in order:
            for b in order:
                if a == b or (a, b) in have or (not q.directed and ((b, a) in have or a > b)):
                    continue
                wheres.append(f"NOT EXISTS (SELECT 1 FROM {edges} x WHERE x.src = v{a}.id AND x.dst = v{b}.id)")
    columns = select or ", ".join(f"v{v}.id AS u{v}" for v in order)
    return f"SELECT {columns} FROM {', '.join(froms)} WHERE {' AND '.join(wheres)}"


_PART10 = "SELECT p_partkey AS id, CAST((p_size - 1) % 10 AS VARCHAR) AS label FROM part"
_PART100 = "SELECT p_partkey AS id, CAST(CAST(regexp_extract(p_brand, '([0-9]+)', 1) AS INTEGER) * 4 + p_size % 4 AS VARCHAR) AS label FROM part"


def coline(*same: str) -> tuple[str, str]:
    on = " AND ".join(["a.l_orderkey = b.l_orderkey", *(f"a.{c} = b.{c}" for c in same)])
    return _PART10, f"SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b ON {on} WHERE a.l_partkey <> b.l_partkey"


def coline_directed(*same: str, scheme: str = "brand") -> tuple[str, str]:
    on = " AND ".join(["a.l_orderkey = b.l_orderkey", *(f"a.{c} = b.{c}" for c in same)])
    return (_PART100 if scheme == "brand" else _PART10), f"SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b ON {on} WHERE a.l_partkey <> b.l_partkey AND a.l_shipdate < b.l_shipdate"


PEER = (
    """SELECT c_custkey AS id, CAST(CASE c_mktsegment WHEN 'AUTOMOBILE' THEN 0 WHEN 'BUILDING' THEN 1 WHEN 'FURNITURE' THEN 2 WHEN 'HOUSEHOLD' THEN 3 ELSE 4 END * 4 + c_custkey % 4 AS VARCHAR) AS label FROM customer""",
    """SELECT DISTINCT x.c AS src, y.c AS dst FROM
  (SELECT DISTINCT o_custkey AS c, l_partkey AS p, c_nationkey AS k FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey) x
  JOIN (SELECT DISTINCT o_custkey AS c, l_partkey AS p, c_nationkey AS k FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey) y
  ON x.p = y.p AND x.k = y.k WHERE x.c <> y.c""",
)


def contact(micros: int) -> tuple[str, str]:
    return (
        "SELECT DISTINCT user_id AS id, CAST(user_id % 10 AS VARCHAR) AS label FROM events",
        f"SELECT DISTINCT a.user_id AS src, b.user_id AS dst FROM events a JOIN events b ON epoch_us(b.ts) BETWEEN epoch_us(a.ts) - {micros} AND epoch_us(a.ts) + {micros} WHERE a.user_id <> b.user_id",
    )


_S = 1_000_000_000_000
_TRADE_EDGES = " UNION ".join(
    f"SELECT DISTINCT {i} * {_S} + {a} AS src, {j} * {_S} + {b} AS dst FROM {t}"
    for i, a, j, b, t in (
        (1, "o_custkey", 2, "o_orderkey", "orders"), (2, "l_orderkey", 3, "l_partkey", "lineitem"), (2, "l_orderkey", 4, "l_suppkey", "lineitem"),
        (3, "l_partkey", 4, "l_suppkey", "lineitem"), (1, "c_custkey", 5, "c_nationkey", "customer"), (4, "s_suppkey", 5, "s_nationkey", "supplier"), (5, "n_nationkey", 6, "n_regionkey", "nation"),
    )
)
TRADE = (
    " UNION ALL ".join(f"SELECT {i} * {_S} + {k} AS id, '{t}' AS label FROM {t}" for i, k, t in ((1, "c_custkey", "customer"), (2, "o_orderkey", "orders"), (3, "p_partkey", "part"), (4, "s_suppkey", "supplier"), (5, "n_nationkey", "nation"), (6, "r_regionkey", "region"))),
    f"SELECT src, dst FROM ({_TRADE_EDGES}) f UNION SELECT dst, src FROM ({_TRADE_EDGES}) r",
)
DIALOG = (
    "SELECT conv_id * 1000 + turn AS id, role AS label FROM conversations",
    "SELECT a.conv_id * 1000 + a.turn AS src, b.conv_id * 1000 + b.turn AS dst FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
)


def with_graph(view: tuple[str, str], rest: str) -> str:
    """A statement whose text may use the relations vertices and edges of a view."""
    rest, recursive = rest.lstrip(), ""
    if rest.startswith("WITH RECURSIVE "):
        rest, recursive = "WITH " + rest[15:], "RECURSIVE "
    head = f"WITH {recursive}vertices AS MATERIALIZED ({view[0]}), edges AS MATERIALIZED ({view[1]})"
    return f"{head}, {rest[5:]}" if rest.startswith("WITH ") else f"{head} {rest}"

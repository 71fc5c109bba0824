"""The baselines, each with its own filter and order and the one result form u1 ... un."""

from __future__ import annotations

from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgejoin.baselines.local_dfs import calls_of, connected_order, half_perfect, local_matches, matches_of
from edgejoin.functions.session import cut
from edgejoin.operators import candidates as C
from edgejoin.operators import joining as J
from edgejoin.operators.match import schema_of
from edgejoin.plans.planning import JoinStep, label_frequencies, plan_join_order
from edgejoin.plans.query import QueryGraph
from edgejoin.plans.sqlgen import to_sql
from edgejoin.sources.graph import LabeledGraph, label_pairs, prune_by_label_pairs


def self_join(q: QueryGraph, g: LabeledGraph, semantics: str = "isomorphism") -> DataFrame:
    """One SQL statement: the relation of edges joined with itself once for each query edge."""
    g.vertices.createOrReplaceTempView("__ej_vertices")
    g.edges.createOrReplaceTempView("__ej_edges")
    return g.spark.sql(to_sql(q, "__ej_vertices", "__ej_edges", semantics))


def _frequencies(q: QueryGraph, g: LabeledGraph) -> dict[str, int]:
    return {r[0]: r[1] for r in label_frequencies(g.vertices, sorted(set(q.labels.values()))).collect()}


def _pruned(q: QueryGraph, g: LabeledGraph) -> LabeledGraph:
    return LabeledGraph(g.vertices, cut(prune_by_label_pairs(g, q).edges), g.directed)


def vf2_search(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    """State-space search: next the least query vertex joined to the mapped ones; look-ahead compares unmapped neighbours."""
    cand = cut(C.static_candidates(q, g))
    return local_matches(q, _pruned(q, g), cand, connected_order(q, q.vertices[0], lambda v: 0), look_ahead=True)


def vf2(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    return matches_of(vf2_search(q, g))


def filter_verify(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    """Filter by label and degree, verify by search in the order of the query."""
    return matches_of(local_matches(q, _pruned(q, g), cut(C.static_candidates(q, g)), connected_order(q, q.vertices[0], lambda v: 0)))


def quicksi_order(q: QueryGraph, g: LabeledGraph) -> list[JoinStep]:
    """A spanning sequence of least weight, where an edge weighs as many data edges as have its pair of labels; edges between
    vertices of the sequence are tested as soon as both are in it."""
    weight = {(r[0], r[1]): r[2] for r in label_pairs(g).collect()}
    of = lambda e: weight.get((q.labels[q.edges[e][0]], q.labels[q.edges[e][1]]), 0)
    left, visited, steps = list(range(len(q.edges))), set(), []
    while left:
        closing = [e for e in left if set(q.edges[e]) <= visited]
        open_ = closing or [e for e in left if set(q.edges[e]) & visited or not visited]
        e = min(open_, key=lambda e: (of(e), q.edges[e]))
        a, b = q.edges[e]
        kind = "seed" if not visited else "close" if closing else "expand"
        known, new = (a, b) if kind != "expand" or a in visited else (b, a)
        steps.append(JoinStep(len(steps) + 1, e, kind, known, new))
        visited |= {a, b}
        left.remove(e)
    return steps


def quicksi(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    """Bulk form: static candidates joined along the spanning sequence."""
    work = _pruned(q, g)
    ce = cut(J.candidate_edges(q, work, cut(C.static_candidates(q, g))))
    return J.join_candidate_edges(q, ce, quicksi_order(q, g))


def quicksi_search(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    freq = _frequencies(q, g)
    first = min(q.vertices, key=lambda v: (freq.get(q.labels[v], 0), v))
    return local_matches(q, _pruned(q, g), cut(C.static_candidates(q, g)), connected_order(q, first, lambda v: freq.get(q.labels[v], 0)))


def profile_candidates(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    """Static candidates whose neighbours have every label at least as often as the query vertex's neighbours have it."""
    v = g.vertices
    near = g.edges.join(v.select(F.col("id").alias("dst"), "label"), "dst").where(F.col("label").isin(sorted(set(q.labels.values()))))
    counts = near.groupBy(F.col("src").alias("v"), "label").agg(F.count("*").alias("n"))
    counts = counts.groupBy("v").agg(F.map_from_entries(F.collect_list(F.struct("label", "n"))).alias("profile"))  # an entry a query label
    joined = C.static_candidates(q, g).join(counts, "v", "left")
    tests = {}
    for u in q.vertices:
        need: dict[str, int] = {}
        for w in q.out(u):
            need[q.labels[w]] = need.get(q.labels[w], 0) + 1
        tests[u] = reduce(lambda t, x: t & (F.coalesce(F.col("profile")[x[0]], F.lit(0)) >= x[1]), sorted(need.items()), C.has(q, [u]))
    return joined.select("v", *C.combined(q, tests)).where(C.some(q))


def graphql_filter(q: QueryGraph, g: LabeledGraph, level: int = 2) -> DataFrame:
    """Profiles, then `level` rounds in which v stays for u only if u's neighbours can be given distinct neighbours of v that are
    their candidates: a bipartite matching, which no built-in expression can test."""
    cand = cut(profile_candidates(q, g))
    work = _pruned(q, g)
    names = C.words(q)
    for _ in range(level):
        ends = work.edges.join(cand.withColumnRenamed("v", "dst"), "dst").groupBy(F.col("src").alias("v")).agg(F.collect_list(F.array(*names)).alias("near"))
        joined = cand.join(ends, "v", "left")

        def test(batches):
            for batch in batches:
                rows = []
                for v, near, *mask in zip(batch.column("v").to_pylist(), batch.column("near").to_pylist(), *(batch.column(n).to_pylist() for n in names)):
                    has = lambda m, u: m[q.bit(u) // C.WORD] >> (q.bit(u) % C.WORD) & 1
                    kept = [0] * len(names)
                    for u in q.vertices:
                        if has(mask, u) and half_perfect([{i for i, m in enumerate(near or []) if has(m, w)} for w in q.out(u)]):
                            kept[q.bit(u) // C.WORD] |= 1 << q.bit(u) % C.WORD
                    if any(kept):
                        rows.append((v, *kept))
                data = list(zip(*rows)) if rows else [[] for _ in range(1 + len(names))]
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in data], names=["v", *names])

        cand = cut(joined.mapInArrow(test, ", ".join(f"{c} bigint" for c in ["v", *names])))
    return cand


def graphql(q: QueryGraph, g: LabeledGraph, level: int = 2) -> DataFrame:
    """Bulk form: a left-deep order that takes the vertex of the fewest candidates next."""
    cand = graphql_filter(q, g, level)
    size = {r[0]: r[1] for r in C.candidate_counts(q, cand).collect()}
    ce = cut(J.candidate_edges(q, _pruned(q, g), cand))
    order = connected_order(q, min(q.vertices, key=lambda v: (size[v], v)), lambda v: size[v])
    return J.join_candidate_edges(q, ce, steps_along(q, order)) if q.edges else cand.select(F.col("v").alias(f"u{q.vertices[0]}"))


def steps_along(q: QueryGraph, order: list[int]) -> list[JoinStep]:
    """Join steps that visit query vertices in a given order, testing edges between visited ones at once."""
    steps: list[JoinStep] = []
    for i, v in enumerate(order[1:], 1):
        tied = [e for e, (a, b) in enumerate(q.edges) if v in (a, b) and (a + b - v) in order[:i]]
        for k, e in enumerate(tied):
            a, b = q.edges[e]
            kind = "close" if k else "expand" if steps else "seed"
            known, new = (a + b - v, v) if kind == "expand" else (a, b)
            steps.append(JoinStep(len(steps) + 1, e, kind, known, new))
    return steps


def region_start(q: QueryGraph, freq: dict[str, int]) -> int:
    """The query vertex of the least label frequency over degree."""
    return min(q.vertices, key=lambda v: (freq.get(q.labels[v], 0) / max(1, len(q.neighbours(v))), v))


def equivalence_classes(q: QueryGraph) -> list[list[int]]:
    """Leaves with one label and one neighbour are interchangeable; every other vertex is alone."""
    out: dict[tuple, list[int]] = {}
    for v in q.vertices:
        near = q.neighbours(v)
        key = (q.labels[v], near[0], near[0] in q.out(v)) if len(near) == 1 and len(q.labels) > 2 else ("", v)
        out.setdefault(key, []).append(v)
    return list(out.values())


def region_search(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    """Candidate regions: from each start candidate the query's breadth-first tree is explored, with one round of refinement, and
    the common search runs in one order for all regions. Interchangeable leaves are not combined: each counts as a search node."""
    freq = _frequencies(q, g)
    start = region_start(q, freq)
    levels, order = {start: 0}, [start]
    for v in order:
        for w in q.neighbours(v):
            if w not in levels:
                levels[w] = levels[v] + 1
                order.append(w)
    cand = cut(C.static_candidates(q, g))
    return local_matches(q, _pruned(q, g), cut(C.refine_candidates(cand, q, _pruned(q, g), rounds=1, low_conn=0)), connected_order(q, start, lambda v: (levels[v], freq.get(q.labels[v], 0))))


def region_explore(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    return matches_of(region_search(q, g))


def ullmann_search(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    """Candidate matrix refined to its fixpoint, then a search that tests the matrix again at each node."""
    work = _pruned(q, g)
    cand = C.refine_candidates(cut(C.static_candidates(q, g)), q, work, rounds=None, low_conn=0)
    return local_matches(q, work, cand, connected_order(q, q.vertices[0], lambda v: 0), refine=True)


def ullmann(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    return matches_of(ullmann_search(q, g))


def stars(q: QueryGraph) -> list[tuple[int, tuple[int, ...]]]:
    """Two-level trees that cover the query's edges: the vertex of the most uncovered edges is the next root."""
    left, out = set(q.edges), []
    while left:
        root = max(q.vertices, key=lambda v: (sum(v in e for e in left), -v))
        mine = sorted(e for e in left if root in e)
        out.append((root, tuple(a + b - root for a, b in mine)))
        left -= set(mine)
    return out


def star_tables(q: QueryGraph, g: LabeledGraph) -> list[tuple[int, DataFrame]]:
    """For each star its matches, where vertices of earlier stars are restricted to what those found."""
    work = _pruned(q, g)
    ce = cut(J.candidate_edges(q, work, cut(C.static_candidates(q, g))))
    bound: dict[int, DataFrame] = {}
    out = []
    for root, leaves in stars(q):
        table = None
        done: list[int] = [root]
        for leaf in leaves:
            e = next(i for i, x in enumerate(q.edges) if set(x) == {root, leaf} and (not q.directed or x in ((root, leaf), (leaf, root))))
            a, b = q.edges[e]
            side = ce.where(F.col("qe") == e).select(F.col("src").alias(f"u{a}"), F.col("dst").alias(f"u{b}"))
            for v in (root, leaf):
                if v in bound:
                    side = side.join(bound[v], f"u{v}", "left_semi")
            table = side if table is None else table.join(side, f"u{root}")
            for v in done:
                if q.labels[v] == q.labels[leaf]:
                    table = table.where(F.col(f"u{v}") != F.col(f"u{leaf}"))
            done.append(leaf)
        table = cut(table)
        for v in done:
            bound[v] = table.select(f"u{v}").distinct()
        out.append((root, table))
    return out


def star_join(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    """Stars are matched with the bindings of earlier ones and joined on the vertices they share."""
    if not q.edges:
        return C.static_candidates(q, g).select(F.col("v").alias(f"u{q.vertices[0]}"))
    tables = [t for _, t in star_tables(q, g)]
    out = tables.pop(0)
    while tables:
        table = next(t for t in tables if set(t.columns) & set(out.columns))
        tables.remove(table)
        out = out.join(table, sorted(set(table.columns) & set(out.columns)))
    for i, a in enumerate(q.vertices):
        for b in q.vertices[i + 1 :]:
            if q.labels[a] == q.labels[b]:
                out = out.where(F.col(f"u{a}") != F.col(f"u{b}"))
    return out.select(*(f"u{v}" for v in q.vertices))


def signature_candidates(q: QueryGraph, g: LabeledGraph, radius: int = 2) -> DataFrame:
    """Static candidates with at least as many vertices of each label within each distance up to `radius` as the query vertex has."""
    both = g.edges if not g.directed else g.edges.union(g.edges.select("dst", "src")).distinct()
    labels = sorted(set(q.labels.values()))
    reach = both.select(F.col("src").alias("v"), F.col("dst").alias("x"))
    cand, within = C.static_candidates(q, g), reach
    for r in range(1, radius + 1):
        if r > 1:
            step = within.join(both.select(F.col("src").alias("x"), F.col("dst").alias("y")), "x").select("v", F.col("y").alias("x")).where("v <> x")
            within = cut(within.union(step).distinct())
        counts = within.join(g.vertices.where(F.col("label").isin(labels)).withColumnRenamed("id", "x"), "x").groupBy("v").pivot("label", labels).count()
        counts = counts.select("v", *(F.coalesce(F.col(f"`{x}`"), F.lit(0)).alias(f"n{i}") for i, x in enumerate(labels)))
        tests = {}
        for u in q.vertices:
            near, ring = {u}, {u}
            for _ in range(r):
                ring = {w for x in ring for w in q.neighbours(x)} - near
                near |= ring
            need = [sum(q.labels[w] == x for w in near - {u}) for x in labels]
            tests[u] = reduce(lambda t, k: t & (F.coalesce(F.col(f"n{k[0]}"), F.lit(0)) >= k[1]), enumerate(need), C.has(q, [u]))
        cand = cut(cand.join(counts, "v", "left").select("v", *C.combined(q, tests)).where(C.some(q)))
    return cand


def path_signature(q: QueryGraph, g: LabeledGraph, radius: int = 2) -> DataFrame:
    """Signature filter, then candidate edges joined path by path."""
    cand = signature_candidates(q, g, radius)
    if not q.edges:
        return cand.select(F.col("v").alias(f"u{q.vertices[0]}"))
    order = connected_order(q, q.vertices[0], lambda v: -len(q.neighbours(v)))
    return J.join_candidate_edges(q, cut(J.candidate_edges(q, _pruned(q, g), cand)), steps_along(q, order))


def shared_neighbourhood(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    """Candidate edges whose ends have at least as many neighbours in common as the query edge's ends have."""
    work = _pruned(q, g)
    both = work.edges if not g.directed else work.edges.union(work.edges.select("dst", "src")).distinct()
    ce = J.candidate_edges(q, work, cut(C.static_candidates(q, g)))
    pairs = ce.select("src", "dst").distinct()
    common = pairs.join(both.select("src", F.col("dst").alias("x")), "src").join(both.select(F.col("src").alias("dst"), F.col("dst").alias("x")), ["dst", "x"]).groupBy("src", "dst").agg(F.count("*").alias("n"))
    need = [len(set(q.neighbours(a)) & set(q.neighbours(b))) for a, b in q.edges]
    least = F.element_at(F.array(*map(F.lit, need)), F.col("qe") + 1)
    ce = cut(ce.join(common, ["src", "dst"], "left").where(F.coalesce("n", F.lit(0)) >= least).select("qe", "src", "dst"))
    counts = J.edge_counts(q, ce)
    return J.join_candidate_edges(q, ce, plan_join_order(q, counts)) if all(counts.values()) else g.spark.createDataFrame([], schema_of(q))


BASELINES = {
    "self_join": self_join, "vf2": vf2, "quicksi": quicksi, "graphql": graphql, "region_explore": region_explore, "star_join": star_join,
    "ullmann": ullmann, "path_signature": path_signature, "shared_neighbourhood": shared_neighbourhood, "filter_verify": filter_verify,
}
SEARCHES = {"vf2": vf2_search, "quicksi": quicksi_search, "region_explore": region_search, "ullmann": ullmann_search}


def recursive_calls(method: str, q: QueryGraph, g: LabeledGraph) -> int:
    return calls_of(SEARCHES[method](q, g))

"""Candidate data vertices of every query vertex, as bit masks, and their refinement.

One row for each data vertex that is a candidate of something: `v` and the words `m0`, `m1`, ... of 62 bits, where bit k of the
query's k-th vertex is set if v is its candidate. A vertex without a row is a candidate of nothing. The neighbourhood of all
candidates of all query vertices is then a single bit_or over the edges, whatever the number of query vertices.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgejoin.functions.session import cut
from edgejoin.plans.planning import TreePlan
from edgejoin.plans.query import QueryGraph
from edgejoin.sources.graph import LabeledGraph, degrees

WORD = 62


def words(q: QueryGraph) -> list[str]:
    return [f"m{w}" for w in range(-(-len(q.labels) // WORD))]


def mask_of(q: QueryGraph, vertices: Iterable[int]) -> list[int]:
    """The words with the bits of some query vertices."""
    out = [0] * len(words(q))
    for v in vertices:
        out[q.bit(v) // WORD] |= 1 << q.bit(v) % WORD
    return out


def lit(x: int) -> Column:
    return F.lit(x).cast("bigint")


def has(q: QueryGraph, vertices: Iterable[int], prefix: str = "m") -> Column:
    """Whether the mask words `prefix`0, ... have all the bits of the query vertices."""
    test = F.lit(True)
    for w, need in enumerate(mask_of(q, vertices)):
        if need:
            test = test & (F.col(f"{prefix}{w}").bitwiseAND(lit(need)) == lit(need))
    return test


def combined(q: QueryGraph, tests: dict[int, Column]) -> list[Column]:
    """Mask words with the bit of each query vertex whose test holds."""
    out = []
    for w, name in enumerate(words(q)):
        total = lit(0)
        for v, test in tests.items():
            if q.bit(v) // WORD == w:
                total = total.bitwiseOR(F.when(test, lit(1 << q.bit(v) % WORD)).otherwise(lit(0)))
        out.append(total.alias(name))
    return out


def some(q: QueryGraph) -> Column:
    test = F.lit(False)
    for name in words(q):
        test = test | (F.col(name) != 0)
    return test


def static_candidates(q: QueryGraph, g: LabeledGraph, use_in_degree: bool = False) -> DataFrame:
    """Equal label, and no smaller a degree than the query vertex has; for a directed graph, optionally in-degrees as well."""
    least = min(q.degree(v) for v in q.vertices)
    wanted = F.col("label").isin(sorted(set(q.labels.values())))
    v = g.sized_vertices().where(wanted) if least or len(q.labels) > 1 else g.vertices.where(wanted).withColumn("degree", lit(0))
    inward = g.directed and use_in_degree
    if inward:
        v = v.join(degrees(g, "in").withColumnRenamed("degree", "in_degree"), "id")
    tests = {}
    for u, label in q.labels.items():
        test = (F.col("label") == label) & (F.col("degree") >= q.degree(u))
        tests[u] = test & (F.col("in_degree") >= len(q.into(u))) if inward else test
    return v.select(F.col("id").alias("v"), *combined(q, tests)).where(some(q))


def long_form(q: QueryGraph, cand: DataFrame) -> DataFrame:
    """q, v: a row for each candidate."""
    each = [F.when(has(q, [u]), F.lit(u)) for u in q.vertices]
    return cand.select(F.explode(F.array_compact(F.array(*each))).alias("q"), "v")


def neighbourhood(q: QueryGraph, g: LabeledGraph, masks: DataFrame) -> DataFrame:
    """v with the union `o` of the masks of the ends of edges that start at v and, in a directed graph, `i` of the starts of those that end there."""
    names = words(q)
    ahead = g.edges.join(masks.withColumnRenamed("v", "dst"), "dst").select(F.col("src").alias("v"), *(F.col(n).alias(f"o{w}") for w, n in enumerate(names)), *(lit(0).alias(f"i{w}") for w in range(len(names))))
    if g.directed:
        back = g.edges.join(masks.withColumnRenamed("v", "src"), "src").select(F.col("dst").alias("v"), *(lit(0).alias(f"o{w}") for w in range(len(names))), *(F.col(n).alias(f"i{w}") for w, n in enumerate(names)))
        ahead = ahead.union(back)
    return ahead.groupBy("v").agg(*(F.bit_or(f"{p}{w}").alias(f"{p}{w}") for p in "oi" for w in range(len(names))))


def _needs(q: QueryGraph, u: int, among: Iterable[int] | None = None, edges: tuple[tuple[int, int], ...] | None = None) -> Column:
    """Whether a vertex has a neighbour that is a candidate, for every query neighbour of u (among some, along some edges)."""
    out, into = set(q.out(u)), set(q.into(u))
    if among is not None:
        out, into = out & set(among), into & set(among)
    if edges is not None:
        pairs = set(edges)
        out = {w for w in out if (u, w) in pairs or (not q.directed and (w, u) in pairs)}
        into = {w for w in into if (w, u) in pairs}
    return has(q, out, "o") & has(q, into, "i")


def explore(u: int, q: QueryGraph, g: LabeledGraph, cand: DataFrame, static: DataFrame, tree: TreePlan, ready: set[int], init_adj: str = "tree") -> DataFrame:
    """One visit: candidates of u that lack a candidate neighbour for a tree neighbour go, then u's children get the
    statically fit neighbours of what is left. A vertex not in `ready` is judged by the static test."""
    names = words(q)
    bit_u = mask_of(q, [u])
    known = mask_of(q, ready)
    both = static.select("v", *(F.col(n).alias(f"s{w}") for w, n in enumerate(names))).join(cand.select("v", *(F.col(n).alias(f"c{w}") for w, n in enumerate(names))), "v", "left")
    mixed = [F.coalesce(F.col(f"c{w}"), lit(0)).bitwiseAND(lit(known[w])).bitwiseOR(F.col(f"s{w}").bitwiseAND(lit(~known[w]))).alias(n) for w, n in enumerate(names)]
    masks = cut(both.select("v", *mixed))
    near = neighbourhood(q, g, masks)
    asked = q.neighbours(u) if init_adj == "query" else tree.neighbours(u)
    joined = masks.join(near, "v", "left").fillna(0)
    lives = has(q, [u]) & _needs(q, u, asked)
    left = joined.select("v", *(F.when(lives, F.col(n)).otherwise(F.col(n).bitwiseAND(lit(~bit_u[w]))).alias(n) for w, n in enumerate(names)))
    children = [c for c in tree.children.get(u, ()) if c not in ready]
    keep = mask_of(q, ready | {u})
    if not children:
        return left.select("v", *(F.col(n).bitwiseAND(lit(keep[w])).alias(n) for w, n in enumerate(names))).where(some(q))
    survivors = left.where(has(q, [u])).select("v", *(lit(b).alias(n) for b, n in zip(bit_u, names)))
    touched = neighbourhood(q, g, survivors)
    filled = left.join(touched, "v", "left").fillna(0)
    tests = {}
    for c in q.vertices:
        if c in children:
            # u -> c in the query: c's image has u's among the starts of its in-edges.
            reach = has(q, [u], "i") if q.directed and c in q.out(u) else F.lit(True)
            reach = reach & (has(q, [u], "o") if not q.directed or u in q.out(c) else F.lit(True))
            tests[c] = has(q, [c]) & reach
        elif c in ready or c == u:
            tests[c] = has(q, [c])
    return filled.select("v", *combined(q, tests)).where(some(q))


def initialize_candidates(q: QueryGraph, g: LabeledGraph, tree: TreePlan, init_adj: str = "tree") -> DataFrame:
    """Candidates of every query vertex along the tree's order; each is filled once, by the static test or by its parent."""
    static = cut(static_candidates(q, g))
    if len(q.labels) == 1:
        return static
    cand, ready = static.limit(0), set()
    for u in tree.order:
        cand = cut(explore(u, q, g, cand, static, tree, ready, init_adj))
        ready |= {u, *tree.children[u]}
    return cand


def refine_round(cand: DataFrame, q: QueryGraph, g: LabeledGraph, simple: tuple[tuple[int, ...], tuple[tuple[int, int], ...]], sweep: str = "simultaneous") -> DataFrame:
    """One round over the vertices and edges of the simplified query; candidates of other vertices stay.

    simultaneous: all query vertices by one aggregation over the edges. sequential: one after the other, ascending, each
    seeing what the ones before it lost.
    """
    kept, edges = simple
    for group in [list(kept)] if sweep == "simultaneous" else [[u] for u in kept]:
        if not group:
            continue
        near = neighbourhood(q, g, cand)
        joined = cand.join(near, "v", "left").fillna(0)
        tests = {u: has(q, [u]) & (_needs(q, u, kept, edges) if u in group else F.lit(True)) for u in q.vertices}
        cand = joined.select("v", *combined(q, tests)).where(some(q))
        if sweep != "simultaneous":
            cand = cut(cand)
    return cand


def candidate_total(q: QueryGraph, cand: DataFrame) -> int:
    bits = sum((F.bit_count(F.col(n)) for n in words(q)), F.lit(0))
    return int(cand.agg(F.sum(bits)).first()[0] or 0)


def refine_candidates(
    cand: DataFrame, q: QueryGraph, g: LabeledGraph, rounds: int | None = 3, low_conn: int = 1, sweep: str = "simultaneous",
    min_yield: float = 0.0, edges: tuple[tuple[int, int], ...] | None = None, cascade: bool = False, trace: list[int] | None = None,
) -> DataFrame:
    """Rounds of refinement: a fixed number, or to the fixpoint (None), or until a round loses less than the share `min_yield`.

    `edges` restricts the query edges that prune, such as the tree's. `trace` gets the total after each round.
    """
    kept, all_edges = q.without_low_connectivity(low_conn, cascade)
    simple = (kept, tuple(e for e in all_edges if edges is None or e in edges))
    count = rounds is None or min_yield > 0 or trace is not None
    before, done = candidate_total(q, cand) if count else 0, 0
    while (rounds is None or done < rounds) and simple[1]:
        cand = cut(refine_round(cand, q, g, simple, sweep))
        done += 1
        if count:
            now = candidate_total(q, cand)
            if trace is not None:
                trace.append(now)
            if now == before or (min_yield > 0 and before and (before - now) / before < min_yield):
                break
            before = now
    return cand


def candidate_counts(q: QueryGraph, cand: DataFrame) -> DataFrame:
    """q, n: candidates of each query vertex, 0 included."""
    sums = cand.agg(*(F.sum(F.when(has(q, [u]), 1).otherwise(0)).alias(str(u)) for u in q.vertices))
    return sums.select(F.explode(F.array(*(F.struct(F.lit(u).alias("q"), F.coalesce(F.col(f"`{u}`"), F.lit(0)).alias("n")) for u in q.vertices))).alias("x")).select("x.q", "x.n")

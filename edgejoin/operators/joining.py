"""Candidate edges and their combination to matches: the joining phase."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edgejoin.functions.session import cut
from edgejoin.operators.candidates import has, words
from edgejoin.plans.planning import JoinStep
from edgejoin.plans.query import QueryGraph
from edgejoin.sources.graph import LabeledGraph


def candidate_edges(q: QueryGraph, g: LabeledGraph, cand: DataFrame) -> DataFrame:
    """qe, src, dst: the data edges that can serve query edge number qe, of all query edges in one pass over the edges."""
    names = words(q)
    side = lambda p, c: cand.select(F.col("v").alias(c), *(F.col(n).alias(f"{p}{w}") for w, n in enumerate(names)))
    joined = g.edges.join(side("x", "src"), "src").join(side("y", "dst"), "dst")
    each = [F.when(has(q, [a], "x") & has(q, [b], "y"), F.lit(e)) for e, (a, b) in enumerate(q.edges)]
    return joined.select(F.explode(F.array_compact(F.array(*each))).alias("qe"), "src", "dst")


def edge_counts(q: QueryGraph, ce: DataFrame) -> dict[int, int]:
    """Candidate edges of each query edge: as many rows as the query has edges."""
    found = {r[0]: r[1] for r in ce.groupBy("qe").count().collect()}
    return {e: found.get(e, 0) for e in range(len(q.edges))}


def exclusive_sum(rows: DataFrame, group: str, order: str, value: str, name: str) -> DataFrame:
    """rows with the sum of `value` before them in the order of `order` within `group`, on two levels: ranges of the order are
    summed, and each range's sum of earlier ranges is added to the sums within, so no task orders a whole group."""
    parts = cut(rows.repartitionByRange(group, order).sortWithinPartitions(group, order).withColumn("__part", F.spark_partition_id()))
    sums = parts.groupBy(group, "__part").agg(F.sum(value).alias("__n"))
    before = sums.withColumn("__before", F.coalesce(F.sum("__n").over(Window.partitionBy(group).orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("__n")
    inside = Window.partitionBy(group, "__part").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    return parts.withColumn("__in", F.coalesce(F.sum(value).over(inside), F.lit(0))).join(before, [group, "__part"]).withColumn(name, (F.col("__before") + F.col("__in")).cast("bigint")).drop("__part", "__in", "__before")


def candidate_edge_table(ce: DataFrame) -> DataFrame:
    """qe, src, start, cnt: where the ends of src begin among those of query edge qe, and how many they are."""
    return exclusive_sum(ce.groupBy("qe", "src").agg(F.count("*").alias("cnt")), "qe", "src", "cnt", "start").select("qe", "src", "start", "cnt")


def static_edges(q: QueryGraph, g: LabeledGraph) -> dict[int, DataFrame]:
    """src, dst of the data edges whose ends have the labels and degrees for each query edge: tests at the scan, without a join."""
    edges = g.named_edges()
    return {e: edges.where(static_test(q, a, b)).select("src", "dst") for e, (a, b) in enumerate(q.edges)}


def static_test(q: QueryGraph, a: int, b: int) -> Column:
    ends = ((F.col(f"{end}_label") == q.labels[u]) & (F.col(f"{end}_degree") >= q.degree(u)) for end, u in (("src", a), ("dst", b)))
    return next(ends) & next(ends)


def edges_of(ce: DataFrame | dict[int, DataFrame], e: int) -> DataFrame:
    """src, dst of the candidate edges of query edge e, of one table for all or of a table each."""
    return ce[e] if isinstance(ce, dict) else ce.where(F.col("qe") == e)


def seed(q: QueryGraph, ce: DataFrame, step: JoinStep) -> DataFrame:
    a, b = q.edges[step.edge]
    return edges_of(ce, step.edge).select(F.col("src").alias(f"u{a}"), F.col("dst").alias(f"u{b}"))


def expand(q: QueryGraph, partials: DataFrame, ce: DataFrame, step: JoinStep, visited: list[int], semantics: str = "isomorphism") -> DataFrame:
    """Adds the new vertex of the step; only vertices of its own label can collide with it."""
    a, _ = q.edges[step.edge]
    known, new = ("src", "dst") if step.known == a else ("dst", "src")
    side = edges_of(ce, step.edge).select(F.col(known).alias(f"u{step.known}"), F.col(new).alias(f"u{step.new}"))
    out = partials.join(side, f"u{step.known}")
    if semantics != "homomorphism":
        for v in visited:
            if q.labels[v] == q.labels[step.new]:
                out = out.where(F.col(f"u{v}") != F.col(f"u{step.new}"))
    return out


def close_cycle(q: QueryGraph, partials: DataFrame, ce: DataFrame, step: JoinStep) -> DataFrame:
    """Keeps the partial matches whose two visited ends are joined by a candidate edge."""
    a, b = q.edges[step.edge]
    side = edges_of(ce, step.edge).select(F.col("src").alias(f"u{a}"), F.col("dst").alias(f"u{b}"))
    return partials.join(side, [f"u{a}", f"u{b}"], "left_semi")


def join_candidate_edges(q: QueryGraph, ce: DataFrame, steps: list[JoinStep], semantics: str = "isomorphism", seeds: DataFrame | None = None, upto: int | None = None) -> DataFrame:
    """u1 ... un of every match, in one plan; `upto` stops after so many steps."""
    visited: list[int] = []
    out = None
    for step in steps[:upto]:
        if step.kind == "seed":
            out = seed(q, ce, step) if seeds is None else seeds
            visited = list(q.edges[step.edge])
            a, b = visited
            if semantics != "homomorphism" and q.labels[a] == q.labels[b]:
                out = out.where(F.col(f"u{a}") != F.col(f"u{b}"))
        elif step.kind == "expand":
            out = expand(q, out, ce, step, visited, semantics)
            visited.append(step.new)
        else:
            out = close_cycle(q, out, ce, step)
    return out.select(*(f"u{v}" for v in q.vertices if v in visited))


def estimated_rows(partials: DataFrame, ce: DataFrame, q: QueryGraph, step: JoinStep) -> int:
    """Rows that an expand step will make, by counting both sides per key and not by joining them."""
    a, _ = q.edges[step.edge]
    known = "src" if step.known == a else "dst"
    left = partials.groupBy(F.col(f"u{step.known}").alias("k")).agg(F.count("*").alias("n"))
    right = ce.where(F.col("qe") == step.edge).groupBy(F.col(known).alias("k")).agg(F.count("*").alias("m"))
    return int(left.join(right, "k").agg(F.sum(F.col("n") * F.col("m"))).first()[0] or 0)

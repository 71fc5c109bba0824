"""Driver-side planning: vertex rank, spanning tree with visit order, and the order in which candidate edges are joined."""

from __future__ import annotations

import random
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgejoin.plans.query import QueryGraph


def label_frequencies(vertices: DataFrame, labels: list[str] | None = None) -> DataFrame:
    """label, freq; of the given labels alone if there are any."""
    some = vertices if labels is None else vertices.where(F.col("label").isin(labels))
    return some.groupBy("label").agg(F.count("*").alias("freq"))


def rank_query_vertices(q: QueryGraph, freq: dict[str, int]) -> dict[int, float]:
    """Degree over label frequency: high where few data vertices can be expected to serve. Infinite for an absent label."""
    return {v: q.degree(v) / freq[label] if freq.get(label) else float("inf") for v, label in q.labels.items()}


def rank_table(spark: SparkSession, q: QueryGraph, vertices: DataFrame) -> DataFrame:
    """q, label, degree, freq, f of each query vertex."""
    tiny = spark.createDataFrame([(v, label, q.degree(v)) for v, label in q.labels.items()], "q int, label string, degree int")
    freq = label_frequencies(vertices, sorted(set(q.labels.values())))
    out = F.broadcast(tiny).join(freq, "label", "left").withColumn("freq", F.coalesce("freq", F.lit(0)))
    return out.select("q", "label", "degree", "freq", F.when(F.col("freq") > 0, F.col("degree") / F.col("freq")).alias("f"))


@dataclass(frozen=True)
class TreePlan:
    """`order`: the vertices that are expanded; `children`: whom each adopts; `parent` of every vertex but the first."""

    order: tuple[int, ...]
    children: dict[int, tuple[int, ...]]
    parent: dict[int, int]

    def neighbours(self, v: int) -> list[int]:
        return sorted([*self.children.get(v, ()), *([self.parent[v]] if v in self.parent else [])])

    def rows(self) -> list[tuple[int, int, int]]:
        return [(i + 1, v, c) for i, v in enumerate(self.order) for c in self.children[v]]

    def table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows(), "ord int, q int, child int")


def plan_spanning_tree(q: QueryGraph, f: dict[int, float], heuristic: str = "rank", seed: int = 0) -> TreePlan:
    """Grow a tree by adopting all new neighbours of one vertex at a time.

    rank: the edge of the greatest sum of ranks comes first, and its better end adopts; then always the best edge that
    leaves the tree, whose inner end adopts. bfs: the same from the best vertex, first in, first out. first: from vertex 1.
    random: any edge that leaves the tree. Ties go to the lesser pair.
    """
    if len(q.labels) == 1:
        only = q.vertices[0]
        return TreePlan((only,), {only: ()}, {})
    inside: set[int] = set()
    order: list[int] = []
    children: dict[int, tuple[int, ...]] = {}
    parent: dict[int, int] = {}

    def adopt(v: int) -> None:
        inside.add(v)
        order.append(v)
        children[v] = tuple(x for x in q.neighbours(v) if x not in inside)
        for c in children[v]:
            parent[c] = v
            inside.add(c)

    rng = random.Random(seed)
    canonical = sorted({(min(e), max(e)) for e in q.edges})
    if heuristic == "rank":
        a, b = min(canonical, key=lambda e: (-(f[e[0]] + f[e[1]]), e))
        adopt(a if f[a] >= f[b] else b)
    else:
        adopt(min(q.vertices, key=lambda v: (-f[v], v)) if heuristic == "bfs" else rng.choice(q.vertices) if heuristic == "random" else q.vertices[0])
    while len(inside) < len(q.labels):
        leaving = [e for e in canonical if (e[0] in inside) != (e[1] in inside)]
        if heuristic == "rank":
            e = min(leaving, key=lambda e: (-(f[e[0]] + f[e[1]]), e))
            adopt(e[0] if e[0] in inside else e[1])
        elif heuristic == "random":
            e = rng.choice(leaving)
            adopt(e[0] if e[0] in inside else e[1])
        else:
            ends = {x for e in leaving for x in e if x in inside}
            queue = [*order, *(c for v in order for c in children[v])]
            adopt(next(v for v in queue if v in ends))
    return TreePlan(tuple(order), children, parent)


@dataclass(frozen=True)
class JoinStep:
    """Query edge `edge` (an index), of `kind` seed, expand or close; an expand step goes from `known` to `new`."""

    step: int
    edge: int
    kind: str
    known: int
    new: int


def plan_join_order(q: QueryGraph, counts: dict[int, int], rule: str = "cyclefirst", f: dict[int, float] | None = None) -> list[JoinStep]:
    """Which query edge is joined when.

    cyclefirst: the edge of the fewest candidate edges first, then edges between visited vertices before edges with one
    visited end, the fewest candidates first in each class. mincard: no preference for closing. rank: highest sum of
    ranks first. input: in the query's order. Every edge after the first has a visited end. Ties go to the lesser edge.
    """
    left, visited, steps = list(range(len(q.edges))), set(), []
    cost = {
        "cyclefirst": lambda e: (counts.get(e, 0), q.edges[e]),
        "mincard": lambda e: (counts.get(e, 0), q.edges[e]),
        "input": lambda e: (0, q.edges[e]),
        "rank": lambda e: (-sum((f or {}).get(v, 0) for v in q.edges[e]), q.edges[e]),
    }[rule]
    while left:
        ends = {e: sum(v in visited for v in q.edges[e]) for e in left}
        open_ = [e for e in left if ends[e] or not visited]
        closing = [e for e in open_ if ends[e] == 2]
        e = min(closing if rule in ("cyclefirst", "rank") and closing else open_, key=cost)
        a, b = q.edges[e]
        if not visited:
            steps.append(JoinStep(1, e, "seed", a, b))
        elif ends[e] == 2:
            steps.append(JoinStep(len(steps) + 1, e, "close", a, b))
        else:
            steps.append(JoinStep(len(steps) + 1, e, "expand", *((a, b) if a in visited else (b, a))))
        visited |= {a, b}
        left.remove(e)
    return steps


def expected_partials(q: QueryGraph, steps: list[JoinStep], edges: dict[int, int], vertices: dict[int, int]) -> float:
    """Partial matches of all steps together, as if candidate edges were spread evenly and independently over candidate vertices."""
    rows = total = 0.0
    for s in steps:
        a, b = q.edges[s.edge]
        if s.kind == "seed":
            rows = edges[s.edge]
        elif s.kind == "expand":
            rows *= edges[s.edge] / max(1, vertices[s.known])
        else:
            rows *= edges[s.edge] / max(1, vertices[a] * vertices[b])
        total += rows
    return total


def plan_least_expected(q: QueryGraph, edges: dict[int, int], vertices: dict[int, int]) -> list[JoinStep]:
    """From each edge as seed, always the edge that leaves the fewest expected partial matches; of these orders the one that
    makes the fewest in all. Ties go to the lesser edge."""

    def grown(first: int) -> list[JoinStep]:
        visited, steps = set(q.edges[first]), [JoinStep(1, first, "seed", *q.edges[first])]
        left = [e for e in range(len(q.edges)) if e != first]
        while left:
            options = []
            for e in left:
                a, b = q.edges[e]
                if a in visited or b in visited:
                    kind = "close" if a in visited and b in visited else "expand"
                    options.append(JoinStep(len(steps) + 1, e, kind, *((a, b) if a in visited else (b, a))))
            # What the steps before it make is the same for every option.
            best = min(options, key=lambda s: (expected_partials(q, [*steps, s], edges, vertices), q.edges[s.edge]))
            steps.append(best)
            visited |= set(q.edges[best.edge])
            left.remove(best.edge)
        return steps

    return min((grown(e) for e in range(len(q.edges))), key=lambda steps: (expected_partials(q, steps, edges, vertices), q.edges[steps[0].edge]))


def join_order_table(spark: SparkSession, q: QueryGraph, steps: list[JoinStep]) -> DataFrame:
    return spark.createDataFrame([(s.step, s.edge, q.edges[s.edge][0], q.edges[s.edge][1], s.kind) for s in steps], "step int, qe int, a int, b int, kind string")

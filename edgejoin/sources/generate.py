"""Synthetic graphs and queries."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgejoin.plans.query import QueryGraph
from edgejoin.sources.graph import LabeledGraph


def rmat(spark: SparkSession, n: int, edges_per_vertex: int, labels: int, seed: int = 42, directed: bool = False, quadrants: tuple[float, float, float] = (0.57, 0.19, 0.19), partitions: int | None = None) -> LabeledGraph:
    """Recursive-matrix graph of 2**ceil(log2 n) ids cut to n, with uniform labels.

    Every bit of both ends comes from a hash of the edge's number and the level, so a lost task makes the same edges again.
    Loops and repeated edges go, so there are somewhat fewer than n * edges_per_vertex.
    """
    levels = max(1, (n - 1).bit_length())
    rows = spark.range(0, n * edges_per_vertex, numPartitions=partitions)
    a, b, c = quadrants
    src = dst = F.lit(0).cast("bigint")
    for level in range(levels):
        u = F.pmod(F.xxhash64("id", F.lit(level), F.lit(seed)), F.lit(1 << 30)) / F.lit(float(1 << 30))
        src = src * 2 + F.when(u >= a + b, 1).otherwise(0)
        dst = dst * 2 + F.when(((u >= a) & (u < a + b)) | (u >= a + b + c), 1).otherwise(0)
    edges = rows.select(src.alias("src"), dst.alias("dst")).where(f"src <> dst and src < {n} and dst < {n}")
    if not directed:
        edges = edges.union(edges.select("dst", "src"))
    v = spark.range(n).select("id", F.pmod(F.xxhash64("id", F.lit(seed + 1)), F.lit(labels)).cast("string").alias("label"))
    return LabeledGraph(v, edges.distinct(), directed)


def random_queries(n: int, d: float = 2, labels: list[str] | int = 10, count: int = 100, seed: int = 42, directed: bool = False) -> list[QueryGraph]:
    """Connected queries of n vertices and n * d edges with random labels: a random tree and random further edges."""
    names = [str(i) for i in range(labels)] if isinstance(labels, int) else list(labels)
    edges = round(n * d)
    if not n - 1 <= edges <= n * (n - 1) // 2:
        raise ValueError(f"{edges} edges cannot join {n} vertices simply and connectedly")
    rng = random.Random(f"{seed} {n} {d}")
    out = []
    for k in range(count):
        chosen = {tuple(sorted((v, rng.randint(1, v - 1)))) for v in range(2, n + 1)}
        rest = [(a, b) for a in range(1, n + 1) for b in range(a + 1, n + 1) if (a, b) not in chosen]
        chosen |= set(rng.sample(rest, edges - len(chosen)))
        turned = tuple(e if not directed or rng.random() < 0.5 else (e[1], e[0]) for e in sorted(chosen))
        out.append(QueryGraph({v: rng.choice(names) for v in range(1, n + 1)}, turned, directed, f"random{n}_{k}"))
    return out


def extracted_queries(g: LabeledGraph, n: int, d: float = 2, count: int = 10, seed: int = 42, walks: int = 64) -> list[QueryGraph]:
    """Queries cut from the graph by random walks, so each has a match: up to n * d edges among n vertices that were met.

    The walks take bounded steps as joins; the driver sees their vertices and the edges among them alone.
    """
    rng = random.Random(seed)
    ends = g.edges.select(F.col("src").alias("at"), "dst")
    front = g.edges.select("src").distinct().orderBy(F.xxhash64("src", F.lit(seed))).limit(count).select(F.col("src").alias("walk"), F.col("src").alias("at"))
    seen = front
    for step in range(n + 2):
        best = F.min(F.struct(F.xxhash64("walk", "dst", F.lit(seed + step)).alias("h"), "dst"))
        front = front.join(ends, "at").groupBy("walk").agg(best.alias("b")).select("walk", F.col("b.dst").alias("at"))
        seen = seen.union(front)
        spread = front.join(ends, "at").select("walk", F.col("dst").alias("at")).orderBy(F.xxhash64("walk", "at", F.lit(seed))).limit(walks * count)
        seen = seen.union(spread)
    seen = seen.distinct()
    inside = seen.select("walk", F.col("at").alias("src")).join(g.edges, "src").join(seen.select("walk", F.col("at").alias("dst")), ["walk", "dst"])
    rows = inside.select("walk", "src", "dst").collect()
    names = {r[0]: r[1] for r in g.vertices.join(seen.select(F.col("at").alias("id")).distinct(), "id", "left_semi").collect()}
    out = []
    for walk in sorted({r[0] for r in rows}):
        pairs = sorted({(r[1], r[2]) if g.directed else tuple(sorted((r[1], r[2]))) for r in rows if r[0] == walk})
        met, taken = {walk}, []
        while len(met) < n:
            leaving = [e for e in pairs if (e[0] in met) != (e[1] in met)]
            if not leaving:
                break
            e = rng.choice(leaving)
            taken.append(e)
            met |= set(e)
        if len(met) < n:
            continue
        rest = [e for e in pairs if set(e) <= met and e not in taken]
        taken += rng.sample(rest, min(len(rest), max(0, round(n * d) - len(taken))))
        number = {v: i + 1 for i, v in enumerate(sorted(met))}
        out.append(QueryGraph({number[v]: names[v] for v in met}, tuple((number[a], number[b]) for a, b in taken), g.directed, f"extracted{n}_{len(out)}"))
    return out


def query_tables(spark: SparkSession, q: QueryGraph) -> tuple[DataFrame, DataFrame]:
    return spark.createDataFrame(list(q.labels.items()), "q int, label string"), spark.createDataFrame(list(q.edges), "a int, b int") if q.edges else spark.createDataFrame([], "a int, b int")

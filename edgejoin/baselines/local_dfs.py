"""Depth-first backtracking over a graph that each worker holds: the frame of the verification baselines.

Workers get the candidate sets and the adjacency among candidates, which must not exceed `MOST_EDGES` rows; a larger graph
needs the bulk methods. Seeds, the candidates of the first query vertex, are spread over tasks. Every call of the search
counts as one node.
"""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgejoin.operators.candidates import WORD, words
from edgejoin.plans.query import QueryGraph
from edgejoin.sources.graph import LabeledGraph

MOST_EDGES = 5_000_000


def connected_order(q: QueryGraph, first: int, key: Callable[[int], object]) -> list[int]:
    """Query vertices from `first` on, each joined to an earlier one, the least key first."""
    order = [first]
    while len(order) < len(q.labels):
        open_ = [v for v in q.vertices if v not in order and set(q.neighbours(v)) & set(order)]
        order.append(min(open_, key=lambda v: (key(v), v)))
    return order


def local_matches(q: QueryGraph, g: LabeledGraph, cand: DataFrame, order: list[int], look_ahead: bool = False, refine: bool = False) -> DataFrame:
    """u1 ... un of every match, and `calls`: the search nodes below the match's seed, on one row a seed, 0 on others.

    Seeds without a match have a row of nulls with their calls, so that calls sum to the whole search.
    look_ahead: refuse an image with fewer unmapped neighbours than the query vertex has. refine: before each assignment,
    refuse it if some later query neighbour would have no candidate among its neighbours.
    """
    edges = g.edges.join(cand.select(F.col("v").alias("src")), "src", "left_semi").join(cand.select(F.col("v").alias("dst")), "dst", "left_semi")
    if edges.limit(MOST_EDGES + 1).count() > MOST_EDGES:
        raise ValueError(f"more than {MOST_EDGES} edges among candidates: use a bulk method")
    rows = edges.toPandas()
    masks = cand.toPandas()
    sent = g.spark.sparkContext.broadcast((rows["src"].to_numpy(), rows["dst"].to_numpy(), masks["v"].to_numpy(), masks[words(q)].to_numpy()))
    columns = [f"u{v}" for v in q.vertices]
    seeds = cand.where(F.col(f"m{q.bit(order[0]) // WORD}").bitwiseAND(F.lit(1 << q.bit(order[0]) % WORD)) != 0).select("v")

    def run(batches):
        src, dst, ids, bits = sent.value
        ahead: dict[int, set[int]] = {}
        back: dict[int, set[int]] = {}
        for a, b in zip(src.tolist(), dst.tolist()):
            ahead.setdefault(a, set()).add(b)
            back.setdefault(b, set()).add(a)
        fit = {v: set(ids[(bits[:, q.bit(v) // WORD] >> (q.bit(v) % WORD)) & 1 == 1].tolist()) for v in q.vertices}
        place = {v: i for i, v in enumerate(order)}
        # For each vertex, what ties it to earlier ones, and which neighbours come later.
        ties = [[(u, True) for u in q.out(v) if place[u] < i] + [(u, False) for u in q.into(v) if place[u] < i] for i, v in enumerate(order)]
        later = [[(u, True) for u in q.out(v) if place[u] > i] + [(u, False) for u in q.into(v) if place[u] > i] for i, v in enumerate(order)]
        none: set[int] = set()
        for batch in batches:
            out: list[list] = []
            for seed in batch.column(0).to_pylist():
                calls, found, image, used = 0, [], {}, set()
                stack = [iter([seed])]
                while stack:
                    i = len(stack) - 1
                    v = order[i]
                    if v in image:
                        used.discard(image.pop(v))
                    x = next(stack[-1], None)
                    if x is None:
                        stack.pop()
                        continue
                    calls += 1
                    if look_ahead and len(ahead.get(x, none) - used) < sum(forward for _, forward in later[i]):
                        continue
                    if refine and any(not ((ahead if forward else back).get(x, none) & fit[u]) for u, forward in later[i]):
                        continue
                    image[v] = x
                    used.add(x)
                    if i + 1 == len(order):
                        found.append([image[u] for u in q.vertices])
                        continue
                    w = order[i + 1]
                    pool = None
                    for u, forward in ties[i + 1]:
                        near = (back if forward else ahead).get(image[u], none)
                        pool = near if pool is None else pool & near
                    stack.append(iter(sorted((pool & fit[w]) - used)))
                out += [[*m, calls if k == 0 else 0] for k, m in enumerate(found)] or [[*[None] * len(columns), calls]]
            data = list(zip(*out)) if out else [[] for _ in range(len(columns) + 1)]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in data], names=[*columns, "calls"])

    return seeds.repartition(seeds.sparkSession.sparkContext.defaultParallelism).mapInArrow(run, ", ".join(f"{c} bigint" for c in [*columns, "calls"]))


def matches_of(found: DataFrame) -> DataFrame:
    first = found.columns[0]
    return found.where(F.col(first).isNotNull()).drop("calls")


def calls_of(found: DataFrame) -> int:
    return int(found.agg(F.sum("calls")).first()[0] or 0)


def half_perfect(rows: list[set[int]]) -> bool:
    """Whether every row can be given a column of its own: augmenting paths."""
    owner: dict[int, int] = {}

    def place(r: int, seen: set[int]) -> bool:
        for c in rows[r]:
            if c not in seen:
                seen.add(c)
                if c not in owner or place(owner[c], seen):
                    owner[c] = r
                    return True
        return False

    return all(place(r, set()) for r in range(len(rows)))



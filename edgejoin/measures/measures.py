"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgejoin.operators import candidates as C
from edgejoin.operators.match import MatchPlan, partial_trace as partials_of
from edgejoin.plans.query import QueryGraph
from edgejoin.sources.graph import LabeledGraph, degrees, label_pairs
from edgejoin.plans.planning import label_frequencies


def candidate_trace(q: QueryGraph, stages: list[tuple[str, int, DataFrame]]) -> DataFrame:
    """stage, round, q, n: candidates of each query vertex at each stage."""
    out = None
    for stage, round_, cand in stages:
        rows = C.candidate_counts(q, cand).select(F.lit(stage).alias("stage"), F.lit(round_).alias("round"), "q", "n")
        out = rows if out is None else out.union(rows)
    return out


def candidate_edge_counts(ce: DataFrame) -> DataFrame:
    return ce.groupBy("qe").agg(F.count("*").alias("n"))


def partial_trace(plan: MatchPlan) -> DataFrame:
    """step, qe, kind, partials of each join step; the greatest is the peak."""
    return plan.graph.spark.createDataFrame(partials_of(plan), "step int, qe int, kind string, partials bigint")


def lane_balance(g: LabeledGraph, lanes: int) -> DataFrame:
    """grp, greatest over mean degree in each group of `lanes` vertices in the order of ids: idle time in a group is what it exceeds 1 by."""
    from edgejoin.operators.joining import exclusive_sum

    rows = exclusive_sum(degrees(g).withColumn("one", F.lit(1)).withColumn("all", F.lit(1)), "all", "id", "one", "pos")
    return rows.groupBy(F.floor(F.col("pos") / lanes).alias("grp")).agg((F.max("degree") / F.greatest(F.avg("degree"), F.lit(1e-9))).alias("imbalance"))


def space_model(q: QueryGraph, g: LabeledGraph) -> DataFrame:
    """vertices, flag_bits (query times data vertices), collected (one slot a data vertex), mask_bytes of the packed form."""
    words = len(C.words(q))
    return g.vertices.agg(F.count("*").alias("vertices")).select("vertices", (F.col("vertices") * len(q.labels)).alias("flag_bits"), F.col("vertices").alias("collected"), (F.col("vertices") * 8 * (words + 1)).alias("mask_bytes"))


def filter_cost_model(q: QueryGraph, g: LabeledGraph, rounds: int, lanes: int) -> DataFrame:
    """operations = n k (V log2 V + V d) / lanes."""
    v = g.vertices.agg(F.count("*").cast("double").alias("v"))
    d = g.edges.agg(F.count("*").cast("double").alias("e"))
    return v.crossJoin(F.broadcast(d)).select((F.lit(len(q.labels) * rounds) * (F.col("v") * F.log2("v") + F.col("e")) / F.lit(lanes)).alias("operations"))


def join_cost_model(ce: DataFrame, g: LabeledGraph, lanes: int) -> DataFrame:
    """log_operations: natural logarithm of the product of candidate-edge counts times log2 V over lanes."""
    product = ce.groupBy("qe").agg(F.count("*").alias("n")).agg(F.sum(F.log("n")).alias("s"))
    v = g.vertices.agg(F.count("*").cast("double").alias("v"))
    return product.crossJoin(F.broadcast(v)).select((F.col("s") + F.log(F.log2("v")) - F.log(F.lit(float(lanes)))).alias("log_operations"))


def filter_precision(q: QueryGraph, cand: DataFrame, matches: DataFrame) -> DataFrame:
    """candidates, used, precision, and recall, the share of matched pairs that are candidates: 1 if the filter is sound."""
    each = C.long_form(q, cand)
    used = None
    for v in q.vertices:
        part = matches.select(F.lit(v).alias("q"), F.col(f"u{v}").alias("v")).distinct()
        used = part if used is None else used.union(part)
    both = each.withColumn("c", F.lit(1)).join(used.withColumn("m", F.lit(1)), ["q", "v"], "full")
    return both.agg(F.count("c").alias("candidates"), F.count("m").alias("used"), (F.sum(F.col("c") * F.col("m")) / F.count("c")).alias("precision"), (F.sum(F.col("c") * F.col("m")) / F.count("m")).alias("recall"))


def max_label_size(g: LabeledGraph) -> DataFrame:
    return label_frequencies(g.vertices).agg(F.max("freq").alias("vertices"))


def graph_stats(g: LabeledGraph) -> DataFrame:
    """vertices, edges, labels and mean adjacency size."""
    v = g.vertices.agg(F.count("*").alias("vertices"), F.count_distinct("label").alias("labels"))
    e = g.edges.agg(F.count("*").alias("edges"))
    return v.crossJoin(F.broadcast(e)).select("vertices", "labels", "edges", (F.col("edges") / F.col("vertices")).alias("mean_adjacency"))


def seconds_of(df: DataFrame) -> float:
    """Wall time of all rows of a plan, written nowhere."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def mean_elapsed(queries: list[QueryGraph], run: Callable[[QueryGraph], DataFrame]) -> float:
    """Mean seconds of queries whose matches are all listed."""
    return sum(_timed(run, q) for q in queries) / len(queries)


def _timed(run: Callable[[QueryGraph], DataFrame], q: QueryGraph) -> float:
    began = time.perf_counter()
    run(q).write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def growth(points: DataFrame, x: str = "x", y: str = "y") -> DataFrame:
    """slope and r2 of a straight line through measured points: how linear the growth is."""
    return points.agg(F.regr_slope(y, x).alias("slope"), F.regr_r2(y, x).alias("r2"))


def label_pair_counts(g: LabeledGraph) -> DataFrame:
    return label_pairs(g)

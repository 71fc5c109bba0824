"""The experiment workloads, re-expressed on the given tables.

Each returns a small DataFrame of measurements. Seconds are this machine's; counts are exact and say the same anywhere.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgejoin.baselines.local_dfs import calls_of
from edgejoin.baselines.methods import BASELINES, SEARCHES, star_tables
from edgejoin.measures import measures as M
from edgejoin.operators import candidates as C
from edgejoin.operators.forms import compact, flags, occupancy
from edgejoin.operators.match import match, plan_match
from edgejoin.plans.query import CATALOGUE, FIGURE_EDGES, FIGURE_LABELS, FIGURE_QUERY, QueryGraph
from edgejoin.sources import views
from edgejoin.sources.generate import extracted_queries, random_queries, rmat
from edgejoin.sources.graph import LabeledGraph
from edgejoin.sources.label_index import LabelIndex, build_label_index, match_indexed

METHODS: dict[str, Callable[[QueryGraph, LabeledGraph], DataFrame]] = {"filter_join": match} | {k: BASELINES[k] for k in ("vf2", "quicksi", "graphql", "region_explore", "self_join")}


def _timed(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def compare(g: LabeledGraph, queries: list[QueryGraph], methods: list[str], setting: str) -> list[tuple]:
    """setting, method, mean seconds and matches over the queries, all matches listed."""
    out = []
    for method in methods:
        total = sum(METHODS[method](q, g).count() for q in queries)
        out.append((setting, method, M.mean_elapsed(queries, lambda q, m=method: METHODS[m](q, g)), total))
    return out


SCHEMA = "setting string, method string, seconds double, matches bigint"


def vary_data_size(spark: SparkSession, sf_dirs: list[str], methods: list[str] | None = None, count: int = 5) -> DataFrame:
    """Queries of 6 vertices and 12 edges over growing graphs of 10 labels."""
    rows = []
    for sf_dir in sf_dirs:
        g = views.coline(spark, sf_dir).kept()
        rows += compare(g, [CATALOGUE["oct6x12"], *random_queries(6, 2, 10, count)], methods or list(METHODS), sf_dir)
    return _timed(spark, rows, SCHEMA)


def vary_rmat_size(spark: SparkSession, sizes: list[int], methods: list[str] | None = None, count: int = 5) -> DataFrame:
    rows = []
    for n in sizes:
        g = rmat(spark, n, 8, 10).kept()
        rows += compare(g, random_queries(6, 2, 10, count), methods or ["filter_join", "region_explore"], str(n))
    return _timed(spark, rows, SCHEMA)


def vary_query_size(g: LabeledGraph, sizes: range = range(6, 15), methods: tuple[str, ...] = ("filter_join", "region_explore"), count: int = 5, labels: int = 10) -> DataFrame:
    """Queries of growing size, some random and some cut from the graph so that they have a match."""
    rows = []
    for n in sizes:
        rows += compare(g, random_queries(n, 2, labels, count) + extracted_queries(g, n, 1.5, 2), list(methods), str(n))
    return _timed(g.spark, rows, SCHEMA)


def social_network(spark: SparkSession, sf_dir: str, **options) -> DataFrame:
    return vary_query_size(views.peer(spark, sf_dir).kept(), options.pop("sizes", range(6, 14)), labels=20, **options)


def contact_network(spark: SparkSession, sf_dir: str, micros: int = 20_000_000, **options) -> DataFrame:
    return vary_query_size(views.contact(spark, sf_dir, micros).kept(), options.pop("sizes", range(6, 14)), **options)


def vary_data_degree(spark: SparkSession, sf_dir: str, n: int = 10, methods: tuple[str, ...] = ("filter_join", "region_explore"), count: int = 5) -> DataFrame:
    """Queries of 10 vertices over graphs of the same vertices and growing degree."""
    rows = []
    for same in (("l_quantity",), ("l_discount", "l_returnflag"), ("l_discount",), ("l_tax",), ("l_linenumber",)):
        rows += compare(views.coline(spark, sf_dir, same).kept(), random_queries(n, 2, 10, count), list(methods), "+".join(same))
    return _timed(spark, rows, SCHEMA)


def vary_query_degree(g: LabeledGraph, n: int = 8, degrees: tuple[float, ...] = (1, 1.5, 2, 2.5), count: int = 5) -> DataFrame:
    return _timed(g.spark, [r for d in degrees for r in compare(g, random_queries(n, d, 10, count), ["filter_join"], str(d))], SCHEMA)


def scalability(spark: SparkSession, sf_dirs: list[str], path: str, tier: str = "memory_disk", count: int = 3) -> DataFrame:
    """Directed graphs of 100 labels through the label index: fetching, and matching after it, apart."""
    rows = []
    for i, sf_dir in enumerate(sf_dirs):
        g = views.coline_directed(spark, sf_dir).kept()
        build_label_index(g, f"{path}/{i}")
        index = LabelIndex(spark, f"{path}/{i}", tier=tier, directed=True)
        for q in extracted_queries(g, 5, 1.2, count):
            fetch = M.seconds_of(index.fetch(q).edges)
            rows.append((sf_dir, tier, g.vertices.count(), fetch, M.seconds_of(match_indexed(q, index))))
    return spark.createDataFrame(rows, "setting string, tier string, vertices bigint, fetch_seconds double, total_seconds double")


def tier_comparison(spark: SparkSession, sf_dir: str, path: str) -> DataFrame:
    """One graph from every storage tier."""
    out = None
    for tier in ("broadcast", "memory", "memory_disk", "disk"):
        rows = scalability(spark, [sf_dir], f"{path}/{tier}", tier, 2)
        out = rows if out is None else out.union(rows)
    return out


def time_breakdown(measured: DataFrame) -> DataFrame:
    """Share of matching and of fetching in the total, for each setting of scalability."""
    share = F.sum("fetch_seconds") / F.sum("total_seconds")
    return measured.groupBy("setting", "tier").agg(F.least(share, F.lit(1.0)).alias("fetch_share"), (1 - F.least(share, F.lit(1.0))).alias("match_share"))


def figure_graph(spark: SparkSession) -> LabeledGraph:
    return LabeledGraph.of(spark.createDataFrame(list(FIGURE_LABELS.items()), "id long, label string"), spark.createDataFrame(list(FIGURE_EDGES), "src long, dst long"))


def figure_trace(spark: SparkSession) -> DataFrame:
    """stage, round, total candidates of the worked example."""
    plan = plan_match(FIGURE_QUERY, figure_graph(spark), rounds=None, traced=True)
    return spark.createDataFrame(plan.trace, "stage string, round int, candidates bigint")


def ablations(g: LabeledGraph, q: QueryGraph) -> DataFrame:
    """setting, value: candidates by rounds, thresholds, edges and order; partial matches; star tables; lanes."""
    rows: list[tuple[str, float]] = []
    static = C.static_candidates(q, g)
    for k in (0, 1, 2, 3, None):
        trace: list[int] = []
        C.refine_candidates(static, q, g, k, trace=trace)
        rows.append((f"candidates after rounds={k}", float(trace[-1] if trace else C.candidate_total(q, static))))
    for low in (0, 1, 2):
        rows.append((f"candidates after 2 rounds, threshold {low}", float(C.candidate_total(q, C.refine_candidates(static, q, g, 2, low)))))
    for rule in ("cyclefirst", "mincard", "input", "rank"):
        plan = plan_match(q, g, order=rule)
        if plan is not None:
            rows.append((f"peak partial matches, {rule}", float(max(n for *_, n in M.partials_of(plan)))))
    rows.append(("rows of star tables", float(sum(t.count() for _, t in star_tables(q, g)))))
    for method, search in SEARCHES.items():
        rows.append((f"search nodes, {method}", float(calls_of(search(q, g)))))
    some = flags(g, q.labels[q.vertices[0]])
    rows.append(("mean occupancy, no compaction", float(occupancy(some, 32).agg(F.avg("occupancy")).first()[0] or 0)))
    rows.append(("mean occupancy, compaction", float(occupancy(compact(some).withColumn("flag", F.lit(True)), 32, "slot").agg(F.avg("occupancy")).first()[0] or 0)))
    return g.spark.createDataFrame(rows, "setting string, value double")

"""The whole method: filter, then join; and the forms, counts and variants around it."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from edgejoin.functions.session import cut
from edgejoin.operators import candidates as C
from edgejoin.operators import joining as J
from edgejoin.plans.planning import JoinStep, TreePlan, expected_partials, plan_join_order, plan_least_expected, plan_spanning_tree, rank_query_vertices
from edgejoin.plans.query import QueryGraph, low_connectivity_threshold
from edgejoin.sources.graph import LabeledGraph, TypedGraph, prune_by_label_pairs


@dataclass(frozen=True)
class MatchPlan:
    """What the filtering phase found and how the joining phase goes on."""

    query: QueryGraph
    graph: LabeledGraph
    rank: dict[int, float]
    tree: TreePlan
    candidates: DataFrame
    candidate_edges: DataFrame
    counts: dict[int, int]
    steps: list[JoinStep]
    trace: list[tuple[str, int, int]]
    sides: dict[int, DataFrame] | None = None

    @property
    def joined(self) -> DataFrame | dict[int, DataFrame]:
        """The candidate edges in the form that is best joined."""
        return self.sides or self.candidate_edges


def schema_of(q: QueryGraph) -> T.StructType:
    return T.StructType([T.StructField(f"u{v}", T.LongType()) for v in q.vertices])


def plan_match(
    q: QueryGraph, g: LabeledGraph, *, init: str = "auto", rounds: int | None | str = "auto", low_conn: int | str = 1, sweep: str = "simultaneous",
    order: str = "cyclefirst", tree: str = "rank", min_yield: float = 0.0, prune_labels: bool = True, init_adj: str = "tree", traced: bool = False,
) -> MatchPlan | None:
    """Runs the filtering phase; None if a label of the query is absent or a query edge has no candidate edge.

    With init and rounds left at auto, labels and degrees are tested first, and the rest of the filter, the tree and three
    rounds of refinement, runs only if more partial matches are expected of what passes than rows that the filter would go through.
    """
    if q.directed != g.directed:
        raise ValueError("query and graph must agree on direction")
    found = static_counts(q, g)
    freq = {label: n for label, (n, _) in found.items()}
    if any(label not in freq for label in q.labels.values()):
        return None
    rank = rank_query_vertices(q, freq)
    tree_plan = plan_spanning_tree(q, rank, tree)
    if init == "auto" and rounds == "auto" and q.edges and not traced and min_yield == 0:
        tests = [F.count(F.when(J.static_test(q, a, b), 1)).alias(str(e)) for e, (a, b) in enumerate(q.edges)]
        counts = dict(enumerate(g.named_edges().agg(*tests).first()))
        if not all(counts.values()):
            return None
        steps = plan_join_order(q, counts, order, rank)
        passes = len(tree_plan.order) + 3
        if expected_partials(q, steps, counts, {u: found[label][1][u] for u, label in q.labels.items()}) <= passes * sum(counts.values()):
            sides = J.static_edges(q, g)
            ce = reduce(DataFrame.union, (rows.select(F.lit(e).alias("qe"), "src", "dst") for e, rows in sides.items()))
            return MatchPlan(q, g, rank, tree_plan, C.static_candidates(q, g), ce, counts, steps, [], sides)
    init, rounds = ("tree" if init == "auto" else init), (3 if rounds == "auto" else rounds)
    small = prune_by_label_pairs(g, q) if prune_labels else g
    # Degrees are of the whole graph; the rest needs the pruned edges alone.
    static = cut(C.static_candidates(q, g))
    work = LabeledGraph(g.vertices, small.edges if g.named is not None else cut(small.edges), g.directed)
    trace = [("static", 0, C.candidate_total(q, static))] if traced else []
    if init == "static" or len(q.labels) == 1:
        cand = static
    else:
        cand, ready = static.limit(0), set()
        for u in tree_plan.order:
            cand = cut(C.explore(u, q, work, cand, static, tree_plan, ready, init_adj))
            ready |= {u, *tree_plan.children[u]}
        if traced:
            trace.append(("tree", 0, C.candidate_total(q, cand)))
    threshold = low_connectivity_threshold(len(q.labels)) if low_conn == "auto" else int(low_conn)
    totals: list[int] | None = [] if traced else None
    cand = C.refine_candidates(cand, q, work, rounds, threshold, sweep, min_yield, trace=totals)
    trace += [("round", i + 1, n) for i, n in enumerate(totals or [])]
    if not q.edges:
        return MatchPlan(q, work, rank, tree_plan, cand, cand.limit(0), {}, [], trace)
    ce = cut(J.candidate_edges(q, work, cand))
    counts = J.edge_counts(q, ce)
    if not all(counts.values()):
        return None
    return MatchPlan(q, work, rank, tree_plan, cand, ce, counts, plan_join_order(q, counts, order, rank), trace)


def static_counts(q: QueryGraph, g: LabeledGraph) -> dict[str, tuple[int, dict[int, int]]]:
    """For each label of the query that the graph has: its vertices, and how many of them have the degree of each query vertex."""
    rows = g.sized_vertices().where(F.col("label").isin(sorted(set(q.labels.values())))).groupBy("label")
    fit = [F.count(F.when((F.col("label") == label) & (F.col("degree") >= q.degree(u)), 1)).alias(f"u{u}") for u, label in q.labels.items()]
    return {r["label"]: (r["n"], {u: r[f"u{u}"] for u in q.vertices}) for r in rows.agg(F.count("*").alias("n"), *fit).collect()}


def match(q: QueryGraph, g: LabeledGraph, *, semantics: str = "isomorphism", limit: int | None = None, **options) -> DataFrame:
    """Every match as a row u1 ... un.

    semantics: isomorphism (injective), homomorphism (query vertices may share a data vertex), induced (no data edge
    between matched vertices but the query's). A homomorphism may put two query neighbours on one data vertex, which has
    its degree once, so the degree test is left out for it.
    """
    if semantics == "homomorphism":
        plan = plan_match(q, g, **{**options, "init": "static"}) if not _needs_loose(q) else _loose_plan(q, g, options)
    else:
        plan = plan_match(q, g, **options)
    if plan is None:
        return g.spark.createDataFrame([], schema_of(q))
    if not q.edges:
        out = plan.candidates.select(F.col("v").alias(f"u{q.vertices[0]}"))
    else:
        out = J.join_candidate_edges(q, plan.joined, plan.steps, semantics)
    if semantics == "induced":
        out = induced_only(q, g, out)
    return out if limit is None else out.limit(limit)


def match_typed(q: QueryGraph, g: TypedGraph) -> DataFrame:
    """Every match as a row u1 ... un, joined from the relations as they are: the graph is not written, labels need no test, and
    the join order is of the fewest expected partial matches, with repeated rows counted, which results do not depend on."""
    found = {e: g.between(q.labels[a], q.labels[b]) for e, (a, b) in enumerate(q.edges)}
    vertices = {u: g.vertices[label].count() if label in g.vertices else 0 for u, label in q.labels.items()}
    counts = {e: 0 if rows is None else rows.count() for e, rows in found.items()}
    if not q.edges:
        label = q.labels[q.vertices[0]]
        return g.vertices[label].select(F.col("id").alias(f"u{q.vertices[0]}")).distinct()
    if not all(counts.values()):
        return next(iter(g.vertices.values())).sparkSession.createDataFrame([], schema_of(q))
    steps = plan_least_expected(q, counts, vertices)
    sides = dict(found)
    for s in steps:
        if s.kind == "seed":
            sides[s.edge] = found[s.edge].distinct()
        elif s.kind == "expand":
            # Rows are sent to where they are joined and lose repeats there: one shuffle for both.
            sides[s.edge] = found[s.edge].repartition("src" if s.known == q.edges[s.edge][0] else "dst").distinct()
    return J.join_candidate_edges(q, sides, steps)


def _needs_loose(q: QueryGraph) -> bool:
    """Whether two neighbours of one query vertex have one label, so that a homomorphism can merge them."""
    return any(len({q.labels[w] for w in q.neighbours(v)}) < len(q.neighbours(v)) for v in q.vertices)


def _loose_plan(q: QueryGraph, g: LabeledGraph, options: dict) -> MatchPlan | None:
    small = prune_by_label_pairs(g, q)
    work = LabeledGraph(g.vertices, cut(small.edges), g.directed)
    tests = {u: F.col("label") == label for u, label in q.labels.items()}
    cand = cut(small.vertices.select(F.col("id").alias("v"), *C.combined(q, tests)).where(C.some(q)))
    cand = C.refine_candidates(cand, q, work, options.get("rounds", 3))
    ce = cut(J.candidate_edges(q, work, cand))
    counts = J.edge_counts(q, ce)
    if not all(counts.values()):
        return None
    return MatchPlan(q, work, {}, TreePlan((), {}, {}), cand, ce, counts, plan_join_order(q, counts), [])


def induced_only(q: QueryGraph, g: LabeledGraph, matches: DataFrame) -> DataFrame:
    """Matches without a data edge between images of query vertices that the query does not join."""
    have = set(q.edges)
    for a in q.vertices:
        for b in q.vertices:
            if a == b or (a, b) in have or (not q.directed and ((b, a) in have or a > b)):
                continue
            matches = matches.join(g.edges.select(F.col("src").alias(f"u{a}"), F.col("dst").alias(f"u{b}")), [f"u{a}", f"u{b}"], "left_anti")
    return matches.select(*(f"u{v}" for v in q.vertices))


def as_pairs(q: QueryGraph, matches: DataFrame) -> DataFrame:
    return matches.select(F.array(*(F.struct(F.lit(v).alias("q"), F.col(f"u{v}").alias("v")) for v in q.vertices)).alias("pairs"))


def as_map(q: QueryGraph, matches: DataFrame) -> DataFrame:
    return matches.select(F.create_map(*(x for v in q.vertices for x in (F.lit(v), F.col(f"u{v}")))).alias("mapping"))


def distinct_subgraphs(q: QueryGraph, matches: DataFrame) -> DataFrame:
    """The distinct sets of matched vertices, ascending: automorphic mappings give one."""
    return matches.select(F.array_sort(F.array(*(f"u{v}" for v in q.vertices))).alias("vertices")).distinct()


def count_matches(q: QueryGraph, g: LabeledGraph, **options) -> int:
    """The number of matches. Leaves whose label is nobody else's are multiplied in by their counts and never expanded."""
    plan = plan_match(q, g, **options)
    if plan is None:
        return 0
    if not q.edges:
        return plan.candidates.count()
    alone = [v for v in q.vertices if len(q.neighbours(v)) == 1 and list(q.labels.values()).count(q.labels[v]) == 1]
    if len(q.labels) > 2 and alone:
        leaves = [v for v in alone if q.neighbours(v)[0] not in alone]
        core = [s for s in plan.steps if not set(q.edges[s.edge]) & set(leaves)]
        if core:
            kept = [v for v in q.vertices if v not in leaves]
            inner = QueryGraph({v: q.labels[v] for v in kept}, tuple(e for e in q.edges if not set(e) & set(leaves)), q.directed)
            at = {e: i for i, e in enumerate(inner.edges)}
            renumber = F.create_map(*(F.lit(x) for i, e in enumerate(q.edges) if e in at for x in (i, at[e])))
            ce = plan.candidate_edges.where(F.col("qe").isin([i for i, e in enumerate(q.edges) if e in at])).withColumn("qe", renumber[F.col("qe")])
            rows = J.join_candidate_edges(inner, ce, plan_join_order(inner, {at[e]: plan.counts[i] for i, e in enumerate(q.edges) if e in at}))
            product = F.lit(1).cast("bigint")
            for leaf in leaves:
                edge = next(i for i, e in enumerate(q.edges) if leaf in e)
                a, b = q.edges[edge]
                end, other = ("dst", a) if leaf == b else ("src", b)
                counts = plan.candidate_edges.where(F.col("qe") == edge).groupBy(F.col("src" if end == "dst" else "dst").alias(f"u{other}")).agg(F.count("*").alias(f"n{leaf}"))
                rows = rows.join(counts, f"u{other}")
                product = product * F.col(f"n{leaf}")
            return int(rows.agg(F.sum(product)).first()[0] or 0)
    return J.join_candidate_edges(q, plan.joined, plan.steps).count()


def has_match(q: QueryGraph, g: LabeledGraph, **options) -> bool:
    return bool(match(q, g, limit=1, **options).take(1))


def partial_trace(plan: MatchPlan) -> list[tuple[int, int, str, int]]:
    """step, qe, kind and the number of partial matches after each join step."""
    return [(s.step, s.edge, s.kind, J.join_candidate_edges(plan.query, plan.joined, plan.steps, upto=i + 1).count()) for i, s in enumerate(plan.steps)]


def explain_match(q: QueryGraph, g: LabeledGraph, **options) -> DataFrame:
    """step, qe, a, b, kind and candidate edges of the plan that match would run."""
    plan = plan_match(q, g, **options)
    rows = [] if plan is None else [(s.step, s.edge, *q.edges[s.edge], s.kind, plan.counts[s.edge]) for s in plan.steps]
    return g.spark.createDataFrame(rows, "step int, qe int, a int, b int, kind string, candidate_edges bigint")


def match_in_waves(q: QueryGraph, g: LabeledGraph, waves: int, path: str, **options) -> DataFrame:
    """Matches of one hash class of seed edges after the other, each appended to `path`/wave=k and skipped if it is there.

    Peak partial matches fall with the number of waves; a failed run goes on with the wave that it was in.
    """
    plan = plan_match(q, g, **options)
    if plan is None or not q.edges:
        return match(q, g, **options)
    first = J.seed(q, plan.joined, plan.steps[0])
    for wave in range(waves):
        target = f"{path.rstrip('/')}/wave={wave}"
        if _written(g, target):
            continue
        part = first.where(F.pmod(F.xxhash64(*first.columns), F.lit(waves)) == wave)
        J.join_candidate_edges(q, plan.joined, plan.steps, seeds=part).write.mode("overwrite").parquet(target)
    return g.spark.read.schema(schema_of(q)).parquet(*(f"{path.rstrip('/')}/wave={w}" for w in range(waves)))


def _written(g: LabeledGraph, target: str) -> bool:
    jvm = g.spark.sparkContext._jvm
    place = jvm.org.apache.hadoop.fs.Path(f"{target}/_SUCCESS")
    return place.getFileSystem(g.spark.sparkContext._jsc.hadoopConfiguration()).exists(place)


def diff_matches(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of one side alone, with `side` a or b: empty if the two agree."""
    return a.exceptAll(b).withColumn("side", F.lit("a")).union(b.exceptAll(a).withColumn("side", F.lit("b")))

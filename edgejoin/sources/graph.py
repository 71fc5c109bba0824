"""The labelled data graph: two DataFrames and what is derived from them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgejoin.functions.session import cut


@dataclass(frozen=True)
class LabeledGraph:
    """vertices (id, label) and edges (src, dst). An undirected graph holds each edge in both orientations.

    sized and named are what `kept` has written beside them: vertices with their degree, and edges with the label and degree
    of either end, on which labels and degrees are tests at the scan and need no join.
    """

    vertices: DataFrame
    edges: DataFrame
    directed: bool = False
    sized: DataFrame | None = None
    named: DataFrame | None = None

    @property
    def spark(self) -> SparkSession:
        return self.vertices.sparkSession

    @staticmethod
    def of(vertices: DataFrame, edges: DataFrame, directed: bool = False) -> LabeledGraph:
        """Cleans: loops, repeated rows, nulls and edges of unknown vertices go, and an undirected graph gets both orientations."""
        v = vertices.select(F.col("id").cast("bigint").alias("id"), F.col("label").cast("string").alias("label")).where("id is not null and label is not null")
        v = v.groupBy("id").agg(F.min("label").alias("label"))
        e = edges.select(F.col("src").cast("bigint").alias("src"), F.col("dst").cast("bigint").alias("dst")).where("src <> dst")
        if not directed:
            e = e.select("src", "dst").union(e.select("dst", "src"))
        e = e.distinct().join(v.select(F.col("id").alias("src")), "src", "left_semi").join(v.select(F.col("id").alias("dst")), "dst", "left_semi")
        return LabeledGraph(v, e.select("src", "dst"), directed)

    def kept(self) -> LabeledGraph:
        """The same graph read from reliable storage, so that a view's joins run once for all passes over it."""
        bare = LabeledGraph(cut(self.vertices), cut(self.edges), self.directed)
        sized = cut(bare.sized_vertices())
        half = LabeledGraph(bare.vertices, bare.edges, self.directed, sized)
        return LabeledGraph(bare.vertices, bare.edges, self.directed, sized, cut(half.named_edges().sortWithinPartitions("src_label", "dst_label")))

    def sized_vertices(self) -> DataFrame:
        """id, label, degree."""
        return self.sized if self.sized is not None else self.vertices.join(degrees(self), "id")

    def named_edges(self) -> DataFrame:
        """src, dst, and the label and degree of both."""
        if self.named is not None:
            return self.named
        v = self.sized_vertices()
        side = lambda end: v.select(F.col("id").alias(end), F.col("label").alias(f"{end}_label"), F.col("degree").alias(f"{end}_degree"))
        return self.edges.join(side("src"), "src").join(side("dst"), "dst").select("src", "dst", "src_label", "src_degree", "dst_label", "dst_degree")

    def validate(self) -> None:
        """Raises ValueError if ids repeat or are null, endpoints are unknown, edges loop or repeat, or an orientation lacks."""
        v, e = self.vertices, self.edges
        faults = {
            "null id or label": v.where("id is null or label is null"),
            "repeated id": v.groupBy("id").count().where("count > 1"),
            "null endpoint or loop": e.where("src is null or dst is null or src = dst"),
            "repeated edge": e.groupBy("src", "dst").count().where("count > 1"),
            "unknown endpoint": e.select(F.col("src").alias("id")).union(e.select("dst")).join(v, "id", "left_anti"),
        }
        if not self.directed:
            faults["edge without its other orientation"] = e.join(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")), ["src", "dst"], "left_anti")
        for what, rows in faults.items():
            if rows.limit(1).count():
                raise ValueError(f"graph has a {what}")


@dataclass(frozen=True)
class TypedGraph:
    """An undirected graph whose edges lie apart by the labels of their ends: vertices (id) of each label, and for a pair of
    labels, in one orientation, rows src, dst that may repeat. Ends have their label by where they stand and need no join."""

    vertices: dict[str, DataFrame]
    relations: dict[tuple[str, str], DataFrame]

    def between(self, a: str, b: str) -> DataFrame | None:
        """src of label a, dst of label b; None if nothing joins the labels."""
        if (a, b) in self.relations:
            rows = self.relations[a, b]
        elif (b, a) in self.relations:
            rows = self.relations[b, a].select(F.col("dst").alias("src"), F.col("src").alias("dst"))
        else:
            return None
        return (rows.union(rows.select("dst", "src")) if a == b else rows).where("src <> dst")


def degrees(g: LabeledGraph, direction: str = "out") -> DataFrame:
    """id, degree of every vertex: the distinct ends of edges that start (or, for "in", end) at it."""
    at, end = ("src", "dst") if direction == "out" else ("dst", "src")
    count = g.edges.groupBy(F.col(at).alias("id")).agg(F.count_distinct(end).alias("degree"))
    return g.vertices.select("id").join(count, "id", "left").select("id", F.coalesce("degree", F.lit(0)).cast("bigint").alias("degree"))


def adjacency(g: LabeledGraph) -> DataFrame:
    """id, adj: ascending ends of the edges that start at id. A hub's array is one value; use edge rows where hubs are huge."""
    return g.edges.groupBy(F.col("src").alias("id")).agg(F.sort_array(F.collect_set("dst")).alias("adj"))


def label_pairs(g: LabeledGraph) -> DataFrame:
    """src_label, dst_label, edges."""
    v = g.vertices
    named = g.edges.join(v.select(F.col("id").alias("src"), F.col("label").alias("src_label")), "src").join(v.select(F.col("id").alias("dst"), F.col("label").alias("dst_label")), "dst")
    return named.groupBy("src_label", "dst_label").agg(F.count("*").alias("edges"))


def prune_by_label_pairs(g: LabeledGraph, q) -> LabeledGraph:
    """The vertices of the query's labels, and the edges whose pair of labels some query edge has: all that a match can use."""
    wanted = {(q.labels[a], q.labels[b]) for a, b in q.edges}
    if not g.directed:
        wanted |= {(b, a) for a, b in wanted}
    v = g.vertices.where(F.col("label").isin(sorted(set(q.labels.values()))))
    if g.named is not None:
        some = F.lit(False)
        for a, b in sorted(wanted):
            some = some | ((F.col("src_label") == a) & (F.col("dst_label") == b))
        return LabeledGraph(v, g.named.where(some).select("src", "dst"), g.directed)
    pairs = F.broadcast(g.spark.createDataFrame(sorted(wanted) or [("", "")], "src_label string, dst_label string"))
    named = g.edges.join(v.select(F.col("id").alias("src"), F.col("label").alias("src_label")), "src").join(v.select(F.col("id").alias("dst"), F.col("label").alias("dst_label")), "dst")
    return LabeledGraph(v, named.join(pairs, ["src_label", "dst_label"], "left_semi").select("src", "dst"), g.directed)

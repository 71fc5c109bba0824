"""Array forms of a graph: compaction of flags, CSR, hubs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgejoin.functions.session import cut
from edgejoin.operators.joining import exclusive_sum
from edgejoin.sources.graph import LabeledGraph, degrees


def flags(g: LabeledGraph, label: str, least_degree: int = 0) -> DataFrame:
    """q, pos, id, flag of every vertex for a one-vertex test: position in the order of ids, and whether it passes."""
    both = g.vertices.join(degrees(g), "id").select(F.lit(1).alias("q"), "id", ((F.col("label") == label) & (F.col("degree") >= least_degree)).alias("flag"), F.lit(1).alias("one"))
    return exclusive_sum(both, "q", "id", "one", "pos").select("q", "pos", "id", "flag")


def compact(rows: DataFrame) -> DataFrame:
    """q, slot, id: the flagged ids of each q side by side, slots from an exclusive prefix sum of flags."""
    return exclusive_sum(rows.withColumn("bit", F.col("flag").cast("int")), "q", "id", "bit", "slot").where("flag").select("q", "slot", "id")


def no_compaction(rows: DataFrame) -> DataFrame:
    """The same without compaction: every position is a slot, most of them idle."""
    return rows.select("q", F.col("pos").alias("slot"), "id", "flag")


def occupancy(rows: DataFrame, lanes: int, slot: str = "pos", flag: str = "flag") -> DataFrame:
    """q, grp, running lanes over lanes, of each group of `lanes` slots."""
    return rows.groupBy("q", F.floor(F.col(slot) / lanes).alias("grp")).agg((F.sum(F.col(flag).cast("int")) / F.lit(lanes)).alias("occupancy"))


def to_csr(g: LabeledGraph) -> tuple[DataFrame, DataFrame]:
    """(id, label, start, degree) and (pos, dst): where the ends of a vertex's edges begin, and the ends in that order."""
    sized = g.vertices.join(degrees(g), "id").withColumn("all", F.lit(1))
    offsets = exclusive_sum(sized, "all", "id", "degree", "start").select("id", "label", "start", F.col("degree").cast("int").alias("degree"))
    ends = exclusive_sum(g.edges.withColumn("one", F.lit(1)).withColumn("key", F.struct("src", "dst")).withColumn("all", F.lit(1)), "all", "key", "one", "pos")
    return offsets, ends.select("pos", "dst")


def from_csr(offsets: DataFrame, ends: DataFrame, directed: bool = False) -> LabeledGraph:
    spans = offsets.where("degree > 0").select(F.col("id").alias("src"), F.explode(F.expr("sequence(start, start + degree - 1)")).alias("pos"))
    return LabeledGraph(offsets.select("id", "label"), spans.join(ends, "pos").select("src", "dst"), directed)


def hubs(g: LabeledGraph, k: int) -> DataFrame:
    """The k vertices of the most edges, ties to the lesser id."""
    return degrees(g).orderBy(F.desc("degree"), "id").limit(k)


def split_hubs(edges: DataFrame, threshold: int, parts: int = 8) -> DataFrame:
    """edges with `salt`: rows of vertices with more than `threshold` edges are spread over `parts` salts by their end, others have 0."""
    big = edges.groupBy("src").agg(F.count("*").alias("n")).where(F.col("n") > threshold).select("src", F.lit(True).alias("hub"))
    salted = F.when(F.col("hub"), F.pmod(F.xxhash64("dst"), F.lit(parts))).otherwise(0).cast("int")
    return edges.join(big, "src", "left").withColumn("salt", salted).drop("hub")


def salted_join(edges: DataFrame, side: DataFrame, threshold: int, parts: int = 8) -> DataFrame:
    """edges joined with side (id, ...) on src = id, where a hub's row of side is sent once for each salt."""
    left = cut(split_hubs(edges, threshold, parts))
    hub = left.where("salt > 0").select(F.col("src").alias("id")).distinct().withColumn("hub", F.lit(True))
    right = side.join(hub, "id", "left").withColumn("salt", F.explode(F.when(F.col("hub"), F.sequence(F.lit(0), F.lit(parts - 1))).otherwise(F.array(F.lit(0))))).drop("hub")
    return left.withColumnRenamed("src", "id").join(right, ["id", "salt"]).withColumnRenamed("id", "src").drop("salt")


def degree_histogram(g: LabeledGraph) -> DataFrame:
    return degrees(g).groupBy("degree").agg(F.count("*").alias("vertices"))

"""Inverted label index on disk: for each label its vertices with their adjacency, read by the labels of a query alone."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgejoin.plans.query import QueryGraph
from edgejoin.sources.graph import LabeledGraph, degrees

TIERS = {"broadcast": None, "memory": StorageLevel.MEMORY_ONLY, "memory_disk": StorageLevel.MEMORY_AND_DISK, "disk": None}


def build_label_index(g: LabeledGraph, path: str, buckets: int = 16, part: int = 4) -> None:
    """Writes entries (label, id, degree, adj, adj_label) by label bucket, sorted by label and id, and a table of statistics.

    A hot label is spread over `part` files by id, so that no task holds a whole label.
    """
    v = g.vertices
    ends = g.edges.join(v.select(F.col("id").alias("dst"), F.col("label").alias("dst_label")), "dst")
    adj = ends.groupBy(F.col("src").alias("id")).agg(F.array_sort(F.collect_list(F.struct("dst", "dst_label"))).alias("ends"))
    entry = v.join(degrees(g), "id").join(adj, "id", "left").select(
        F.pmod(F.xxhash64("label"), F.lit(buckets)).cast("int").alias("label_bucket"), "label", "id", "degree",
        F.coalesce(F.col("ends.dst"), F.array().cast("array<bigint>")).alias("adj"), F.coalesce(F.col("ends.dst_label"), F.array().cast("array<string>")).alias("adj_label"),
    )
    spread = F.pmod(F.xxhash64("id"), F.lit(part))
    entry.repartition("label_bucket", spread).sortWithinPartitions("label_bucket", "label", "id").write.mode("overwrite").partitionBy("label_bucket").parquet(f"{path}/entries")
    entries = v.sparkSession.read.parquet(f"{path}/entries")
    entries.groupBy("label").agg(F.count("*").alias("vertices"), F.sum(F.size("adj")).cast("bigint").alias("edges"), F.max("degree").alias("max_degree")).write.mode("overwrite").parquet(f"{path}/stats")


@dataclass
class LabelIndex:
    """An index on disk with its `hot` most frequent labels kept in memory; `tier` says where fetched parts live."""

    spark: SparkSession
    path: str
    buckets: int = 16
    hot: int = 0
    tier: str = "memory_disk"
    directed: bool = False

    def __post_init__(self):
        if self.tier not in TIERS:
            raise ValueError(f"tier must be one of {sorted(TIERS)}")
        self._hot: DataFrame | None = None
        self._hot_labels: list[str] = []

    @property
    def entries(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/entries")

    @property
    def stats(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/stats")

    def warm(self) -> None:
        """Caches the hot labels; executors that are lost read them from disk again."""
        self._hot_labels = [r[0] for r in self.stats.orderBy(F.desc("vertices"), "label").limit(self.hot).collect()]
        if self._hot_labels:
            self._hot = self.entries.where(F.col("label").isin(self._hot_labels)).persist(StorageLevel.MEMORY_ONLY)

    def entry(self, labels: list[str]) -> DataFrame:
        """Entries of the labels: a scan of their buckets and row groups alone, and the cache for hot ones."""
        cold = sorted(set(labels) - set(self._hot_labels))
        numbers = [r[0] for r in self.spark.createDataFrame([(x,) for x in cold or [""]], "label string").select(F.pmod(F.xxhash64("label"), F.lit(self.buckets)).cast("int")).collect()]
        out = self.entries.where(F.col("label_bucket").isin(numbers) & F.col("label").isin(cold))
        warm = sorted(set(labels) & set(self._hot_labels))
        return out.unionByName(self._hot.where(F.col("label").isin(warm))) if warm and self._hot is not None else out

    def fetch(self, q: QueryGraph) -> LabeledGraph:
        """The part of the graph that the query's labels can use: vertices of those labels, edges of the query's label pairs."""
        pairs = {(q.labels[a], q.labels[b]) for a, b in q.edges}
        if not self.directed:
            pairs |= {(b, a) for a, b in pairs}
        rows = self.entry(sorted(set(q.labels.values())))
        level = TIERS[self.tier]
        if level is not None:
            rows = rows.persist(level)
        each = rows.select("label", F.col("id").alias("src"), F.explode(F.arrays_zip("adj", "adj_label")).alias("e"))
        wanted = F.lit(False)
        for a, b in sorted(pairs):
            wanted = wanted | ((F.col("label") == a) & (F.col("e.adj_label") == b))
        edges = each.where(wanted).select("src", F.col("e.adj").alias("dst"))
        vertices = rows.select("id", "label")
        return LabeledGraph(F.broadcast(vertices) if self.tier == "broadcast" else vertices, edges, self.directed)

    def estimate(self, q: QueryGraph) -> DataFrame:
        """label, vertices, edges, bytes that fetching for the query reads at most: 8 bytes an id or an end."""
        some = self.stats.where(F.col("label").isin(sorted(set(q.labels.values()))))
        return some.select("label", "vertices", "edges", ((F.col("vertices") * 2 + F.col("edges")) * 8).alias("bytes"))


def match_indexed(q: QueryGraph, index: LabelIndex, **options) -> DataFrame:
    """Matches over the fetched part. Fetched degrees count edges of the query's label pairs, which every match needs as well."""
    from edgejoin.operators.match import match

    return match(q, index.fetch(q), **options)

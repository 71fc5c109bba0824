"""Reading and writing graphs and matches."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from edgejoin.sources.graph import LabeledGraph

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_views(spark: SparkSession, sf_dir: str) -> None:
    for name in TABLES:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def read_edge_list(spark: SparkSession, path: str, sep: str = "\t") -> DataFrame:
    """src, dst of a text of two columns; lines that begin with # are comments."""
    return spark.read.csv(path, sep=sep, comment="#", schema="src bigint, dst bigint")


def write_graph(g: LabeledGraph, path: str, format: str = "parquet", mode: str = "overwrite") -> None:
    g.vertices.write.format(format).mode(mode).save(f"{path}/vertices")
    g.edges.write.format(format).mode(mode).save(f"{path}/edges")


def read_graph(spark: SparkSession, path: str, format: str = "parquet", directed: bool = False) -> LabeledGraph:
    v = spark.read.format(format).schema("id bigint, label string").load(f"{path}/vertices")
    return LabeledGraph(v, spark.read.format(format).schema("src bigint, dst bigint").load(f"{path}/edges"), directed)


def bucket_edges(g: LabeledGraph, table: str, buckets: int = 64) -> DataFrame:
    """Edges saved as a table bucketed by src, so that rounds which join on src do not shuffle them again."""
    g.edges.write.bucketBy(buckets, "src").sortBy("src", "dst").mode("overwrite").saveAsTable(table)
    return g.spark.table(table)


def write_matches(matches: DataFrame, path: str, mode: str = "append", format: str = "parquet") -> None:
    """format "noop" runs the plan and writes nothing, for timing."""
    (matches.write.format("noop").mode("overwrite").save() if format == "noop" else matches.write.format(format).mode(mode).save(path))
